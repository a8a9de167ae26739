"""Task and stage metrics from Spark event logs (``spark.eventLog.compress=false``), with an explicit schema."""

from __future__ import annotations

import io
import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

_LINE = """`Event` string, `Stage ID` int, `Stage Attempt ID` int,
`Task Info` struct<`Task ID`: long, `Index`: int, `Attempt`: int, `Partition ID`: int, `Launch Time`: long, `Finish Time`: long, `Executor ID`: string, `Host`: string, `Locality`: string, `Speculative`: boolean, `Failed`: boolean>,
`Task Metrics` struct<`Executor Run Time`: long, `Executor CPU Time`: long, `JVM GC Time`: long, `Executor Deserialize Time`: long, `Memory Bytes Spilled`: long, `Disk Bytes Spilled`: long, `Peak Execution Memory`: long,
 `Shuffle Read Metrics`: struct<`Remote Bytes Read`: long, `Local Bytes Read`: long, `Total Records Read`: long>, `Shuffle Write Metrics`: struct<`Shuffle Bytes Written`: long, `Shuffle Records Written`: long>, `Input Metrics`: struct<`Bytes Read`: long, `Records Read`: long>>,
`Stage Info` struct<`Stage ID`: int, `Stage Name`: string, `Number of Tasks`: int, `Submission Time`: long, `Completion Time`: long, `RDD Info`: array<struct<`Scope`: string>>>"""


#: Names of log files; other files beside them (application status) hold no events.
LOGS = "{events_*,local-*,app-*}"


def lines(spark: SparkSession, folder: str, names: str = LOGS) -> DataFrame:
    """Event rows of all logs below folder."""
    reader = spark.read.schema(_LINE).option("recursiveFileLookup", "true").option("pathGlobFilter", names)
    return reader.json(folder).withColumn("run_id", F.regexp_extract(F.input_file_name(), "((?:local|app|application)-[0-9-]+)", 1))


def tasks(spark: SparkSession, folder: str, names: str = LOGS) -> DataFrame:
    """TaskMetric rows."""
    e = lines(spark, folder, names).where(F.col("Event") == "SparkListenerTaskEnd")
    info, m = (lambda k: F.col("Task Info").getField(k)), (lambda k: F.col("Task Metrics").getField(k))
    of = lambda group, k: F.coalesce(m(group).getField(k), F.lit(0))
    return e.select(
        "run_id", F.col("Stage ID").alias("stage_id"), F.col("Stage Attempt ID").alias("stage_attempt"), info("Task ID").alias("task_id"), info("Partition ID").alias("partition_id"), info("Attempt").alias("attempt"),
        info("Executor ID").alias("executor_id"), info("Host").alias("host"), info("Locality").alias("locality"), info("Speculative").alias("speculative"), info("Failed").alias("failed"),
        info("Launch Time").alias("launch_ms"), info("Finish Time").alias("finish_ms"), m("Executor Run Time").alias("run_ms"), m("Executor CPU Time").alias("cpu_ns"), m("JVM GC Time").alias("gc_ms"), m("Executor Deserialize Time").alias("deser_ms"),
        of("Input Metrics", "Bytes Read").alias("input_bytes"), of("Input Metrics", "Records Read").alias("input_records"),
        (of("Shuffle Read Metrics", "Remote Bytes Read") + of("Shuffle Read Metrics", "Local Bytes Read")).alias("shuffle_read_bytes"), of("Shuffle Read Metrics", "Total Records Read").alias("shuffle_read_records"),
        of("Shuffle Write Metrics", "Shuffle Bytes Written").alias("shuffle_write_bytes"), of("Shuffle Write Metrics", "Shuffle Records Written").alias("shuffle_write_records"),
        m("Memory Bytes Spilled").alias("spill_mem"), m("Disk Bytes Spilled").alias("spill_disk"), m("Peak Execution Memory").alias("peak_mem"),
    )


def stages(spark: SparkSession, folder: str) -> DataFrame:
    """StageMetric rows; an iteration number counts the executions of a signature in a run."""
    from flowdiag.operators.stages import numbered, signature

    done = lines(spark, folder).where(F.col("Event") == "SparkListenerStageCompleted")
    info = lambda k: F.col("Stage Info").getField(k)
    shape = F.transform(info("RDD Info"), lambda r: F.coalesce(F.get_json_object(r["Scope"], "$.name"), F.lit("")))
    named = done.select("run_id", info("Stage ID").alias("stage_id"), signature(info("Stage Name"), shape).alias("signature"), info("Number of Tasks").alias("n_tasks"), info("Submission Time").alias("submit_ms"), info("Completion Time").alias("complete_ms"))
    sums = tasks(spark, folder).groupBy("run_id", "stage_id").agg(F.sum("input_bytes").alias("input_bytes"), F.sum("shuffle_read_bytes").alias("shuffle_read_bytes"), F.sum("shuffle_write_bytes").alias("shuffle_write_bytes"))
    return numbered(named.join(sums, ["run_id", "stage_id"], "left"))


class _Reader(DataSourceReader):
    """Reads on the executors through the file system that pyarrow finds for the path (local, HDFS, S3)."""

    def __init__(self, path: str) -> None:
        from pyarrow import fs

        self.path = path
        where, root = fs.FileSystem.from_uri(path if "://" in path else f"file://{path}")
        self.files = sorted(f.path for f in where.get_file_info(fs.FileSelector(root, recursive=True)) if f.is_file and f.base_name.startswith(("events_", "local-", "app-")))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(p) for p in self.files]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        from pyarrow import fs

        where, _ = fs.FileSystem.from_uri(self.path if "://" in self.path else f"file://{self.path}")
        with where.open_input_stream(partition.value) as f:
            for line in io.TextIOWrapper(f, encoding="utf-8"):
                e = json.loads(line)
                if e.get("Event") == "SparkListenerTaskEnd":
                    i, m = e["Task Info"], e.get("Task Metrics") or {}
                    yield (e["Stage ID"], i["Task ID"], i["Executor ID"], i["Launch Time"], m.get("Executor Run Time", 0), m.get("JVM GC Time", 0))


class EventLogSource(DataSource):
    """``spark.read.format("flowdiag_eventlog").load(folder)``: task ends of log files, a file a partition."""

    @classmethod
    def name(cls) -> str:
        return "flowdiag_eventlog"

    def schema(self) -> str:
        return "stage_id int, task_id long, executor_id string, launch_ms long, run_ms long, gc_ms long"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])
