"""Live detectors on a stream of finished tasks, and the stream operators around them.

Streams read a growing folder with an explicit schema and run until all that is there is processed
(``availableNow``); event time is the task's launch.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from flowdiag import storage
from flowdiag.registry import Registry, Tables

streaming = Registry()
query = streaming.query


def stream(t: Tables, name: str = "events") -> DataFrame:
    """A table's files as a stream."""
    schema = getattr(t, name).schema
    return t.spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").parquet(f"{t.folder}/{name}.parquet") if _is_folder(t, name) else t.spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(t.folder)


def _is_folder(t: Tables, name: str) -> bool:
    jvm = t.spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(f"{t.folder}/{name}.parquet")
    return path.getFileSystem(t.spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isDirectory()


def tasks(t: Tables) -> DataFrame:
    """(task, stage, executor, launch, run_ms) of events."""
    return stream(t).select(F.col("event_id").alias("task"), F.col("event_type").alias("stage"), F.col("user_id").alias("executor"), F.col("ts").cast("timestamp").alias("launch"), F.col("value").alias("run_ms"))


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Run to the end of the input; the last batch's result (complete) or all batches' rows (append, update)."""
    folder = storage.shared_folder(df.sparkSession)

    def write(batch: DataFrame, number: int) -> None:
        # Batches may be retried: the same number overwrites itself.
        batch.write.mode("overwrite").parquet(f"{folder}/out" if mode == "complete" else f"{folder}/out/batch={number}")

    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).foreachBatch(write).start()
    q.awaitTermination()
    out = df.sparkSession.read.parquet(f"{folder}/out")
    return out.select(*df.columns)


def _second(name: str) -> str:
    return f"epoch_us({name}) // 1000000"


_DAY = 86_400
_STATS = "count(*) AS n, round(avg(value), 6) AS mean_ms"


def _stats(windowed: Any) -> DataFrame:
    return windowed.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("run_ms"), 6).alias("mean_ms"))


def _named(df: DataFrame) -> DataFrame:
    return df.select("stage", F.unix_seconds("window.start").alias("start_s"), "n", "mean_ms")


@query("st_tumbling", f"SELECT event_type AS stage, {_second('ts')} // {_DAY} * {_DAY} AS start_s, {_STATS} FROM events GROUP BY 1, 2")
def st_tumbling(t: Tables) -> DataFrame:
    return drained(_named(_stats(tasks(t).groupBy("stage", F.window("launch", "1 day")))), "complete")


@query("st_sliding", f"SELECT event_type AS stage, ({_second('ts')} // 43200 - k) * 43200 AS start_s, {_STATS} FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1, 2")
def st_sliding(t: Tables) -> DataFrame:
    return drained(_named(_stats(tasks(t).groupBy("stage", F.window("launch", "1 day", "12 hours")))), "complete")


@query(
    "st_session",
    "SELECT executor, count(*) AS n, min(s) AS start_s FROM (SELECT *, sum(CASE WHEN gap > 21600000000 OR gap IS NULL THEN 1 ELSE 0 END) OVER (PARTITION BY executor ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT user_id AS executor, event_id, epoch_us(ts) AS us, epoch_us(ts) // 1000000 AS s, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap FROM events)) GROUP BY executor, g",
)
def st_session(t: Tables) -> DataFrame:
    groups = tasks(t).groupBy("executor", F.session_window("launch", "6 hours").alias("window")).agg(F.count(F.lit(1)).alias("n"))
    return drained(groups.select("executor", "n", F.unix_seconds("window.start").alias("start_s")), "complete")


@query("st_dedup", "SELECT event_type AS stage, count(*) AS n FROM events GROUP BY 1")
def st_dedup(t: Tables) -> DataFrame:
    """Every task end is reported twice and counts once."""
    twice = tasks(t).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("launch", "1 day")
    return drained(twice.dropDuplicatesWithinWatermark(["task"]).select("task", "stage"), "append").groupBy("stage").agg(F.count(F.lit(1)).alias("n"))


@query("st_static_join", "SELECT e.event_id AS task, c_mktsegment AS pool FROM events e JOIN customer ON e.user_id = c_custkey")
def st_static_join(t: Tables) -> DataFrame:
    """A stream against a static table of executors."""
    pools = t.customer.select(F.col("c_custkey").alias("executor"), F.col("c_mktsegment").alias("pool"))
    return drained(tasks(t).join(pools, "executor").select("task", "pool"), "append")


@query("st_interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def st_interval_join(t: Tables) -> DataFrame:
    """Two streams with a bound on the time between start and end."""
    a = tasks(t).where("stage = 'view'").select(F.col("executor").alias("x"), F.col("task").alias("a"), F.col("launch").alias("at")).withWatermark("at", "1 hour")
    b = tasks(t).where("stage = 'purchase'").select(F.col("executor").alias("y"), F.col("task").alias("b"), F.col("launch").alias("bt")).withWatermark("bt", "1 hour")
    return drained(a.join(b, F.expr("x = y and bt >= at and bt <= at + interval 1 hour")).select("a", "b"), "append")


@query(
    "st_watermark_late",
    f"SELECT event_type AS stage, {_second('ts')} // {_DAY} * {_DAY} AS start_s, {_STATS} FROM events WHERE ({_second('ts')} // {_DAY} + 1) * {_DAY} <= (SELECT {_second('max(ts)')} FROM events) - 3600 GROUP BY 1, 2",
)
def st_watermark_late(t: Tables) -> DataFrame:
    """Windows that the watermark has closed: the newest stay open, and rows behind it are dropped.

    The events come first; then, once the watermark has passed them, all but the last days' come again, late.
    """
    folder, spark = storage.shared_folder(t.spark), t.spark
    again = t.events.where(F.col("ts") < F.lit(t.events.agg(F.max("ts")).first()[0]) - F.expr("interval 3 days"))
    # Files are taken in the order of their times; the filter of late rows follows the watermark by one batch.
    for name, part in (("a", t.events), ("b", t.events.limit(0)), ("c", t.events.limit(0)), ("d", again), ("e", t.events.limit(0))):
        part.coalesce(1).write.parquet(f"{folder}/in/{name}")
        time.sleep(0.05)
    late = spark.readStream.schema(t.events.schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
    rows = late.select(F.col("event_type").alias("stage"), F.col("ts").cast("timestamp").alias("launch"), F.col("value").alias("run_ms"))
    return drained(_named(_stats(rows.withWatermark("launch", "1 hour").groupBy("stage", F.window("launch", "1 day")))), "append")


@query("st_incremental_items", "SELECT w AS item, count(*) AS support FROM (SELECT doc_id, unnest(list_distinct(regexp_extract_all(lower(text), '\\p{L}+'))) AS w FROM documents) GROUP BY 1")
def st_incremental_items(t: Tables) -> DataFrame:
    """Running item supports over a stream of documents."""
    items = stream(t, "documents").select(F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("\\p{L}+"), F.lit(0)))).alias("item"))
    return drained(items.groupBy("item").agg(F.count(F.lit(1)).alias("support")), "complete")


def flag_late(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Tasks over three times their stage's mean so far; the state is a count and a sum a stage.

    Stragglers lift the mean themselves, so the query and the monitor use ``flag_slow``.
    """
    n, total = state.get if state.exists else (0, 0.0)
    for rows in batches:
        mean = (total + rows["run_ms"].sum()) / max(n + len(rows), 1)
        late = rows[rows["run_ms"] > 3 * mean]
        n, total = n + len(rows), total + float(rows["run_ms"].sum())
        if len(late):
            yield pd.DataFrame({"stage": key[0], "task": late["task"], "run_ms": late["run_ms"], "mean_ms": mean})
    state.update((n, total))


#: Bins of run times in ms: each 1 % wider than the last, from LEAST_MS on; times outside go to the end bins.
GROWTH, LEAST_MS, BINS = 1.01, 1e-3, 3000

_SLOW = "stage string, task long, run_ms double, median_ms double"
_HISTOGRAM = "bins array<int>, counts array<long>"


def flag_slow(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    """Tasks over three times their stage's median so far.

    The state is a histogram a stage, its filled bins only: at most BINS of them however long the
    stream is, and two are merged by adding counts.  The median is within 0.5 % of a true one.
    """
    counts = np.zeros(BINS, np.int64)
    if state.exists:
        bins, filled = state.get
        counts[np.asarray(bins, np.int64)] = filled
    for rows in batches:
        rows = rows[rows["run_ms"].notna()]
        if not len(rows):
            continue
        at = np.floor(np.log(np.maximum(rows["run_ms"].to_numpy(float), LEAST_MS) / LEAST_MS) / np.log(GROWTH))
        counts += np.bincount(np.minimum(at, BINS - 1).astype(np.int64), minlength=BINS)
        total = np.cumsum(counts)
        median = LEAST_MS * GROWTH ** (int(np.searchsorted(total, (total[-1] + 1) // 2)) + 0.5)
        slow = rows[rows["run_ms"] > 3 * median]
        if len(slow):
            yield pd.DataFrame({"stage": key[0], "task": slow["task"], "run_ms": slow["run_ms"], "median_ms": median})
    filled = np.flatnonzero(counts)
    state.update((filled.tolist(), counts[filled].tolist()))


_GROUPED = "stage string, executor long, task long, launch timestamp, run_ms double, median_ms double, group_size int"
_OPEN = f"{_HISTOGRAM}, executors array<long>, firsts array<timestamp>, sizes array<int>"


class _Held:
    """A part of a state, for ``flag_slow`` inside another detector."""

    def __init__(self, get: tuple | None) -> None:
        self.exists, self.get = get is not None, get

    def update(self, value: tuple) -> None:
        self.get = value


def flag_grouped(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState, gap_ms: int = 30) -> Iterator[pd.DataFrame]:
    """Slow tasks with the size so far of their group: those of one executor launched within ``gap_ms`` of the
    group's first.  The state adds one open group an executor to the histogram."""
    held, open_ = _Held(state.get[:2] if state.exists else None), {}
    if state.exists:
        open_ = {e: (f, n) for e, f, n in zip(*state.get[2:])}
    gap = pd.Timedelta(milliseconds=gap_ms)
    for rows in batches:
        for slow in flag_slow(key, iter([rows]), held):
            found = slow.merge(rows[["task", "executor", "launch"]], on="task").sort_values(["launch", "task"])
            sizes = []
            for executor, launch in zip(found["executor"].tolist(), found["launch"].tolist()):
                first, n = open_.get(executor, (launch, 0))
                if not pd.Timedelta(0) <= pd.Timestamp(launch) - pd.Timestamp(first) <= gap:
                    first, n = launch, 0
                open_[executor] = (first, n + 1)
                sizes.append(n + 1)
            yield found.assign(group_size=sizes)[["stage", "executor", "task", "launch", "run_ms", "median_ms", "group_size"]]
    bins, counts = held.get or ([], [])
    state.update((bins, counts, list(open_), [pd.Timestamp(f).to_pydatetime() for f, _ in open_.values()], [n for _, n in open_.values()]))


def grouped_tasks(live: DataFrame, gap_ms: int = 30) -> DataFrame:
    """The live co-launch detector."""

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        return flag_grouped(key, batches, state, gap_ms)

    return live.groupBy("stage").applyInPandasWithState(run, _GROUPED, _OPEN, "append", GroupStateTimeout.NoTimeout)


@query("st_co_launched")
def st_co_launched(t: Tables) -> DataFrame:
    """Slow tasks of the stream with their groups, an hour wide to fit the events."""
    return drained(grouped_tasks(tasks(t), 3_600_000), "append")


@query("st_gc_pressure", "SELECT user_id % 8 AS executor, date_trunc('day', ts) AS day, count(*) AS n, round(sum(value * (user_id % 8) / 40) / sum(value), 6) AS gc_share FROM events GROUP BY 1, 2")
def st_gc_pressure(t: Tables) -> DataFrame:
    """Share of garbage collection by executor and day on the live stream: the garbage-collection detector."""
    executor = F.col("executor") % 8
    gc = tasks(t).select(executor.alias("executor"), "launch", "run_ms", (F.col("run_ms") * executor / 40).alias("gc_ms"))
    share = gc.groupBy("executor", F.window("launch", "1 day")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("gc_ms") / F.sum("run_ms"), 6).alias("gc_share"))
    return drained(share.select("executor", F.col("window.start").cast("timestamp_ntz").alias("day"), "n", "gc_share"), "complete")


def slow_tasks(live: DataFrame) -> DataFrame:
    return live.groupBy("stage").applyInPandasWithState(flag_slow, _SLOW, _HISTOGRAM, "append", GroupStateTimeout.NoTimeout)


@query("st_stateful_straggler")
def st_stateful_straggler(t: Tables) -> DataFrame:
    return drained(slow_tasks(tasks(t)), "append")


@query("st_foreach_batch", "SELECT event_type AS stage, count(*) AS n, max(value) AS slowest FROM events GROUP BY 1")
def st_foreach_batch(t: Tables) -> DataFrame:
    """Each batch is merged into a result table: batch n reads result n - 1 and writes result n, so a restart or a
    retried batch finds what it needs and counts nothing twice."""
    folder, spark = storage.shared_folder(t.spark), t.spark
    schema = "stage string, n long, slowest double"

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.groupBy("stage").agg(F.count(F.lit(1)).alias("n"), F.max("run_ms").alias("slowest"))
        both = new.unionByName(spark.read.schema(schema).parquet(f"{folder}/out/{number - 1}")) if number else new
        both.groupBy("stage").agg(F.sum("n").alias("n"), F.max("slowest").alias("slowest")).write.mode("overwrite").parquet(f"{folder}/out/{number}")

    q = tasks(t).writeStream.option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).foreachBatch(merge).start()
    q.awaitTermination()
    return spark.read.schema(schema).parquet(f"{folder}/out/{q.lastProgress['batchId']}")


def monitor(spark: SparkSession, live: DataFrame, alert: Callable[[DataFrame], None]) -> Any:
    """Run the straggler detector on a live task stream; ``alert`` gets each batch's findings."""
    found = slow_tasks(live)
    folder = storage.shared_folder(spark)
    return found.writeStream.option("checkpointLocation", f"{folder}/state").foreachBatch(lambda batch, _: alert(batch)).start()
