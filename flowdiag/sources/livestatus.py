"""Task and stage metrics of the running session, from its own status store; no event log is needed.

The store keeps the newest ``spark.ui.retainedTasks`` tasks; an experiment reads its runs one by one,
so what is gathered is a row a task of one run.
"""

from __future__ import annotations

import json
from datetime import datetime
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowdiag import schema
from flowdiag.operators.stages import numbered, signature

STAGE = "run_id string, stage_id int, name string, shape array<string>, n_tasks int, submit_ms long, complete_ms long, input_bytes long, shuffle_read_bytes long, shuffle_write_bytes long, output_bytes long"


def _ms(text: str | None) -> int | None:
    return int(datetime.strptime(text.replace("GMT", "+0000"), "%Y-%m-%dT%H:%M:%S.%f%z").timestamp() * 1000) if text else None


def _operators(cluster: Any) -> list[str]:
    below = cluster.childClusters()
    return [cluster.name()] + [name for i in range(below.length()) for name in _operators(below.apply(i))]


def rows(spark: SparkSession, run_id: str, group: str, most: int = 100_000) -> tuple[list[tuple], list[tuple]]:
    """(task rows, stage rows) of a job group; task rows in the order of TaskMetric."""
    context = spark.sparkContext
    context._jsc.sc().listenerBus().waitUntilEmpty(60_000)
    tracker, store = context.statusTracker(), context._jsc.sc().statusStore()
    mapper = context._jvm.org.apache.spark.status.api.v1.JacksonMessageWriter().mapper()
    jobs = (tracker.getJobInfo(j) for j in tracker.getJobIdsForGroup(group))
    tasks, stages = [], []
    for i in sorted({s for j in jobs if j for s in j.stageIds}):
        if tracker.getStageInfo(i) is None:  # skipped, and no longer kept
            continue
        s = json.loads(mapper.writeValueAsString(store.lastStageAttempt(i)))
        if s["status"] == "SKIPPED":
            continue
        shape = _operators(store.operationGraphForStage(i).rootCluster())[1:]
        stages.append((run_id, i, s["name"], shape, s["numCompleteTasks"], _ms(s.get("submissionTime")), _ms(s.get("completionTime")), s["inputBytes"], s["shuffleReadBytes"], s["shuffleWriteBytes"], s["outputBytes"]))
        for t in json.loads(mapper.writeValueAsString(store.taskList(i, s["attemptId"], most))):
            if not (m := t.get("taskMetrics")):
                continue
            read, write, launch = m["shuffleReadMetrics"], m["shuffleWriteMetrics"], _ms(t["launchTime"])
            tasks.append((
                run_id, i, s["attemptId"], t["taskId"], t["partitionId"], t["attempt"], t["executorId"], t["host"], t["taskLocality"], t["speculative"], t["status"] != "SUCCESS",
                launch, launch + t.get("duration", 0), m["executorRunTime"], m["executorCpuTime"], m["jvmGcTime"], m["executorDeserializeTime"], m["inputMetrics"]["bytesRead"], m["inputMetrics"]["recordsRead"],
                read["remoteBytesRead"] + read["localBytesRead"], read["recordsRead"], write["bytesWritten"], write["recordsWritten"], m["memoryBytesSpilled"], m["diskBytesSpilled"], m["peakExecutionMemory"],
            ))
    return tasks, stages


def frames(spark: SparkSession, tasks: list[tuple], stages: list[tuple]) -> tuple[DataFrame, DataFrame]:
    """TaskMetric and StageMetric tables of gathered rows."""
    raw = spark.createDataFrame(stages, STAGE)
    named = numbered(raw.withColumn("signature", signature(F.col("name"), F.col("shape"))))
    return spark.createDataFrame(tasks, schema.TASK), named.select(*schema.names(schema.STAGE))
