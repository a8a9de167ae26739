"""Planted late rows, repeated batches and the live monitor; the other stream queries are compared in test_queries."""

import datetime as dt
import os
import time

import pandas as pd
from pyspark.sql import functions as F

from flowdiag.streaming import monitor

SCHEMA = "task long, stage string, launch timestamp, run_ms double"


def write(spark, folder, name, rows):
    spark.createDataFrame(rows, SCHEMA).coalesce(1).write.parquet(f"{folder}/{name}")
    now = time.time()
    for f in os.listdir(f"{folder}/{name}"):
        os.utime(f"{folder}/{name}/{f}", (now, now))
    time.sleep(1.1)  # files are taken in order of their times


def at(hour):
    return dt.datetime(2024, 1, 1) + dt.timedelta(hours=hour)


def test_late_rows_are_dropped(spark, tmp_path):
    folder = f"{tmp_path}/in"
    write(spark, folder, "a", [(1, "s", at(0), 1.0), (2, "s", at(1), 1.0)])
    write(spark, folder, "b", [(3, "s", at(50), 1.0)])
    # The filter of late rows follows the watermark by one batch.
    write(spark, folder, "b2", [(7, "s", at(50), 1.0)])
    write(spark, folder, "c", [(4, "s", at(2), 100.0), (5, "s", at(51), 1.0)])  # task 4 is two days late
    write(spark, folder, "d", [(6, "s", at(120), 1.0)])
    stream = spark.readStream.schema(SCHEMA).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(folder)
    windows = stream.withWatermark("launch", "1 hour").groupBy("stage", F.window("launch", "1 day")).agg(F.count(F.lit(1)).alias("n"), F.max("run_ms").alias("slowest"))
    out = monitor.drained(windows.select("stage", F.unix_seconds("window.start").alias("start_s"), "n", "slowest"), "append").collect()
    first = dt.datetime(2024, 1, 1, tzinfo=dt.UTC).timestamp()
    assert sorted((r["start_s"] - first, r["n"], r["slowest"]) for r in out) == [(0, 2, 1.0), (2 * 86_400, 3, 1.0)]


class Memory:
    exists = False

    def update(self, value):
        self.exists, self.get = True, value


def test_straggler_state():
    state = Memory()
    frame = lambda xs, a=0: pd.DataFrame({"task": range(a, a + len(xs)), "run_ms": xs})
    assert list(monitor.flag_late(("s",), iter([frame([10.0] * 10)]), state)) == []
    found = list(monitor.flag_late(("s",), iter([frame([10.0, 200.0], 50)]), state))
    assert found[0]["task"].tolist() == [51] and state.get == (12, 310.0)


def test_monitor_alerts(spark, tmp_path):
    folder, alerts = f"{tmp_path}/live", []
    write(spark, folder, "a", [(i, "s", at(i), 10.0) for i in range(20)] + [(99, "s", at(1), 500.0)])
    live = spark.readStream.schema(SCHEMA).option("recursiveFileLookup", "true").parquet(folder)
    q = monitor.monitor(spark, live, lambda batch: alerts.extend(r["task"] for r in batch.collect()))
    try:
        q.processAllAvailable()
    finally:
        q.stop()
    assert alerts == [99]
