"""Parallelism sweep and what is read from its run times."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from flowdiag import schema


def run(spark: SparkSession, job: str, mode: str, body: Callable[[int], DataFrame], counts: list[int], repeats: int = 3) -> DataFrame:
    """RunMetric rows: body(n) is executed for each count, without keeping its rows."""
    rows, tracker = [], spark.sparkContext.statusTracker()
    for n in counts:
        for r in range(repeats):
            group = f"{job}-{mode}-{n}-{r}"
            spark.sparkContext.setJobGroup(group, group)
            began = time.perf_counter()
            body(n).write.format("noop").mode("overwrite").save()
            seconds = time.perf_counter() - began
            stages = {s for j in tracker.getJobIdsForGroup(group) for s in (tracker.getJobInfo(j).stageIds if tracker.getJobInfo(j) else ())}
            infos = [i for s in stages if (i := tracker.getStageInfo(s))]
            rows.append((job, mode, n, r, seconds, sum(i.numCompletedTasks for i in infos)))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return spark.createDataFrame(rows, schema.RUN)


def variation(runs: DataFrame) -> DataFrame:
    """Mean, spread and coefficient of variation of each configuration, and whether it breaks the trend
    (slower than the next smaller count)."""
    stats = runs.groupBy("job", "mode", "n_partitions").agg(
        F.count(F.lit(1)).alias("runs"), F.avg("seconds").alias("mean_s"), F.coalesce(F.stddev_samp("seconds"), F.lit(0.0)).alias("sd_s"), F.min("seconds").alias("min_s"), F.max("seconds").alias("max_s")
    )
    before = F.lag("mean_s").over(Window.partitionBy("job", "mode").orderBy("n_partitions"))
    return stats.select("*", F.coalesce(F.try_divide("sd_s", "mean_s"), F.lit(0.0)).alias("cv"), F.coalesce(F.col("mean_s") > before, F.lit(False)).alias("slower"))


def sweet_spot(runs: DataFrame) -> DataFrame:
    """(job, mode, n_partitions, mean_s) with the least mean time, the smaller count on a tie."""
    means = runs.groupBy("job", "mode", "n_partitions").agg(F.avg("seconds").alias("mean_s"))
    return means.groupBy("job", "mode").agg(F.min(F.struct("mean_s", "n_partitions")).alias("b")).select("job", "mode", "b.n_partitions", "b.mean_s")


def job_contrast(runs: DataFrame, first: str, second: str) -> DataFrame:
    """Both jobs' mean and variation side by side, by partition count."""
    v = variation(runs)
    side = lambda job, name: v.where(F.col("job") == job).select("n_partitions", F.col("mean_s").alias(f"{name}_mean_s"), F.col("cv").alias(f"{name}_cv"))
    return side(first, "first").join(side(second, "second"), "n_partitions", "full")


def tasks_saved(runs: DataFrame) -> DataFrame:
    """(job, n_partitions, static_tasks, adaptive_tasks, saved) by mode."""
    by = runs.groupBy("job", "n_partitions").pivot("mode", ["static", "adaptive"]).agg(F.avg("tasks_launched"))
    return by.select("job", "n_partitions", F.col("static").alias("static_tasks"), F.col("adaptive").alias("adaptive_tasks"), (1 - F.try_divide("adaptive", "static")).alias("saved"))
