"""One report row a stage over all diagnosis dimensions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowdiag.operators import balance, placement


def diagnose(tasks: DataFrame) -> DataFrame:
    """TaskMetric rows -> (stage, tasks, verdict, lost, stragglers, groups, gc_share, heavy_on_slow, finding)."""
    load, place = balance.of_tasks(tasks), placement.of_tasks(tasks)
    late = placement.stragglers(place)
    verdicts = balance.classify(load).select("stage", F.col("n").alias("tasks"), "verdict")
    lost = balance.barrier_loss(load).select("stage", "lost")
    n_late = late.groupBy("stage").agg(F.count(F.lit(1)).alias("stragglers"))
    groups = placement.co_launched(late).groupBy("stage").agg(F.count(F.lit(1)).alias("groups"))
    met = placement.heavy_on_slow(place).groupBy("stage").agg(F.count(F.lit(1)).alias("heavy_on_slow"))
    gc = place.groupBy("stage").agg(F.coalesce(F.try_divide(F.sum("gc_ms"), F.sum("run_ms")), F.lit(0.0)).alias("gc_share"))
    out = verdicts.join(lost, "stage").join(n_late, "stage", "left").join(groups, "stage", "left").join(gc, "stage", "left").join(met, "stage", "left").na.fill(0, ["stragglers", "groups", "heavy_on_slow"])
    finding = F.concat_ws(
        "; ",
        F.when(F.col("groups") > 0, "placement: stragglers launched together on one executor"),
        F.when(F.col("heavy_on_slow") > 0, "placement: heavy tasks ran on executors that garbage collection slows"),
        F.when(F.col("gc_share") >= 0.1, "layout: garbage collection weighs on run time"),
        F.when(F.col("verdict") == "naive_partitioning", "balance: cost varies by key, hash partitioning is naive"),
        F.when(F.col("verdict") == "inherent", "balance: imbalance is inherent, split the work finer"),
        F.when(F.col("verdict") == "uneven_records", "balance: record counts are uneven, salt or repack keys"),
        F.when(F.col("tasks") < 2, "parallelism: a single task"),
    )
    return out.withColumn("finding", finding)
