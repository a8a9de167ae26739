"""Load balance of stages: distributions of run time (rt), shuffle read (sr) and record count (nr)."""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowdiag import schema
from flowdiag.functions import stats

METRICS = ("rt", "sr", "nr")


def of_tasks(tasks: DataFrame) -> DataFrame:
    """(stage, task, rt, sr, nr) of a TaskMetric table."""
    ok = schema.require(tasks, "run_id", "stage_id", "task_id", "failed", "run_ms", "shuffle_read_bytes", "shuffle_read_records").where("not failed")
    return ok.select(F.concat_ws("/", "run_id", F.col("stage_id").cast("string")).alias("stage"), F.col("task_id").alias("task"), F.col("run_ms").cast("double").alias("rt"), F.col("shuffle_read_bytes").cast("double").alias("sr"), F.col("shuffle_read_records").cast("double").alias("nr"))


def profile(tasks: DataFrame, exact: bool = True) -> DataFrame:
    """One row a stage and metric; ``exact=False`` uses sketches where a stage has over some 10^7 tasks."""
    long = tasks.unpivot(["stage", "task"], list(METRICS), "metric", "x")
    q = (lambda p: F.percentile("x", p)) if exact else (lambda p: F.percentile_approx("x", p))
    return long.groupBy("stage", "metric").agg(
        F.count("x").alias("n"), F.avg("x").alias("mean"), F.min("x").alias("low"), q(0.5).alias("p50"), q(0.95).alias("p95"), F.max("x").alias("high"), F.stddev_pop("x").alias("sd"), stats.skewness("x").alias("skew")
    )


def correlations(tasks: DataFrame) -> DataFrame:
    return tasks.groupBy("stage").agg(*[stats.correlation(a, b).alias(f"{a}_{b}") for a, b in (("rt", "sr"), ("rt", "nr"), ("sr", "nr"))])


def classify(tasks: DataFrame, corr_hi: float = 0.7, skew_hi: float = 1.0, skew_lo: float = 0.5) -> DataFrame:
    """Verdict a stage with the figures it rests on.

    Variable-cost tasks under naive hashing: rt follows sr while nr is less skewed.  Inherent: sr and nr
    are symmetrical, rt is not.  If both hold, read volume explains the time and ``also_inherent`` is set.
    """
    s = tasks.groupBy("stage").agg(
        F.count(F.lit(1)).alias("n"), *[F.abs(stats.skewness(m)).alias(f"s_{m}") for m in METRICS], stats.correlation("rt", "sr").alias("rt_sr"), stats.correlation("rt", "nr").alias("rt_nr")
    )
    r = F.coalesce("rt_sr", F.lit(0.0))
    inherent = (F.col("s_nr") <= skew_lo) & (F.col("s_sr") <= skew_lo) & (F.col("s_rt") >= skew_hi)
    verdict = (
        F.when(F.col("n") < 3, "unclear")
        .when(F.col("s_rt") < skew_lo, "balanced")
        .when((r >= corr_hi) & (F.col("s_nr") < F.col("s_rt")), "naive_partitioning")
        .when(inherent, "inherent")
        .when((F.coalesce("rt_nr", F.lit(0.0)) >= corr_hi) & (F.col("s_nr") >= F.col("s_rt")), "uneven_records")
        .otherwise("unclear")
    )
    return s.select("*", verdict.alias("verdict"), (inherent & (verdict == "naive_partitioning")).alias("also_inherent"))


def cost_proxy(tasks: DataFrame, least: float = 0.5) -> DataFrame:
    """Whether the record count estimates a task's cost; if not, tasks need more instrumentation."""
    r = stats.correlation("rt", "nr")
    out = tasks.groupBy("stage").agg((r * r).alias("r2"))
    return out.select("stage", "r2", (F.coalesce("r2", F.lit(0.0)) >= least).alias("usable"))


def barrier_loss(tasks: DataFrame) -> DataFrame:
    """Slot time that waits at the barrier for the slowest task."""
    return tasks.groupBy("stage").agg(F.count(F.lit(1)).alias("n"), F.max("rt").alias("slowest"), (F.max("rt") * F.count(F.lit(1)) - F.sum("rt")).alias("lost"))


def repack(costs: DataFrame, n: int, most: int = 1_000_000, dealt: Column | None = None) -> tuple[dict, float, float]:
    """(key -> partition, makespan before, after): largest cost first, onto the least loaded.

    ``costs`` is a summary (key, cost) of at most ``most`` keys; rows are never gathered.  ``dealt`` is the
    partition before, a hash of the key by default.  For more keys see ``repack_many``.
    """
    if costs.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} keys: repack_many suits them better")
    by = F.pmod(F.hash("key"), F.lit(n)) if dealt is None else dealt
    before = costs.groupBy(by).agg(F.sum("cost").alias("c")).agg(F.max("c")).first()[0] or 0.0
    heap = [(0.0, p) for p in range(n)]
    place = {}
    for row in costs.orderBy(F.desc("cost"), "key").collect():
        load, p = heapq.heappop(heap)
        place[row["key"]] = p
        heapq.heappush(heap, (load + row["cost"], p))
    return place, float(before), max(load for load, _ in heap)


def repack_many(costs: DataFrame, n: int, bins: int = 100_000) -> DataFrame:
    """(key, partition) for any number of keys: light keys share ``bins`` hash bins, which are repacked beside the
    keys that weigh more than a bin's share, so what is gathered is at most 2 * bins rows."""
    total = costs.agg(F.sum("cost")).first()[0] or 0.0
    heavy = costs.where(F.col("cost") > total / bins).select("key", "cost")  # at most ``bins``
    light = costs.where(~(F.col("cost") > total / bins)).select("key", "cost", F.pmod(F.xxhash64("key"), F.lit(bins)).alias("bin"))
    keys = heavy.select(F.struct(F.lit(0).alias("kind"), F.xxhash64("key").alias("id")).alias("key"), "cost")
    both = keys.unionByName(light.groupBy("bin").agg(F.sum("cost").alias("cost")).select(F.struct(F.lit(1).alias("kind"), F.col("bin").alias("id")).alias("key"), "cost"))
    place, _, _ = repack(both, n, 2 * bins)
    where = costs.sparkSession.createDataFrame([(k["kind"], k["id"], p) for k, p in place.items()], "kind int, id long, partition int")
    named = heavy.select("key", F.lit(0).alias("kind"), F.xxhash64("key").alias("id")).unionByName(light.select("key", F.lit(1).alias("kind"), F.col("bin").alias("id")))
    return named.join(F.broadcast(where), ["kind", "id"]).select("key", "partition")
