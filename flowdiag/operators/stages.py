"""Stage identity and re-execution classes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def signature(name: Column, shape: Column | None = None) -> Column:
    """Identity of a stage's function: its name and plan shape without numbers and addresses, hashed.

    ``shape`` lists the stage's operators; call sites alone are alike for all jobs that one driver line starts.
    """
    plain = lambda x: F.regexp_replace(F.lower(x), "[0-9]+|@[0-9a-f]+", "#")
    if shape is None:
        return F.hex(F.xxhash64(plain(name)))
    return F.hex(F.xxhash64(plain(name), F.array_join(F.array_sort(F.array_distinct(F.transform(F.coalesce(shape, F.array().cast("array<string>")), plain))), ",")))


def numbered(stages: DataFrame) -> DataFrame:
    """``iteration`` counts the executions of a signature in a run."""
    return stages.withColumn("iteration", F.row_number().over(Window.partitionBy("run_id", "signature").orderBy("submit_ms", "stage_id")))


def classify(stages: DataFrame, rel_tol: float = 0.02) -> DataFrame:
    """(signature, executions, ..., class): ``equal`` if inputs and outputs agree within the tolerance,
    ``similar`` if they don't, ``single`` if executed once."""
    g = stages.groupBy("signature").agg(F.count(F.lit(1)).alias("executions"), F.min("input_bytes").alias("min_in"), F.max("input_bytes").alias("max_in"), F.min("shuffle_write_bytes").alias("min_out"), F.max("shuffle_write_bytes").alias("max_out"))
    near = lambda a, b: F.col(b) - F.col(a) <= rel_tol * F.col(b)
    kind = F.when(F.col("executions") == 1, "single").when(near("min_in", "max_in") & near("min_out", "max_out"), "equal").otherwise("similar")
    return g.withColumn("class", kind)


def progression(stages: DataFrame) -> DataFrame:
    """Input of each re-execution and its ratio to the one before."""
    w = Window.partitionBy("signature").orderBy("iteration")
    return stages.select("signature", "iteration", "input_bytes", F.try_divide(F.col("input_bytes"), F.lag("input_bytes").over(w)).alias("ratio"))


def elastic_plan(stages: DataFrame, n_input: int, cores: int, floor_later: int = 1) -> DataFrame:
    """Partition counts that the elastic policy gives to the iterations of each signature."""
    w = Window.partitionBy("signature").orderBy("iteration").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    i1, w1 = F.first("input_bytes").over(w), F.first("shuffle_write_bytes").over(w)
    first = F.when(i1 <= 0, F.greatest(F.lit(n_input), F.lit(cores))).otherwise(F.greatest(F.ceil(n_input * w1 / i1).cast("int"), F.lit(cores)))
    rows = stages.select("signature", "iteration", "input_bytes", "shuffle_write_bytes", first.alias("n1"), w1.alias("w1"), F.first("iteration").over(w).alias("i1"))
    later = F.when(F.col("w1") <= 0, F.lit(floor_later)).otherwise(F.greatest(F.ceil(F.col("n1") * F.col("shuffle_write_bytes") / F.col("w1")).cast("int"), F.lit(floor_later)))
    return rows.select("signature", "iteration", F.when(F.col("iteration") == F.col("i1"), F.col("n1")).otherwise(later).alias("n_partitions"))
