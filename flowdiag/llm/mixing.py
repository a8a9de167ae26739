"""Mixing sources to target weights by Pareto order sampling, in DataFrame functions only.

A source's target is a share of all words by weight, at most twice its own words; what is cut off is
shared again by weight.  Inside a source a document with expected copies e gets floor(e) certain
whole copies; with inclusion probability p = e - floor(e) it competes for one more.  Documents are
ranked by random odds over inclusion odds, (u / (1 - u)) / (p / (1 - p)), and the first ones whose
words fill the source's remaining target are taken whole.

Scale: no source is ever sorted as a whole.  Ranks are hashed into fixed bins, words are summed by
(source, bin) with map-side combining, and only the one bin in which the target is reached is
sorted by row, so a source with a third of all rows costs no more in one task than one bin.

Defined results: null and empty texts have size 0 and take 0 words; a null source is a source of its
own, last in order; ties of rank go to the smaller doc_id; repeated rows compete one by one; u is a
hash of the doc_id and a seed, so reruns agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Weights by position of the source in code-point order, repeating.
WEIGHTS = (5, 2, 1)
TOTAL, CAP = 1.5, 2.0
BINS = 4096


def sized(docs: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    size = F.coalesce(F.regexp_count("text", F.lit(common.WORD)), F.lit(0)).cast("long")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), size.alias("size"), *extra)


def targets(by_source: DataFrame, weights: tuple[float, ...] = WEIGHTS, total: float = TOTAL, cap: float = CAP) -> DataFrame:
    """``(source, source_size) -> target``.

    Capping by weight is water filling: sources sorted by cap / weight fill up in that order, so the
    water level is found by running sums over the source summary instead of by repeated rounds.
    """
    # One row a source: the only place where rows meet in one task is this summary.
    everything = Window.partitionBy(F.lit(0))
    position = F.row_number().over(everything.orderBy(F.col("source").isNull(), "source")) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), F.pmod(position, F.lit(len(weights))) + 1)
    t = by_source.select("source", "source_size", weight.alias("w"), (cap * F.col("source_size")).alias("limit"))
    fill = everything.orderBy(F.col("limit") / F.col("w"), F.col("source").isNull(), "source")
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    t = t.select("*", (total * F.sum("source_size").over(everything)).alias("words"), F.coalesce(F.sum("limit").over(before), F.lit(0.0)).alias("filled"), F.sum("w").over(fill.rowsBetween(0, Window.unboundedFollowing)).alias("w_left"))
    level = (F.col("words") - F.col("filled")) / F.col("w_left")
    t = t.select("*", level.alias("level"), (F.col("limit") > F.col("w") * level).alias("free"))
    # The level of the first source that stays below its limit holds for all after it.
    water = F.min(F.when(F.col("free"), F.struct(F.col("limit") / F.col("w"), "level"))).over(everything)
    return t.select("source", "source_size", F.least("limit", F.when(water.isNull(), F.col("limit")).otherwise(F.col("w") * water["level"])).alias("target"))


def uniform(key: Column, seed: int) -> Column:
    """In (0, 1), from 52 bits of a hash."""
    return (F.pmod(F.shiftrightunsigned(F.xxhash64(key, F.lit(seed)), 11), F.lit(1 << 52)).cast("double") + 0.5) / F.lit(float(1 << 52))


def _ranked(rows: DataFrame, plan: DataFrame, seed: int, cap: float) -> DataFrame:
    """rows with ``_sure`` whole copies, the ``_rank`` among those who compete, and its ``_bin``."""
    plan = plan.withColumnRenamed("source", "_s")
    rows = rows.join(F.broadcast(plan) if _few(plan) else plan, F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    expected = F.least(F.lit(cap), F.coalesce(F.try_divide(F.col("target") * F.col("_weight"), F.col("_mass")), F.lit(0.0)))
    rows = rows.withColumn("_e", expected).withColumn("_sure", F.floor("_e"))
    p = F.col("_e") - F.col("_sure")
    u = uniform(F.col("doc_id"), seed)
    odds = lambda x: x / (1 - x)
    # Inclusion odds of 0 put a document last, with or without luck.
    rows = rows.withColumn("_rank", F.when(p > 0, F.try_divide(odds(u), odds(p))).otherwise(F.lit(float("inf"))))
    # rank / (1 + rank) is monotone and spreads the ranks over (0, 1).
    bin_ = F.when(F.col("_rank") == float("inf"), F.lit(BINS)).otherwise(F.least(F.lit(BINS - 1), F.floor(F.col("_rank") / (1 + F.col("_rank")) * BINS)))
    return rows.withColumn("_bin", bin_.cast("int"))


def plan_mix(rows: DataFrame, seed: int = 11, weights: tuple[float, ...] = WEIGHTS, total: float = TOTAL, cap: float = CAP) -> DataFrame:
    """One row a source: target, mass, and the last (bin, rank, doc_id) that still gets an extra copy."""
    summary = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum(F.col("size") * F.col("_weight")).alias("_mass"))
    goal = targets(summary, weights, total, cap).withColumnRenamed("source", "_s")
    goal = common.stored(summary.drop("source_size").join(goal, F.col("source").eqNullSafe(F.col("_s"))).drop("_s"))
    ranked = _ranked(rows, goal, seed, cap)

    bins = ranked.groupBy("source", "_bin").agg(F.sum("size").alias("_words"), F.sum(F.col("size") * F.col("_sure")).alias("_certain"), F.first("target").alias("_target"))
    # One row a source with its bins in order; the fold stops moving the edge once the target is reached.
    per_source = bins.groupBy("source").agg(F.array_sort(F.collect_list(F.struct("_bin", "_words"))).alias("_bins"), (F.first("_target") - F.sum("_certain")).alias("_rest"))
    start = F.struct(F.lit(0).cast("long").alias("sum"), F.lit(None).cast("int").alias("bin"), F.lit(None).cast("long").alias("start"))

    def step(acc: Column, x: Column) -> Column:
        open_ = (acc["sum"] < F.col("_rest")) & (x["_bin"] < BINS)
        return F.struct((acc["sum"] + x["_words"]).alias("sum"), F.when(open_, x["_bin"]).otherwise(acc["bin"]).alias("bin"), F.when(open_, acc["sum"]).otherwise(acc["start"]).alias("start"))

    edge = per_source.select("source", "_rest", F.aggregate("_bins", start, step).alias("_e")).where(F.col("_e.bin").isNotNull())
    edge = edge.select("source", F.col("_e.bin").alias("_edge"), F.col("_e.start").alias("_start"), "_rest")
    edge = common.stored(edge).withColumnRenamed("source", "_s")

    # Only the bin in which the target is reached is sorted: the last document of which at least half fits.
    at_edge = ranked.join(F.broadcast(edge) if _few(edge) else edge, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_bin") == F.col("_edge")))
    inside = Window.partitionBy("source").orderBy("_rank", "doc_id")
    before = F.col("_start") + F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    cut = at_edge.withColumn("_in", before + F.col("size") / 2.0 <= F.col("_rest"))
    cut = cut.groupBy("_s").agg(F.first("_edge").alias("_edge"), F.max(F.when(F.col("_in"), F.struct("_rank", "doc_id"))).alias("_last"))
    return common.stored(goal.join(cut, F.col("source").eqNullSafe(F.col("_s")), "left").drop("_s"))


def assign(rows: DataFrame, plan: DataFrame, seed: int = 11, cap: float = CAP) -> DataFrame:
    """rows plus ``source_size``, ``target`` and ``copies``: narrow, since all that was learned is one row a source."""
    ranked = _ranked(rows, plan, seed, cap)
    first = (F.col("_bin") < F.col("_edge")) | ((F.col("_bin") == F.col("_edge")) & (F.struct("_rank", "doc_id") <= F.col("_last")))
    copies = F.col("_sure") + F.coalesce(first, F.lit(False)).cast("long")
    return ranked.withColumn("copies", copies).drop("_e", "_sure", "_rank", "_bin", "_edge", "_last", "_mass", "_weight")


def mix(docs: DataFrame, seed: int = 11, weight: str | None = None, weights: tuple[float, ...] = WEIGHTS, total: float = TOTAL, cap: float = CAP) -> DataFrame:
    """``(doc_id, source, size, source_size, target, copies)``.

    ``weight`` names a positive column that makes inclusion unequal inside a source: a document's
    expected copies are in proportion to it, at most ``cap``.  Texts are read once, to count words.
    """
    rows = common.stored(sized(docs, (_weight(weight),)))
    return assign(rows, plan_mix(rows, seed, weights, total, cap), seed, cap)


def _weight(weight: str | None) -> Column:
    return (F.col(weight).cast("double") if weight else F.lit(1.0)).alias("_weight")


#: A summary by source is broadcast up to this many rows (some 100 bytes each).
FEW = 100_000


def _few(summary: DataFrame) -> bool:
    return summary.limit(FEW + 1).count() <= FEW


def digest(mixed: DataFrame) -> DataFrame:
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies")


def keep_mixed(docs: DataFrame, seed: int = 11) -> DataFrame:
    """Stage form: the rows of docs, each as often as the mix takes it; the texts are not shuffled."""
    docs = docs.select(*common.DOC_COLUMNS)
    plan = plan_mix(common.stored(sized(docs, (_weight(None),))), seed)
    taken = assign(docs.withColumn("_weight", F.lit(1.0)), plan, seed).where(F.col("copies") > 0)
    return taken.withColumn("_i", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select(*common.DOC_COLUMNS)
