"""Prefix-tree miner with two-level balancing, on a relational forest.

A forest is rows (path, cnt): one row a distinct path, a tree node is a distinct prefix.  Sub-trees are
keyed by the first ``mu`` items and merged (first shuffle); each path is conditioned on every choice of
``rho`` deepest items (narrow), merged by that choice (second shuffle), and the resulting trees are
projected on their own.  Every itemset longer than rho has one choice of its rho deepest items, so it
is found in one tree; shorter ones are the choices' supports themselves.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowdiag import storage
from flowdiag.operators import encode

EMPTY = "cast(array() as array<int>)"


def local(paths: DataFrame, most: int = 200_000) -> DataFrame:
    """(path, cnt) combined inside each input partition, without a shuffle.

    The table of a partition is emitted whenever it reaches ``most`` paths, so memory is bounded.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[bytes, int] = {}

        def out() -> pa.RecordBatch:
            offsets = np.concatenate([[0], np.cumsum([len(k) // 4 for k in seen])]).astype(np.int32)
            flat = np.frombuffer(b"".join(seen), np.int32)
            batch = pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat)), pa.array(list(seen.values()), pa.int64())], ["path", "cnt"])
            seen.clear()
            return batch

        for b in batches:
            lists = b.column("path")
            flat, cuts = lists.flatten().to_numpy().astype(np.int32).tobytes(), np.asarray(lists.offsets).astype(np.int64)
            cuts = (cuts - cuts[0]) * 4
            for a, z in zip(cuts.tolist(), cuts[1:].tolist()):
                seen[flat[a:z]] = seen.get(flat[a:z], 0) + 1
            if len(seen) >= most:
                yield out()
        if seen:
            yield out()

    return paths.select("path").mapInArrow(run, "path array<int>, cnt long")


def counted(paths: DataFrame) -> DataFrame:
    """(path, cnt) with cnt 1: the partial aggregation below the first shuffle is the local tree."""
    return paths.select("path", F.lit(1).cast("long").alias("cnt"))


def split_by_prefix(forest: DataFrame, mu: int) -> DataFrame:
    """(mu_key, path, cnt); shorter paths are their own key."""
    key = F.slice("path", 1, mu) if mu else F.expr(EMPTY)
    return forest.select(key.alias("mu_key"), "path", "cnt")


def replication(forest: DataFrame, mu: int) -> DataFrame:
    """One row: nodes of all keys, distinct nodes, and copies that the split makes."""
    keys = split_by_prefix(forest, mu).select("mu_key").distinct()
    nodes = keys.select(F.explode(F.sequence(F.lit(1), F.size("mu_key"))).alias("n"), "mu_key").select(F.slice("mu_key", F.lit(1), F.col("n")).alias("node"))
    each = nodes.groupBy("node").agg(F.count(F.lit(1)).alias("n"))
    return each.agg(F.sum("n").alias("nodes"), F.count(F.lit(1)).alias("distinct_nodes"), (F.sum("n") - F.count(F.lit(1))).alias("copies"))


def merge(forest: DataFrame, n_merge: int | None = None, clustered: bool = False) -> DataFrame:
    """(mu_key, path, cnt) summed.

    ``clustered`` deals by mu_key, whole sub-trees together, as the two-level scheme has it, and inherits
    that key's skew; otherwise rows are dealt by key and path, evenly, with sums formed before the shuffle.
    """
    if clustered:
        forest = forest.repartition(n_merge, "mu_key") if n_merge else forest.repartition("mu_key")
    elif n_merge:
        forest = forest.groupBy("mu_key", "path").agg(F.sum("cnt").alias("cnt")).repartition(n_merge, "mu_key", "path")
    return forest.groupBy("mu_key", "path").agg(F.sum("cnt").alias("cnt"))


def deeper(rows: DataFrame) -> DataFrame:
    """(cond, path, cnt): each item of path in turn put before cond, path cut to the items before it."""
    each = rows.select("cond", F.col("path").alias("p"), "cnt", F.posexplode("path").alias("i", "item"))
    return each.select(F.concat(F.array("item"), "cond").alias("cond"), F.expr("slice(p, 1, i)").alias("path"), "cnt")


def condition(merged: DataFrame, rho: int) -> DataFrame:
    out = merged.select(F.expr(EMPTY).alias("cond"), "path", "cnt")
    for _ in range(rho):
        out = deeper(out)
    return out


def supports(conditioned: DataFrame, min_count: int) -> DataFrame:
    return conditioned.groupBy("cond").agg(F.sum("cnt").alias("support")).where(F.col("support") > min_count)


def merge_conditioned(conditioned: DataFrame, min_count: int, n_project: int | None = None) -> DataFrame:
    """(cond, path, cnt) of frequent conds; conds with an empty path stay out, their support is known."""
    sums = conditioned.groupBy("cond", "path").agg(F.sum("cnt").alias("cnt"))
    if n_project:
        sums = sums.repartition(n_project, "cond")
    return sums.join(supports(conditioned, min_count).select("cond"), "cond", "left_semi").where(F.size("path") > 0)


def grow(paths: list[tuple[int, ...]], counts: list[int], min_count: int) -> list[tuple[tuple[int, ...], int]]:
    """All frequent itemsets of weighted paths, by projection on each item's prefixes."""
    out, todo = [], [((), list(zip(paths, counts)))]
    while todo:
        suffix, rows = todo.pop()
        total: dict[int, int] = {}
        for p, c in rows:
            for x in p:
                total[x] = total.get(x, 0) + c
        for item, support in total.items():
            if support <= min_count:
                continue
            found = (item, *suffix)
            out.append((found, support))
            below: dict[tuple[int, ...], int] = {}
            for p, c in rows:
                if item in p and (head := tuple(x for x in p[: p.index(item)] if total[x] > min_count)):
                    below[head] = below.get(head, 0) + c
            if below:
                todo.append((found, list(below.items())))
    return out


FOUND = "itemset array<int>, support long"


def project(trees: DataFrame, min_count: int) -> DataFrame:
    """Itemsets of each conditioned tree, one tree a Python group."""

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        found = grow([tuple(p.tolist()) for p in rows["path"]], rows["cnt"].tolist(), min_count)
        cond = tuple(int(x) for x in key[0])
        return pd.DataFrame({"itemset": pd.Series([[*s, *cond] for s, _ in found], dtype=object), "support": pd.Series([n for _, n in found], dtype="int64")})

    return trees.groupBy("cond").applyInPandas(run, FOUND)


def project_relational(trees: DataFrame, min_count: int) -> DataFrame:
    """The same by repeated conditioning and merging: no tree meets in one task, a round a length."""
    out, level = None, storage.keep(trees)
    while True:
        raw = deeper(level)
        frequent = storage.keep(supports(raw, min_count))
        if frequent.isEmpty():
            return out if out is not None else level.sparkSession.createDataFrame([], FOUND)
        named = frequent.select(F.col("cond").alias("itemset"), "support")
        out = named if out is None else out.unionByName(named)
        level = storage.keep(merge_conditioned(raw, min_count))


def _step(trees: DataFrame, min_count: int, n_project: int | None) -> tuple[DataFrame, DataFrame]:
    """Trees conditioned one item deeper and merged: (frequent conds, their trees), both stored.

    The sums are formed once; supports are sums of them.
    """
    sums = storage.keep(deeper(trees).groupBy("cond", "path").agg(F.sum("cnt").alias("cnt")))
    frequent = storage.keep(supports(sums, min_count))
    dealt = sums.repartition(n_project, "cond") if n_project else sums
    below = storage.keep(dealt.join(frequent.select("cond"), "cond", "left_semi").where(F.size("path") > 0))
    storage.discard(sums)
    return frequent, below


def mine_codes(paths: DataFrame, min_count: int, mu: int = 2, rho: int = 1, n_merge: int | None = None, n_project: int | None = None, strategy: str = "auto", clustered: bool = False, heavy: int = 2_000_000) -> DataFrame:
    """(itemset array<int>, support); mu = rho = 0 is the unbalanced single tree.

    ``auto`` adapts rho: a tree with over ``heavy`` items is conditioned further, again and again until its
    parts are light, while light ones are projected as they are, one tree a task.  ``grouped`` projects all
    trees at rho, ``relational`` none.
    """
    base = local(paths) if clustered else counted(paths)
    merged = storage.keep(merge(split_by_prefix(base, mu), n_merge, clustered))
    trees, parts = merged.select(F.expr(EMPTY).alias("cond"), "path", "cnt"), []
    for _ in range(rho):
        frequent, trees = _step(trees, min_count, n_project)
        parts.append(frequent.select(F.col("cond").alias("itemset"), "support"))
    if strategy == "relational":
        parts.append(project_relational(trees, min_count))
    while strategy == "auto":
        weights = trees.groupBy("cond").agg(F.sum(F.size("path")).alias("n")).where(F.col("n") > heavy)
        large = storage.keep(weights.select("cond"))
        if large.isEmpty():
            break
        parts.append(project(trees.join(large, "cond", "left_anti"), min_count))
        frequent, trees = _step(trees.join(large, "cond", "left_semi").select("cond", "path", "cnt"), min_count, n_project)
        parts.append(frequent.select(F.col("cond").alias("itemset"), "support"))
    if strategy != "relational":
        parts.append(project(trees, min_count))
    return functools.reduce(DataFrame.unionByName, parts)


def mine_tree(tx: DataFrame, min_count: int, **options) -> DataFrame:
    """(itemset, size, support) of itemsets in more than ``min_count`` transactions."""
    items = storage.keep(encode.frequent_items(tx, min_count))
    return encode.decode(mine_codes(encode.encode(tx, items), min_count, **options), items)
