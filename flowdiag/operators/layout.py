"""Data layout: what the same transactions weigh as strings, codes, trees, tid lists and bitmaps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowdiag.operators import forest, levelwise

SPEC = "layout string, rows long, entries long, bytes long"


def _row(df: DataFrame, name: str, entries, size) -> DataFrame:
    return df.agg(F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum(entries), F.lit(0)).cast("long").alias("entries"), F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("bytes")).select(F.lit(name).alias("layout"), "rows", "entries", "bytes")


def compare(tx: DataFrame, paths: DataFrame, parts: int, part) -> DataFrame:
    """One row a layout: rows, entries and payload bytes."""
    strings = _row(tx, "strings", F.size("items"), F.aggregate("items", F.lit(0), lambda a, x: a + F.octet_length(x)))
    coded = _row(paths, "codes", F.size("path"), 4 * F.size("path"))
    tree = _row(forest.counted(paths).groupBy("path").agg(F.sum("cnt").alias("cnt")), "tree_paths", F.size("path"), 4 * F.size("path") + 8)
    lists = levelwise.verticalise(levelwise.partitioned(paths, parts, part))
    flat = _row(lists, "tid_lists", F.size("tids"), 8 * F.size("tids"))
    bits = _row(levelwise.bitmap_lists(lists), "bitmaps", F.bitmap_count("bits"), F.octet_length("bits"))
    return strings.unionByName(coded).unionByName(tree).unionByName(flat).unionByName(bits)
