"""Dictionary coding of transactions: code 0 is the most frequent item."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Dictionaries up to this many items are sent to every executor (some 40 bytes each).
BROADCAST_ITEMS = 200_000


def from_fraction(fraction: float, n: int) -> int:
    """Absolute threshold of a relative one; support must exceed it."""
    return int(fraction * n)


def frequent_items(tx: DataFrame, min_count: int) -> DataFrame:
    """(item, support, code) of items in more than ``min_count`` transactions, ties by name.

    Codes come from the number of items with a higher support plus the rank among equals, so no task
    sorts the whole dictionary.
    """
    seen = tx.select(F.explode(F.array_distinct("items")).alias("item")).where("item is not null")
    kept = seen.groupBy("item").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") > min_count)
    steps = kept.groupBy("support").agg(F.count(F.lit(1)).alias("n"))
    higher = Window.partitionBy(F.lit(0)).orderBy(F.desc("support"))  # one row a support value
    steps = steps.select(F.col("support"), (F.sum("n").over(higher) - F.col("n")).alias("base"))
    equal = Window.partitionBy("support").orderBy("item")
    return kept.join(steps, "support").select("item", "support", (F.col("base") + F.row_number().over(equal) - 1).cast("int").alias("code"))


def encode(tx: DataFrame, items: DataFrame) -> DataFrame:
    """(tid, path): codes of the frequent items in rising order; transactions without one are dropped.

    A small dictionary is looked up in place, without a shuffle; a large one is joined and the paths
    are gathered by tid.
    """
    if items.limit(BROADCAST_ITEMS + 1).count() > BROADCAST_ITEMS:
        rows = tx.select("tid", F.explode(F.array_distinct("items")).alias("item")).join(items.select("item", "code"), "item")
        return rows.groupBy("tid").agg(F.array_sort(F.collect_list("code")).alias("path"))
    known = [r["item"] for r in items.orderBy("code").select("item").collect()]
    shared = tx.sparkSession.sparkContext.broadcast(known)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = pa.array(shared.value, pa.string())
        for b in batches:
            lists = b.column("items")
            code = pc.index_in(lists.flatten(), value_set=names)
            row = pc.list_parent_indices(lists).to_numpy()
            real = code.is_valid().to_numpy(zero_copy_only=False)
            code, row = code.drop_null().to_numpy(), row[real]
            order = np.lexsort((code, row))
            code, row = code[order], row[order]
            first = np.ones(len(code), bool)  # an item repeated in a transaction counts once
            first[1:] = (code[1:] != code[:-1]) | (row[1:] != row[:-1])
            code, row = code[first], row[first]
            n = np.bincount(row, minlength=b.num_rows)
            some = np.flatnonzero(n)
            offsets = np.concatenate([[0], np.cumsum(n[some])]).astype(np.int32)
            paths = pa.ListArray.from_arrays(pa.array(offsets), pa.array(code.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([b.column("tid").take(pa.array(some)), paths], ["tid", "path"])

    return tx.select("tid", "items").mapInArrow(run, "tid long, path array<int>")


def decode(found: DataFrame, items: DataFrame) -> DataFrame:
    """(itemset, size, support) with names joined in name order, from (itemset array<int>, support)."""
    rows = found.select("itemset", "support", F.explode("itemset").alias("code")).join(items.select("item", "code"), "code")
    named = rows.groupBy("itemset").agg(F.first("support").alias("support"), F.array_sort(F.collect_list("item")).alias("names"))
    return named.select(F.array_join("names", ",").alias("itemset"), F.size("names").alias("size"), "support")
