"""Connected components by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowdiag import storage

from . import common

#: Neighbours from which a node is a hub, and the most hubs that are broadcast; the bound of neighbours
#: grows with the edges so that there can't be more.
HUB, MOST_HUBS = 64, 100_000


def components(edges: DataFrame) -> DataFrame:
    """``(a, b)`` -> ``(node, root)``: root is the least node reachable; nodes without edges are absent.

    Each round points larger neighbours, then smaller ones, at the least neighbour.  Rounds grow with
    the logarithm of a component's size; every round is written to the shared folder, so a lost
    executor costs one round.  Least neighbours are found by aggregates that combine before they
    shuffle.  They reach the edges by a join in which no key is hot: a hub's least neighbour is broadcast
    (hubs are at most edges / bound, a fixed number), and only nodes below the bound are joined by key.

    Defined results: an empty table has no rows; rows with a null end, loops and repeated edges change
    nothing; other columns are ignored.
    """
    edge = lambda df: df.where("u <> v").distinct()
    now = common.stored(edge(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("a is not null and b is not null")))
    mark = None
    while True:
        seen = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(seen) == mark or not seen[0]:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
        mark = tuple(seen)
        bound = max(HUB, 2 * seen[0] // MOST_HUBS)
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = least_neighbours(both)
        named = with_least(both, least, bound)
        large = common.stored(edge(named.where("v > u").select(F.col("v").alias("u"), F.least("u", "m").alias("v"))))
        storage.discard(now, least)
        least = least_neighbours(large)
        small = with_least(large, least, bound).select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = common.stored(edge(small.unionByName(least.select("u", F.col("m").alias("v")))))
        storage.discard(large, least)


def least_neighbours(edges: DataFrame) -> DataFrame:
    """(u, m, n): each node's least neighbour and number of neighbours, stored."""
    return common.stored(edges.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")))


def with_least(edges: DataFrame, least: DataFrame, bound: int) -> DataFrame:
    """(u, v, m) for each edge."""
    hubs = F.broadcast(least.where(F.col("n") > bound).select("u", F.col("m").alias("hub_m")))
    marked = edges.join(hubs, "u", "left")
    plain = marked.where("hub_m is null").select("u", "v").join(least.where(F.col("n") <= bound).select("u", "m"), "u")
    return plain.unionByName(marked.where("hub_m is not null").select("u", "v", F.col("hub_m").alias("m")))
