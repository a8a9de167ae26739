"""Plans: what is pushed down, where exchanges stand, and that results don't depend on physical controls."""

import io
import re
from contextlib import redirect_stdout

import pytest
from pyspark.sql import functions as F

from flowdiag import jobs, relational, storage
from flowdiag.operators import encode, forest, levelwise, ranker
from flowdiag.registry import Tables
from flowdiag.sources import tables as src


def plan(df):
    out = io.StringIO()
    with redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def exchanges(df):
    return len(re.findall(r"^\(\d+\) Exchange", plan(df), re.M))


def test_scan_is_pruned(spark, sf):
    text = plan(relational.scan_parquet_pruned(Tables(spark, sf)))
    assert "PushedFilters: [IsNotNull(l_shipdate), GreaterThanOrEqual" in text
    assert re.search(r"ReadSchema: struct<l_orderkey:bigint,l_quantity:double,l_shipdate", text)


def test_partition_filter(spark, sf):
    assert "PartitionFilters: [isnotnull(l_returnflag" in plan(relational.scan_partition_prune(Tables(spark, sf)))


def test_bucketed_join_needs_no_exchange(spark, sf):
    assert exchanges(relational.sink_bucketed(Tables(spark, sf))) == 0


def coded(spark, sf):
    tx = src.sentences(Tables(spark, sf).documents)
    return encode.encode(tx, encode.frequent_items(tx, 378))


def test_encoding_and_local_trees_are_narrow(spark, sf):
    paths = coded(spark, sf)
    assert exchanges(paths) == 0 and exchanges(forest.local(paths)) == 0
    assert exchanges(forest.condition(forest.split_by_prefix(forest.local(paths), 2), 2)) == 0


def test_merges_take_one_exchange(spark, sf):
    paths = coded(spark, sf)
    assert exchanges(forest.merge(forest.split_by_prefix(forest.counted(paths), 2))) == 1
    assert exchanges(forest.merge(forest.split_by_prefix(forest.local(paths), 2), clustered=True)) == 1


def test_candidates_are_equi_joins(spark, sf):
    lists = levelwise.verticalise(levelwise.partitioned(coded(spark, sf), 16))
    text = plan(levelwise.extend(lists))
    assert "CartesianProduct" not in text and "NestedLoop" not in text


def test_lists_never_move(spark, sf):
    paths = coded(spark, sf)
    assert exchanges(levelwise.verticalise(levelwise.partitioned(paths, None))) == 0
    lists = levelwise.verticalise(levelwise.partitioned(paths, 16))
    assert exchanges(lists) == 1  # transactions, dealt once
    lists = storage.cut(lists)
    assert lists.rdd.getNumPartitions() == 16
    frequent = storage.keep(levelwise.global_counts(levelwise.count_candidates(lists)).where("support > 378"))
    longer = levelwise.survivors(lists, frequent, 16)
    assert exchanges(levelwise.count_candidates(lists)) == 0 and exchanges(longer) == 0 and exchanges(levelwise.extend(longer)) == 0
    assert exchanges(levelwise.global_counts(levelwise.count_candidates(lists), 5)) == 1


def test_shares_are_summed_before_they_move(spark, sf):
    adj = ranker.adjacency(src.co_purchase(Tables(spark, sf).lineitem))
    text = plan(ranker.update(ranker.contributions(ranker.initial(adj), adj)))
    assert "partial_sum" in text


@pytest.mark.parametrize("n_reduce", [None, 5])
def test_only_ranks_and_sums_move(spark, sf, n_reduce):
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    adj = ranker.stored(ranker.adjacency(src.co_purchase(Tables(spark, sf).lineitem)), 6)
    try:
        ranks = storage.keep(ranker.initial(adj))
        text = plan(ranker.update(ranker.contributions(ranks, adj), n_reduce))
        moved = re.findall(r"^\(\d+\) Exchange\nInput \[\d+\]: \[([^\]]*)\]", text, re.M)
        assert len(moved) == 2 and not any("nbrs" in m for m in moved)
        assert any(m.startswith("node") for m in moved) and any(m.startswith("dst") for m in moved)
        if n_reduce is None:
            assert text.index("partial_sum") < text.index("Exchange\nInput [2]: [dst")
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        storage.discard(adj)


def test_no_cross_products_in_jobs(spark, sf):
    for name in ("tx_brand_baskets", "join_range_bucketed", "join_interval", "join_asof"):
        body = jobs.jobs.bodies.get(name) or relational.relational.bodies[name]
        text = plan(body(Tables(spark, sf)))
        assert "CartesianProduct" not in text and "NestedLoop" not in text, name


def test_explicit_counts_hold(spark):
    df = spark.range(1000).select(F.array((F.col("id") % 10).cast("int")).alias("itemset"), F.lit(1).cast("long").alias("local"))
    assert levelwise.global_counts(df, 13).rdd.getNumPartitions() == 13
    assert spark.range(100).repartition(7, "id").rdd.getNumPartitions() == 7
