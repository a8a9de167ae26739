"""What the ranker's experiments read and keep: the links only, dealt once for all runs over a count."""

import os

import pytest
from pyspark.sql import functions as F

from flowdiag import experiments, storage
from flowdiag.operators import ranker
from flowdiag.plans.policy import Fixed, LearnedEqual, Policy, Static
from flowdiag.registry import Tables
from flowdiag.sources import tables as src


class Turns(Policy):
    """Another count every round, without cutting rounds for it."""

    def next(self, iteration, observed, n_input, input_bytes, written_bytes):
        return 2 + iteration


def test_ranker_runs_without_documents(spark, sf, tmp_path):
    os.symlink(f"{sf}/lineitem.parquet", tmp_path / "lineitem.parquet")
    got = experiments.x_reduce_tasks(Tables(spark, str(tmp_path))).collect()
    assert {(r["mode"], r["n_partitions"]): r["launched"] for r in got} == {(m, n): n if m == "static" else 8 for n in (4, 16, 64) for m in ("static", "replay")}


def test_one_adjacency_for_all_runs(spark, sf, monkeypatch):
    built = []
    real = ranker.adjacency
    monkeypatch.setattr(ranker, "adjacency", lambda *a, **k: built.append(1) or real(*a, **k))
    w = experiments.Workload.of(Tables(spark, sf))
    found = [w.ranks(of)(n).count() for of in (Static, lambda n: Fixed(3), lambda n: LearnedEqual((2, 4))) for n in (2, 5)]
    assert len(set(found)) == 1 and len(built) == 1
    plain = real(src.co_purchase(Tables(spark, sf).lineitem)).select("src", F.array_sort("nbrs").alias("nbrs"), "deg")
    mine = w.adjacency(5).select("src", F.array_sort("nbrs").alias("nbrs"), "deg")
    assert plain.exceptAll(mine).isEmpty() and plain.count() == mine.count()


def test_counts_change_no_rank_and_settings_come_back(spark, sf):
    links = storage.keep(src.co_purchase(Tables(spark, sf).lineitem))
    before = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    adj = ranker.stored(ranker.adjacency(links), 3)
    want = {r["node"]: round(r["rank"], 9) for r in ranker.rank_links(links, 4).collect()}
    for policy in (Static(7), Turns()):
        assert {r["node"]: round(r["rank"], 9) for r in ranker.rank_links(links, 4, 3, policy, adj=adj).collect()} == want
    assert adj.count() > 0 and before == {k: spark.conf.get(k) for k in before}


@pytest.fixture
def small_batches(spark):
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "200")
    yield
    spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_many_links_are_ranked_packed(spark, sf, monkeypatch, small_batches):
    w = experiments.Workload.of(Tables(spark, sf))
    want = {r["node"]: round(r["rank"], 9) for r in w.ranks(Static)(3).collect()}
    monkeypatch.setattr(experiments, "PACKED_FROM", 0)
    w._many = None
    monkeypatch.setattr(ranker, "HELD", 300)  # sections of few rows, several blocks and sub-parts
    monkeypatch.setattr(ranker, "MOST_TARGETS", 1500)
    for of in (lambda n: Static(None), lambda n: LearnedEqual((2, 4))):
        assert {r["node"]: round(r["rank"], 9) for r in w.ranks(of)(3).collect()} == want
    adj = w.rounds(3)
    assert "at" in adj.columns and adj.groupBy("seg").count().count() > 1 and adj.count() == w.lists.count()
    with storage.dealt_into(spark, 7):
        blocks = ranker.sums(storage.keep(ranker.initial(adj)), adj, 7)
    text = blocks._jdf.queryExecution().toString().split("== Physical Plan ==")[1]
    assert text.count("Exchange") <= 1 and "Generate" not in text  # ranks move, links neither move nor become rows
    assert blocks.count() < w.lists.agg(F.sum("deg")).first()[0] // 5


def test_packed_rounds_in_any_order_with_nodes_that_leave(spark, monkeypatch, small_batches):
    edges = [(1, 2), (2, 3), (2, -4), (-4, 1), (3, 3), (5, 6), (5, 2), (6, 7)] + [(9, 100 + i) for i in range(40)] + [(100, 9)]
    links = spark.createDataFrame(edges + edges[:3], "src long, dst long")
    want = {k: {r["node"]: round(r["rank"], 9) for r in ranker.rank_links(links, k).collect()} for k in (1, 3)}
    monkeypatch.setattr(ranker, "HELD", 2)
    monkeypatch.setattr(ranker, "MOST_TARGETS", 4)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "2")
    adj = ranker.packed(ranker.adjacency(links, chunk=5), 2)
    turned = adj.orderBy(F.desc("src"))
    turned._flowdiag_targets = adj._flowdiag_targets
    for a in (adj, turned):
        for k in want:
            assert {r["node"]: round(r["rank"], 9) for r in ranker.rank_links(links, k, 2, Static(3), adj=a).collect()} == want[k]
    damped = lambda a: {r["node"]: round(r["rank"], 9) for r in ranker.rank_links(links, 3, 2, damping=0.8, keep_all_nodes=True, dangling="redistribute", adj=a).collect()}
    assert damped(adj) == damped(None)
    zero = ranker.received(spark.createDataFrame([(1, 0.0), (2, 1.0)], "node long, rank double"), adj, 2)
    assert {r["node"]: r["rank"] for r in zero.collect()} == {2: 0.0, 3: 0.5, -4: 0.5}
