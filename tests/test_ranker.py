import pytest

from flowdiag.operators import ranker
from flowdiag.plans.policy import ElasticSimilar, Fixed, LearnedEqual, Observation, Static, first_partitions, next_partitions
from flowdiag.registry import Tables
from flowdiag.sources import tables as src

E = "src long, dst long"
RING = [(1, 2), (2, 3), (3, 1), (1, 3)]


def ranks(df):
    return {r["node"]: r["rank"] for r in df.collect()}


def plain(edges, n):
    out = {}
    for a, b in edges:
        out.setdefault(a, []).append(b)
    rank = {a: 1.0 for a in out}
    for _ in range(n):
        new = {}
        for a, nbrs in out.items():
            for b in nbrs:
                if a in rank:
                    new[b] = new.get(b, 0) + rank[a] / len(nbrs)
        rank = new
    return rank


@pytest.mark.parametrize("policy", [None, Static(3), Fixed(2), LearnedEqual((1, 2)), ElasticSimilar(2)])
def test_matches_plain_loop_under_every_policy(spark, policy):
    got = ranks(ranker.rank_links(spark.createDataFrame(RING, E), 7, 2, policy))
    assert got == pytest.approx(plain(RING, 7))


def test_dangling_mass_is_lost_by_default(spark):
    links = spark.createDataFrame([(1, 2)], E)
    assert ranks(ranker.rank_links(links, 1)) == {2: 1.0}
    assert ranks(ranker.rank_links(links, 2)) == {}
    kept = ranks(ranker.rank_links(links, 3, damping=0.8, keep_all_nodes=True, dangling="redistribute"))
    assert sum(kept.values()) == pytest.approx(2.0)


def test_mass_is_kept_without_dangling_nodes(spark, sf):
    t = Tables(spark, sf)
    for links, total in ((src.co_purchase(t.lineitem), 2000.0), (src.customer_supplier(t.orders, t.lineitem), 1600.0)):
        row = ranker.mass(ranker.rank_links(links, 4)).first()
        assert row["mass"] == pytest.approx(total)


def test_settles_and_oscillates_as_known(spark, sf):
    t = Tables(spark, sf)
    best = lambda links, n: ranker.top(ranker.rank_links(links, n), 1).first()["rank"]
    assert best(src.co_purchase(t.lineitem), 7) == pytest.approx(1.78002, abs=1e-4)
    assert [round(best(src.customer_supplier(t.orders, t.lineitem), n), 2) for n in (1, 2, 3)] == [16.86, 2.07, 16.64]


def test_hubs_are_split(spark, monkeypatch):
    edges = [(1, i) for i in range(2, 40)] + [(i, 1) for i in range(2, 40)] + [(2, 3), (2, 3)]
    links = spark.createDataFrame(edges, E)
    adj = ranker.adjacency(links, chunk=5)
    assert adj.where("src = 1").count() > 4 and {r["deg"] for r in adj.where("src = 1").collect()} == {38}
    whole = ranks(ranker.rank_links(links, 4))
    monkeypatch.setattr(ranker, "adjacency", lambda links, n=None: adj)
    assert ranks(ranker.rank_links(links, 4)) == pytest.approx(whole)
    assert whole == pytest.approx(plain(sorted(set(edges)), 4))


def test_sums_inside_tasks(spark, monkeypatch):
    monkeypatch.setattr(ranker, "HELD", 3)
    shares = spark.createDataFrame([(i % 3, 1.0) for i in range(30)], "dst long, share double").coalesce(1)
    held = ranker.combined(shares)
    assert held.count() <= 30 and {r["dst"]: r["s"] for r in held.groupBy("dst").sum("share").withColumnRenamed("sum(share)", "s").collect()} == {0: 10.0, 1: 10.0, 2: 10.0}


def test_tolerance_stops(spark):
    log = []
    ranker.rank_links(spark.createDataFrame(RING, E), 200, damping=0.5, tol=1e-6, log=log)
    assert 3 < len(log) < 60


def test_learned_policy_tries_then_keeps_the_fastest():
    p, seen = LearnedEqual((4, 8, 16)), []
    for seconds in (3.0, 1.0, 2.0):
        n = p.next(len(seen) + 1, seen, 0, 0, 0)
        seen.append(Observation(n, seconds, 0, 0))
    assert [o.n for o in seen] == [4, 8, 16] and p.next(4, seen, 0, 0, 0) == 8


def test_elastic_formula():
    written = {4: 70_490, 16: 212_899, 64: 606_263}
    assert [first_partitions(p, 2_472_458, w, 4) for p, w in written.items()] == [4, 4, 16]
    assert first_partitions(7, 0, 5, 4) == 7 and first_partitions(7, 10, 0, 4) == 4
    assert next_partitions(16, 100, 250) == 40 and next_partitions(16, 0, 9) == 1 and next_partitions(16, 100, 0, 4) == 4
    p = ElasticSimilar(cores=4, most=20)
    assert p.next(2, [Observation(16, 0, 10, 100)], 64, 5, 1000) == 20


def test_elastic_launches_fewer_tasks():
    p, adaptive, seen = ElasticSimilar(cores=4), 0, []
    written = [606_263, 400_000, 90_000, 8_000]
    for w in written:
        n = p.next(len(seen) + 1, seen, 64, 2_472_458, w)
        seen.append(Observation(n, 0, 2_472_458, w))
        adaptive += n
    assert 1 - adaptive / (64 * len(written)) > 0.784
