"""Hot groups: balls of near fingerprints, hubs of the components, repeated vectors, structured vectors."""

import collections
import time

import numpy as np
from pyspark.sql import functions as F

from flowdiag.llm import ann, graph, simhash
from tests.llm.test_exact import crowded, plain_components


def ball(n, seed, most=4):
    r = np.random.default_rng(seed)
    out = {0x0123456789ABCDEF}
    while len(out) < n:
        f = 0x0123456789ABCDEF
        for b in r.choice(64, most, replace=False):
            f ^= 1 << int(b)
        out.add(f)
    return np.array(sorted(out), np.uint64)


def test_roots_are_the_components_of_each_bucket():
    fps = np.concatenate([crowded(500, 1), crowded(500, 2)]).view(np.int64)
    keys = np.repeat([3, 9], [len(crowded(500, 1)), len(crowded(500, 2))])
    a, b = simhash.near_pairs(keys, fps, 4, simhash.pivots())
    got = simhash.roots(keys, fps, 4, simhash.pivots())
    want = plain_components(len(fps), list(zip(a.tolist(), b.tolist())))
    assert len(set(zip(got.tolist(), want))) == len(set(got.tolist())) == len(set(want))


def test_ball_of_20000_in_one_bucket():
    fps = ball(20_000, 3).view(np.int64)
    began = time.process_time()
    assert len(set(simhash.roots(np.zeros(len(fps), np.int64), fps, 4, simhash.pivots()).tolist())) == 1
    assert time.process_time() - began < 30


def test_split_buckets_lose_no_link(spark):
    fps = crowded(1500, 5)
    pairs = [(i, int(j) + i + 1) for i in range(len(fps)) for j in np.flatnonzero(np.bitwise_count(fps[i] ^ fps[i + 1 :]) <= 4)]
    roots = plain_components(len(fps), pairs)
    signed = fps.view(np.int64)
    frame = spark.createDataFrame([(int(f),) for f in signed], "fp long")
    named = {r["node"]: r["root"] for r in graph.components(simhash.links(frame, 4, hot=30)).collect()}
    classes = collections.defaultdict(set)
    for f, c in zip(signed.tolist(), roots):
        classes[c].add(f)
    for members in classes.values():
        assert {named.get(f, f) for f in members} == {min(members)}
    dealt = simhash.dealt(frame, 4, 30).groupBy("key").count().agg(F.max("count")).first()[0]
    assert dealt < simhash.dealt(frame, 4, 10**9).groupBy("key").count().agg(F.max("count")).first()[0]


def test_hubs(spark, monkeypatch):
    monkeypatch.setattr(graph, "HUB", 3)
    edges = [(1000, i) for i in range(200)] + [(i, 5000 + i) for i in range(0, 200, 3)] + [(7000, 7001), (7001, 7000), (None, 4), (9, 9)]
    got = {x["node"]: x["root"] for x in graph.components(spark.createDataFrame(edges, "a long, b long").withColumn("u", F.lit("clash"))).collect()}
    want = {i: 0 for i in [*range(1, 200), 1000, *[5000 + i for i in range(0, 200, 3)]]} | {7001: 7000}
    assert got == want
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_repeated_vectors(spark):
    rows = [(0, [1.0, 0.0])] * 3 + [(i, [1.0, float(i)]) for i in range(1, 13) for _ in range(2)] + [(5, [9.0, 9.0])]
    out = ann.digest(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()
    assert [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in sorted(out)] == [(0, i, i, float(i)) for i in range(1, 11)]


def test_structured_vectors_need_few_leaves(spark):
    r = np.random.default_rng(8)
    # A tree of groups: 30 centres, 10 in each, 20 vectors around each of these.
    centres = np.repeat(r.normal(0, 10, (30, 16)), 10, 0) + r.normal(0, 2, (300, 16))
    x = np.repeat(centres, 20, 0) + r.normal(0, 0.4, (6000, 16))
    x = x[r.permutation(len(x))]
    vectors = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, v array<double>")
    index = ann.fit(vectors, sample=1500, per_part=50, leaf=150, depth=2)
    assert index.deeper and index.parts > 20
    queries = vectors.where("vec_id % 100 = 0")
    got = collections.defaultdict(set)
    for row in ann.search(vectors, queries, index, 10, block=100, ask=7).collect():
        got[row["query_id"]].add(row["vec_id"])
    hits = 0
    for q, found in got.items():
        d = ((x - x[q]) ** 2).sum(1)
        d[q] = np.inf
        hits += len(found & set(np.argsort(d)[:10].tolist()))
    assert len(got) == 60 and hits >= 0.9 * 600
    home = ann.routed(vectors, index, 1).groupBy("part").count()
    visited = ann.routed(queries, index, index.probes).join(home, "part").agg(F.sum("count")).first()[0]
    assert visited < 0.2 * 60 * len(x)
