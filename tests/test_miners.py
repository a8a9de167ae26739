"""Both miners against brute force, one another, MLlib and known counts; edge cases of the threshold."""

import collections
import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from flowdiag import jobs
from flowdiag.operators import encode, forest, levelwise
from flowdiag.plans.policy import Aqe, ElasticSimilar, Fixed, Static
from flowdiag.registry import Tables
from flowdiag.sources import tables as src

TX = "tid long, items array<string>"


def brute(db, min_count):
    sets = [frozenset(x for x in items if x is not None) for _, items in db]
    out, level = {}, [frozenset([x]) for x in set().union(*sets)] if sets else []
    while level:
        counts = {s: sum(s <= t for t in sets) for s in level}
        good = {s: c for s, c in counts.items() if c > min_count}
        out |= {(",".join(sorted(s)), len(s)): c for s, c in good.items()}
        level = list({a | b for a, b in combinations(good, 2) if len(a | b) == len(a) + 1})
    return out


def mined(df):
    return {(r["itemset"], r["size"]): r["support"] for r in df.collect()}


def random_db(seed, n=40, items="abcdefgh"):
    r = random.Random(seed)
    return [(i, [r.choice(items) for _ in range(r.randint(0, 7))]) for i in range(n)]


TINY = [(1, ["a", "b", "a"]), (2, ["a", "b", "c"]), (3, ["b"]), (4, []), (5, ["c", None, "a"]), (6, ["b", "c"])]


@pytest.mark.parametrize("options", [{}, {"mu": 1}, {"mu": 3, "rho": 2}, {"mu": 0, "rho": 0}, {"clustered": True, "n_merge": 3, "n_project": 2}, {"strategy": "relational"}, {"rho": 2, "strategy": "relational"}])
@pytest.mark.parametrize("db, limit", [(TINY, 1), (random_db(1), 5)])
def test_tree_miner(spark, options, db, limit):
    assert mined(forest.mine_tree(spark.createDataFrame(db, TX), limit, **options)) == brute(db, limit)


@pytest.mark.parametrize("heavy", [0, 6, 20])
def test_heavy_trees_are_conditioned_further(spark, heavy):
    db = random_db(11, 60)
    for rho in (0, 1):
        assert mined(forest.mine_tree(spark.createDataFrame(db, TX), 3, rho=rho, heavy=heavy)) == brute(db, 3)


@pytest.mark.parametrize("n_input, policy", [(1, None), (3, Static(5)), (8, ElasticSimilar(cores=2)), (4, Fixed(3)), (4, Aqe())])
@pytest.mark.parametrize("db, limit", [(TINY, 1), (random_db(2), 4)])
def test_levelwise_miner(spark, n_input, policy, db, limit):
    assert mined(levelwise.mine_levelwise(spark.createDataFrame(db, TX), limit, n_input, policy)) == brute(db, limit)


def test_threshold_is_strict(spark):
    db = spark.createDataFrame([(i, ["a"] if i < 3 else ["a", "b"]) for i in range(5)], TX)
    assert mined(forest.mine_tree(db, 2)) == {("a", 1): 5}
    assert mined(forest.mine_tree(db, 1)) == {("a", 1): 5, ("b", 1): 2, ("a,b", 2): 2}


@pytest.mark.parametrize("miner", [forest.mine_tree, levelwise.mine_levelwise])
def test_nothing_frequent(spark, miner):
    assert mined(miner(spark.createDataFrame([], TX), 0)) == {}
    assert mined(miner(spark.createDataFrame(TINY, TX), 100)) == {}
    assert mined(miner(spark.createDataFrame([(1, ["x", "y"])], TX), 0)) == {("x", 1): 1, ("y", 1): 1, ("x,y", 2): 1}


def test_known_counts(spark, sf):
    tx = src.sentences(Tables(spark, sf).documents)
    for limit, want in ((756, {1: 39, 2: 33, 3: 7}), (378, {1: 73, 2: 115, 3: 53, 4: 6})):
        assert collections.Counter(r["size"] for r in forest.mine_tree(tx, limit).collect()) == want


def test_agrees_with_mllib(spark, sf):
    from pyspark.ml.fpm import FPGrowth

    tx = src.brand_baskets(Tables(spark, sf).lineitem, Tables(spark, sf).part)
    limit = encode.from_fraction(0.01, tx.count())
    model = FPGrowth(itemsCol="items", minSupport=0.01).fit(tx)
    other = {(",".join(sorted(r["items"])), len(r["items"])): r["freq"] for r in model.freqItemsets.collect() if r["freq"] > limit}
    assert mined(forest.mine_tree(tx, limit)) == other


def test_level_sizes_rise_then_fall(spark, sf):
    t = Tables(spark, sf)
    tx = src.sentences(t.documents)
    items = encode.frequent_items(tx, 189)
    log = []
    levelwise.mine_codes(encode.encode(tx, items), 189, 16, None, F.floor(F.col("tid") / src.SPREAD) % 16, log)
    assert [row[1] for row in log] == [2622, 5343, 3856, 992, 48]
    assert [row[2] for row in log][:4] == [72334, 71007, 27104, 3600]


def test_replication_grows_with_partitions(spark, sf):
    tx = src.sentences(Tables(spark, sf).documents)
    paths = encode.encode(tx, encode.frequent_items(tx, 378))
    doc = F.floor(F.col("tid") / src.SPREAD)
    lists = [levelwise.verticalise(levelwise.partitioned(paths, n, doc % n)).count() for n in (4, 16, 64)]
    assert lists == [292, 1168, 4452]


def test_large_dictionaries_are_joined(spark, monkeypatch):
    tx = spark.createDataFrame(random_db(7), TX)
    items = encode.frequent_items(tx, 2)
    small = sorted((r["tid"], tuple(r["path"])) for r in encode.encode(tx, items).collect())
    monkeypatch.setattr(encode, "BROADCAST_ITEMS", 1)
    assert sorted((r["tid"], tuple(r["path"])) for r in encode.encode(tx, items).collect()) == small


def test_local_trees_flush(spark):
    tx = spark.createDataFrame(random_db(3, 200), TX)
    paths = encode.encode(tx, encode.frequent_items(tx, 1))
    sums = lambda df: sorted((tuple(r["path"]), r["cnt"]) for r in df.groupBy("path").agg(F.sum("cnt").alias("cnt")).collect())
    assert sums(forest.local(paths, most=3)) == sums(forest.local(paths)) == sums(forest.counted(paths))


def test_bitmaps_equal_lists(spark):
    tx = spark.createDataFrame(random_db(4), TX)
    lists = levelwise.verticalise(levelwise.partitioned(encode.encode(tx, encode.frequent_items(tx, 1)), 2))
    a = {(r["part"], tuple(r["itemset"])): len(r["tids"]) for r in levelwise.extend(lists).collect()}
    b = levelwise.extend_bitmaps(levelwise.bitmap_lists(lists)).groupBy("part", "itemset").agg(F.sum(F.bitmap_count("bits")).alias("n")).collect()
    assert a == {(r["part"], tuple(r["itemset"])): r["n"] for r in b}


@pytest.mark.parametrize("form", ["array", "bitmap", "difference"])
@pytest.mark.parametrize("db, limit", [(TINY, 0), (random_db(5, 60), 3)])
def test_levelwise_forms(spark, form, db, limit):
    assert mined(levelwise.mine_levelwise(spark.createDataFrame(db, TX), limit, 3, tids=form)) == brute(db, limit)


def test_input_partitions_as_they_lie(spark):
    db = random_db(8, 60)
    assert mined(levelwise.mine_levelwise(spark.createDataFrame(db, TX), 3, None)) == brute(db, 3)


def test_many_frequent_sets_are_joined(spark, monkeypatch):
    monkeypatch.setattr(levelwise, "BROADCAST_SETS", 0)
    db = random_db(2)
    assert mined(levelwise.mine_levelwise(spark.createDataFrame(db, TX), 4, 3)) == brute(db, 4)


def test_classes_go_on_in_the_next_batch(spark, monkeypatch):
    monkeypatch.setattr(levelwise, "BATCH", 2)
    db = random_db(9, 50)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 3)
    try:
        assert mined(levelwise.mine_levelwise(spark.createDataFrame(db, TX), 3, 2)) == brute(db, 3)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_queries_use_the_sentences(spark):
    assert jobs.threshold(spark.createDataFrame(TINY, TX), 0.5) == 3
