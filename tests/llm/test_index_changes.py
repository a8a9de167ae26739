"""Incremental line index: only changed keys are counted, and the result is that of an index built anew."""

import random

from pyspark.sql import functions as F

from flowdiag.llm import linededup
from tests.llm.test_exact import plain_lines


def frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string")


def docs(seed, n):
    r = random.Random(seed)
    shared = [f"shared line number {i} that is surely long enough" for i in range(12)]
    return [(i, "\n".join(r.choice(shared) if r.random() < 0.6 else f"line {r.random()} of its own, long enough too" for _ in range(r.randint(1, 9)))) for i in range(n)]


def kept(index, spark, rows):
    out = linededup.trim(frame(spark, rows), index)
    return {r["doc_id"]: (r["n_lines"], r["n_dropped"], r["h"]) for r in out.withColumn("h", F.sha2("kept_text", 256)).collect()}


def test_changes_equal_a_new_index(spark):
    rows = docs(1, 60)
    index = linededup.LineIndex.build(frame(spark, rows[:30])).insert(frame(spark, rows[30:]))
    assert kept(index, spark, rows) == plain_lines(rows)
    left = [r for r in rows if r[0] % 3]
    index = index.delete(frame(spark, [r for r in rows if r[0] % 3 == 0])).compact()
    assert kept(index, spark, left) == plain_lines(left)
    fresh = linededup.LineIndex.build(frame(spark, left))
    table = lambda x: sorted(map(tuple, x.frequent.collect()))
    assert table(index) == table(fresh)


def test_many_ids_are_joined(spark, monkeypatch):
    monkeypatch.setattr(linededup, "MOST_IDS", 0)
    rows = docs(2, 40)
    index = linededup.LineIndex.build(frame(spark, rows[:25])).insert(frame(spark, rows[25:]))
    assert kept(index, spark, rows) == plain_lines(rows)


def test_shards_grow(spark, monkeypatch):
    monkeypatch.setattr(linededup, "SHARD_KEYS", 0.05)
    rows = docs(3, 40)
    index = linededup.LineIndex.build(frame(spark, rows))
    assert index.shards > 64 and kept(index, spark, rows) == plain_lines(rows)


def test_repeated_ids_with_other_texts(spark):
    line = "one line that is long enough to be a key of its own"
    rows = [(i, line + "\nx") for i in range(6)] + [(0, "y\n" + line)]
    out = sorted((r["doc_id"], r["kept_text"]) for r in linededup.trim(frame(spark, rows), linededup.LineIndex.build(frame(spark, rows))).collect())
    assert out == [(0, "x"), (0, "y"), *[(i, "x") for i in range(1, 5)], (5, line + "\nx")]
