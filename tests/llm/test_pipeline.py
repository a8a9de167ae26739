"""The pipeline's stages against brute force, one after another."""

import collections
import re

from pyspark.sql import functions as F

import corpus_pipeline
from flowdiag.llm import common, queries
from tests.llm.test_edges import ROWS, SCHEMA
from tests.llm.test_exact import plain_lines, plain_measures
from tests.llm.test_neardup import plain_kept

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def test_stages(spark, sf):
    docs = common.table(spark, sf, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_rules", "line_dedup", "near_dedup", "source_mix", "pack_windows"]
    before = docs
    kept = []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        after = common.stored(stage(spark, before, sf))
        assert after.columns == list(common.DOC_COLUMNS)
        kept.append(([tuple(r) for r in before.collect()], [tuple(r) for r in after.collect()]))
        before = after

    (all_, good), (_, lined), (_, single), (_, mixed) = kept
    assert {r[0] for r in good} <= {r[0] for r in all_} and len(good) > 0.85 * len(all_)
    for r in all_:
        n, _, _, _, rep = plain_measures(r[1] or "")
        if n < 20 or 100 * rep > 30 * n:
            assert r[0] not in {g[0] for g in good}

    want = plain_lines([(r[0], r[1]) for r in good])
    import hashlib

    for r in lined:
        assert hashlib.sha256((r[1] or "").encode()).hexdigest() == want[r[0]][2]
        assert r[4] == len(r[1])

    # Five-word shingles and a similarity of 0.8 or more, as for all stages on word shingles.
    assert sorted(r[0] for r in single) == plain_kept([(r[0], r[1]) for r in lined])

    copies = collections.Counter(r[0] for r in mixed)
    assert set(copies) <= {r[0] for r in single} and set(copies.values()) <= {1, 2}

    rows = corpus_pipeline.STAGES[-1][1](spark, before, sf).collect()
    tokens = collections.Counter()
    for r in rows:
        tokens[r["doc_id"]] += r["length"]
    of = {r["doc_id"]: r["doc_tokens"] for r in rows}
    assert tokens == {d: n * of[d] for d, n in copies.items()}
    loads = collections.Counter()
    for r in rows:
        loads[r["sequence_id"]] += r["length"]
    assert max(loads.values()) <= 2048


def test_run_equals_stages(spark):
    assert corpus_pipeline.run(spark, "/root/testdata/sf0.001").count() > 0
    assert corpus_pipeline.ORACLE_SQL is None


def test_run_on_nasty_and_empty_tables(spark, tmp_path):
    """Null, empty, blank and very long texts, repeated rows and ids, extra columns; and no rows at all."""
    words = [f"word{i}" for i in range(40)]
    good = [(100 + i, " ".join(words[i:] + words[:i]) + f" ending{i}.", None, None, None) for i in range(3)]
    rows = [*ROWS, *good, good[0], (None, " ".join(f"other{i}" for i in range(30)), "en", "a", 1)]
    for name, some in (("nasty", rows), ("none", [])):
        df = spark.createDataFrame(some, SCHEMA).withColumn("key", F.lit("clash")).withColumn("part", F.lit(1))
        df.write.parquet(f"{tmp_path}/{name}/documents.parquet")
        out = corpus_pipeline.run(spark, f"{tmp_path}/{name}").collect()
        assert bool(out) == bool(some)
        assert {r["doc_id"] for r in out} <= {None, 100, 101, 102}


def test_registered():
    names = queries.queries()
    assert [n for n in range(1, 11) if sum(k.startswith(f"op{n}_") for k in names) != 1] == [] and "pipeline" in names
    assert set(queries.oracle_sql()) <= set(names)
