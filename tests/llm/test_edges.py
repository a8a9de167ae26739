"""Nulls, empty and very long texts, ties, repeated rows, empty tables and clashing extra columns, for every operator."""

import pytest
from pyspark.sql import functions as F

from flowdiag.llm import ann, language, linededup, mixing, packing, quality, rules, secrets, simhash, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LABELS = "doc_id long, quality int, toxic int"
LONG = ("lorem ipsum dolor sit amet, " * 40 + "\n") * 400

ROWS = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, " \t\r\n\x0b\x0c ", "en", "a", 8), (4, LONG, "en", "a", len(LONG)), (5, LONG, "de", None, len(LONG)),
    (6, "same text here", "fr", "b", 14), (6, "same text here", "fr", "b", 14), (7, "!!! ... 123", None, "b", 11), (8, "éß \U0001f600 x y   z", "es", "\U0001f600", 12), (None, "no id at all", "en", "a", 12),
]
#: Names that operators use inside; none of them may be taken from the input.
CLASH = ("score", "size", "key", "part", "fp", "k1", "k2", "word", "n_words", "kept", "target", "spans", "_weight", "y", "label", "u", "v", "n", "batch", "copies")


@pytest.fixture(scope="module")
def nasty(spark):
    df = spark.createDataFrame(ROWS, SCHEMA)
    return df.select("*", *[F.lit("clash").alias(c) for c in CLASH])


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, i % 2, (i // 2) % 2) for i in range(1, 9)] + [(None, 1, 1), (4, None, None)], LABELS)


def tokenizer():
    from flowdiag import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


DIGESTS = {
    "op1": lambda d, l: secrets.digest(secrets.scan(d)),
    "op2": lambda d, l: toxicity.digest(d, l),
    "op5": lambda d, l: mixing.digest(mixing.mix(d)),
    "op6": lambda d, l: linededup.digest(d),
    "op7": lambda d, l: rules.verdicts(d),
    "op8": lambda d, l: quality.digest(d, l),
    "op9": lambda d, l: language.digest(d),
    "op10": lambda d, l: simhash.digest(d),
}
SCORED = {"op2": "score", "op8": "score", "op9": "score"}


@pytest.mark.parametrize("op", DIGESTS)
def test_every_row_once(op, nasty, labels):
    rows = DIGESTS[op](nasty, labels).collect()
    ids = sorted((r["doc_id"] is None, r["doc_id"]) for r in rows)
    assert ids == sorted((r[0] is None, r[0]) for r in ROWS)
    if op in SCORED:
        assert all(0 <= r[SCORED[op]] <= 1 for r in rows)


@pytest.mark.parametrize("op", DIGESTS)
def test_empty_table(op, empty, labels):
    assert DIGESTS[op](empty, labels).count() == 0


@pytest.mark.parametrize("op", ["op2", "op8"])
def test_no_labels(op, nasty, labels):
    assert DIGESTS[op](nasty, labels.where("false")).count() == len(ROWS)


def test_packing_edges(nasty, empty):
    rows = packing.pack(nasty, tokenizer()).collect()
    assert sorted({str(r["doc_id"]) for r in rows}) == sorted({str(r[0]) for r in ROWS})
    # A null, an empty and a blank text are one end token each.
    assert all(r["doc_tokens"] == 1 and r["length"] == 1 for r in rows if r["doc_id"] in (1, 2, 3))
    assert packing.pack(empty, tokenizer()).count() == 0


def test_stage_forms_keep_document_columns(nasty, empty):
    for stage in (rules.keep_good, linededup.keep_lines, simhash.keep_first, mixing.keep_mixed):
        assert stage(nasty).columns == ["doc_id", "text", "lang", "source", "n_chars"]
        stage(nasty).collect()
        assert stage(empty).count() == 0


def test_language_of_texts_without_letters(nasty):
    rows = {r["doc_id"]: r for r in language.digest(nasty).collect()}
    assert all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 for i in (1, 2, 3, 7))
    assert rows[4]["lang_pred"] != "und"


def test_copies_share_fate(nasty):
    by = {}
    for r in simhash.digest(nasty).collect():
        by.setdefault(r["doc_id"], set()).add((r["fingerprint"], r["component_id"]))
    assert by[1] == by[2] == by[3] == {("0" * 16, 1)}
    assert by[4] == by[5] and {c for _, c in by[5]} == {4}


VECTORS = "vec_id long, embedding array<float>, label int"


def test_vector_edges(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0], 1), (100, [0.0, 1.0], 1), (1, [1.0, 0.0], 1), (2, [1.0, 0.0], 1), (3, None, 1), (4, [0.0, 0.0], 1), (5, [nan, 1.0], 1), (6, [inf, 1.0], 1), (7, [None, 1.0], 1), (8, [1.0], 1), (200, None, 0)]
    df = spark.createDataFrame(rows, VECTORS).withColumn("part", F.lit("clash"))
    out = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in ann.digest(df).collect()}
    assert out == {(0, 1): (1, 0.0), (0, 2): (2, 0.0), (0, 3): (100, 2**0.5), (100, 1): (0, 2**0.5), (100, 2): (1, 2**0.5), (100, 3): (2, 2**0.5)}
    assert ann.digest(spark.createDataFrame([], VECTORS)).count() == 0
