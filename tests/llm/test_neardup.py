"""The near-dedup stage against brute-force Jaccard similarity, and its crowded buckets."""

import numpy as np

from flowdiag.llm import common, neardup, simhash
from tests.llm.test_exact import plain_components


def plain_sets(text):
    words = (text or "").encode().lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def plain_kept(rows):
    """Smallest doc_id of each class, by comparing all pairs."""
    rows = sorted(rows)
    sets = [plain_sets(r[1]) for r in rows]
    ids = {}
    arrays = [np.array(sorted(ids.setdefault(x, len(ids)) for x in s), np.int64) for s in sets]
    pairs = []
    for i, a in enumerate(arrays):
        mine = np.zeros(len(ids), bool)
        mine[a] = True
        for j in range(i + 1, len(arrays)):
            b = arrays[j]
            if 5 * min(len(a), len(b)) < 4 * max(len(a), len(b)):
                continue
            common_ = int(mine[b].sum())
            if 5 * common_ >= 4 * (len(a) + len(b) - common_):
                pairs.append((i, j))
    return sorted({rows[c][0] for c in plain_components(len(rows), pairs)})


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")


def test_stage_equals_brute_force(spark, sf):
    docs = common.table(spark, sf, "documents")
    got = sorted(r[0] for r in simhash.keep_first(docs).select("doc_id").collect())
    assert got == plain_kept([(r[0], r[1]) for r in docs.select("doc_id", "text").collect()])


def test_ordinary_near_copies_go(spark):
    words = [f"w{i}" for i in range(200)]
    near, far = list(words), list(words)
    for i in (30, 90, 150):
        near[i] = "other"
    for i in (20, 60, 100, 140, 180):
        far[i] = "else"
    texts = [" ".join(x) for x in (words, near, far)]
    assert [len(plain_sets(texts[0]) & plain_sets(t)) for t in texts[1:]] == [181, 171]  # 0.86 and 0.77
    assert sorted(r[0] for r in simhash.keep_first(frame(spark, texts)).collect()) == [0, 2]


def test_crowd_of_copies(spark, monkeypatch):
    """Buckets beyond the first window; sample and window small, so that order and later rounds take part."""
    monkeypatch.setattr(neardup, "WINDOW", 2)
    r = np.random.default_rng(3)
    texts = []
    for c in range(3):
        base = [f"c{c}w{i}" for i in range(120)] + [f"p{i}" for i in range(60)]
        for _ in range(50):
            copy = list(base)
            for i in r.choice(120, r.integers(0, 7), replace=False):
                copy[i] = f"x{r.integers(1 << 30)}"
            texts.append(" ".join(copy))
    texts += ["", " ", "one two", "one two", "one three"]
    df = frame(spark, texts)
    got = sorted(x[0] for x in simhash.keep_first(df).collect())
    want = plain_kept(list(enumerate(texts)))
    assert got == want and 3 < len(want) < 120
