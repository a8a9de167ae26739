"""The near-dedup stage finds by fingerprints and pivot tables first, and the rest exactly."""

import numpy as np

from flowdiag.llm import neardup, simhash
from tests.llm.test_neardup import frame, plain_kept


def copies(r, base, most):
    out = list(base)
    for i in r.choice(len(base), r.integers(0, most), replace=False):
        out[i] = f"x{r.integers(1 << 30)}"
    return " ".join(out)


def test_pairs_are_near_and_connect_what_is(spark):
    fps = np.random.default_rng(1).integers(0, 2**63, 40, dtype=np.uint64)
    fps = np.unique(np.concatenate([fps, *(fps ^ np.uint64(m) for m in (1, 3 << 20, 0xF << 40))]))
    df = spark.createDataFrame([(int(x),) for x in fps.view(np.int64)], "fp long")
    got = np.array([(r["a"], r["b"]) for r in simhash.near_fingerprints(df).collect()], np.int64).view(np.uint64)
    assert (np.bitwise_count(got[:, 0] ^ got[:, 1]) <= 4).all()
    at = {int(x): i for i, x in enumerate(fps)}
    root = simhash.stars(*(np.array([at[int(x)] for x in c]) for c in got.T), len(fps))
    x, y = np.nonzero(np.bitwise_count(fps[:, None] ^ fps[None, :]) <= 4)
    assert (root[x] == root[y]).all() and len(got) < len(x)


def test_stage_is_led_by_fingerprints(spark, monkeypatch):
    """Without the exact way the stage still finds copies by their fingerprints alone, and never a wrong one."""
    r = np.random.default_rng(7)
    texts = [copies(r, [f"c{c}w{i}" for i in range(400)], 3) for c in range(6) for _ in range(8)] + ["", "one two"]
    df = frame(spark, texts)
    want = plain_kept(list(enumerate(texts)))
    assert sorted(x[0] for x in simhash.keep_first(df).collect()) == want
    monkeypatch.setattr(neardup, "candidates", lambda met, low, high: met.select("key").selectExpr("key as a", "key as b").limit(0))
    led = {x[0] for x in simhash.keep_first(df).collect()}
    assert set(want) <= led and len(led) < len(texts) // 2
