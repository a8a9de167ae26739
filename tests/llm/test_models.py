"""Held-out accuracy, gradients and compiled forms of the trained models."""

import numpy as np
import pyarrow as pa
import pytest

from flowdiag.llm import common, language, quality, toxicity

LARGE = "/root/testdata/sf0.1"


def confusion(spark, scored, label):
    rows = scored.join(common.table(spark, LARGE, "labels"), "doc_id").where("held_out").select("predicted", label).collect()
    y, p = np.array([r[label] for r in rows]), np.array([r["predicted"] for r in rows])
    return p[y == 1].mean(), p[y == 0].mean()


def test_toxicity_held_out(spark):
    hit, false = confusion(spark, toxicity.digest(common.table(spark, LARGE, "documents"), common.table(spark, LARGE, "labels")), "toxic")
    assert hit > 0.75 and false < 0.05


def test_quality_held_out(spark):
    kept, false = confusion(spark, quality.digest(common.table(spark, LARGE, "documents"), common.table(spark, LARGE, "labels")), "quality")
    assert kept > 0.97 and false < 0.1


def test_language_held_out(spark):
    docs = common.table(spark, LARGE, "documents")
    rows = language.digest(docs).where("held_out").join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert np.mean([r["lang_pred"] == r["lang"] for r in rows]) > 0.96


def test_recurrent_gradient():
    r = np.random.default_rng(0)
    cell = language.Cell(r.normal(0, 0.5, (256, 9)), r.normal(0, 0.5, (3, 9)))
    rows, pull = r.integers(97, 100, (5, 6)).astype(np.uint8), r.normal(0, 1, (6, 5, 3))

    def loss():
        # float64 throughout, so that differences are exact enough
        h, total = np.zeros((5, 3)), 0.0
        for t in range(6):
            x = cell.table[rows[:, t]]
            g = language.sigmoid(x[:, :6] + h @ cell.loop[:, :6])
            c = np.tanh(x[:, 6:] + (g[:, 3:] * h) @ cell.loop[:, 6:])
            h = h + g[:, :3] * (c - h)
            total += (h * pull[t]).sum()
        return total

    states, saved = cell.forward(rows)
    d_table, d_loop = cell.backward(rows, saved, pull)
    for param, grad, at in ((cell.loop, d_loop, (1, 2)), (cell.loop, d_loop, (2, 7)), (cell.table, d_table, (98, 4)), (cell.table, d_table, (97, 8))):
        keep, eps = param[at], 1e-5
        param[at] = keep + eps
        up = loss()
        param[at] = keep - eps
        down = loss()
        param[at] = keep
        assert grad[at] == pytest.approx((up - down) / (2 * eps), rel=1e-3, abs=1e-4)


def test_every_byte_is_labelled():
    model = language.BiGru.fresh(("a", "b"), 1)
    words = ["x", "éé", "y" * 100]
    sums = model.word_sums(words)
    assert sums.sum(1) == pytest.approx([1, 4, 100], rel=1e-5)
    # A word's labels don't depend on what else is in the batch.
    assert model.word_sums(["x"])[0] == pytest.approx(sums[0], rel=1e-5)


def test_pooled_responses_match_a_plain_loop():
    model = toxicity.Cnn.fresh(2)
    texts = ["", "one", "one two three four", "a b " * 50]
    t = toxicity.hashed(pa.array(texts))
    z, at = model.pooled(t, places=True)
    for i in range(len(texts)):
        words = t.ids[t.first[i] : t.first[i] + t.count[i] + 2]
        e = model.embedding[t.vocabulary[words]].sum(1)
        for k, f in enumerate(model.filters):
            plain = np.stack([sum(e[p + j] @ f[j] for j in range(len(f))) for p in range(t.count[i])])
            assert z[i, 8 * k : 8 * k + 8] - model.bias[8 * k : 8 * k + 8] == pytest.approx(plain.max(0), abs=1e-5)
            assert (at[i, 8 * k : 8 * k + 8] - t.first[i]).tolist() == plain.argmax(0).tolist()


def test_words_late_in_a_long_text_count():
    model = toxicity.fit([("good fine words " * 20 + ("vile" if i % 2 else "nice"), i % 2) for i in range(200)])
    long = "good fine words " * 5000
    scores = model.scores(toxicity.hashed(pa.array([long + "vile", long + "nice"])))
    assert scores[0] >= 0.7 > scores[1]


def test_compiled_rules_equal_the_ensemble(spark, sf):
    docs = common.table(spark, sf, "documents")
    model = quality.fit(*quality.training_rows(docs, common.table(spark, sf, "labels"), "quality", 500))
    assert 0 < len(model.rules) < 200
    rows = quality.measured(docs, "doc_id").select(*quality.NAMES, model.column().alias("s")).collect()
    x = np.array([[r[n] for n in quality.NAMES] for r in rows], float)
    assert np.array([r["s"] for r in rows]) == pytest.approx(1 / (1 + np.exp(-model.logits(x))), abs=1e-9)


def test_lasso_is_sparse():
    r = np.random.default_rng(1)
    z = (r.random((500, 40)) < 0.5).astype(float)
    y = (z[:, 3] > 0).astype(float)
    w, _ = quality.lasso_logistic(z, y, 0.01)
    assert abs(w[3]) > 1 and (np.abs(w) > 1e-6).sum() < 10
