"""Sparse rule ensemble for text quality, compiled into Spark columns.

Shallow trees are boosted on per-document statistics of a bounded labelled sample; every path from a
root to a node is a conjunctive rule.  A logistic model over the rules with an L1 penalty keeps few of
them, and these become one column expression, so scoring stays inside the JVM.

Cost: statistics and score are one narrow pass; the fit reads ``per_class`` documents a label.
Defined results: a null or empty text has statistics 0 and is scored like any other; repeated rows
score alike; other columns are ignored.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

SCORE_AT_THRESHOLD = 0.3
#: Conditions of a rule: (statistic, whether it must exceed, threshold).
Rule = tuple[tuple[str, bool, float], ...]


def statistics(text: Column) -> dict[str, Column]:
    """Doubles; ratios of 0 / 0 are 0."""
    n_chars = F.length(text).cast("double")
    without = lambda pattern: n_chars - F.length(F.regexp_replace(text, pattern, ""))
    per_char = lambda x: x / F.greatest(n_chars, F.lit(1.0))

    def of_words(ws: Column) -> Column:
        n = F.size(ws).cast("double")
        least = F.greatest(n, F.lit(1.0))
        return F.struct(n.alias("n"), (F.size(F.array_distinct(ws)) / least).alias("distinct"))

    def of_lines(ls: Column) -> Column:
        n = F.size(ls).cast("double")
        return F.struct(n.alias("n"), (F.size(F.array_distinct(ls)) / F.greatest(n, F.lit(1.0))).alias("distinct"))

    return {
        "_words": common.let(common.words(text), of_words),
        "_lines": common.let(F.split(text, "\n"), of_lines),
        "n_chars": n_chars,
        "symbols": per_char(without("[#*$%&|<>]+")),
        "upper": per_char(without("\\p{Lu}+")),
        "digits": per_char(without("[0-9]+")),
        "bangs": per_char(without("[!]+")),
        "stops": per_char(without("[.]+")),
        "blanks": per_char(without(f"{common.WHITE}+")),
    }


NAMES = ("n_words", "distinct_words", "n_lines", "distinct_lines", "n_chars", "symbols", "upper", "digits", "bangs", "stops", "blanks")


def measured(docs: DataFrame, *keep: str) -> DataFrame:
    """keep columns plus the statistics of ``NAMES``."""
    s = statistics(F.coalesce("text", F.lit("")))
    wide = docs.select(*keep, *[c.alias(k) for k, c in s.items()])
    return wide.select(
        *keep, F.col("_words.n").alias("n_words"), F.col("_words.distinct").alias("distinct_words"), F.col("_lines.n").alias("n_lines"), F.col("_lines.distinct").alias("distinct_lines"), *[k for k in s if k[0] != "_"]
    )


def grow(x: np.ndarray, residual: np.ndarray, cuts: list[np.ndarray], depth: int, least: int) -> list[tuple[np.ndarray, tuple]]:
    """Nodes of one regression tree as (rows, path); a path lists (column, exceeds, threshold)."""
    nodes, todo = [], [(np.arange(len(x)), ())]
    while todo:
        rows, path = todo.pop()
        if path:
            nodes.append((rows, path))
        if len(path) == depth or len(rows) < 2 * least:
            continue
        r = residual[rows]
        best = (1e-9, None)
        for j, c in enumerate(cuts):
            place = np.searchsorted(c, x[rows, j], side="left")  # x > c[k] iff place > k
            n = np.cumsum(np.bincount(place, minlength=len(c) + 1))[:-1]
            s = np.cumsum(np.bincount(place, weights=r, minlength=len(c) + 1))[:-1]
            ok = (n >= least) & (len(rows) - n >= least)
            if ok.any():
                gain = np.where(ok, s**2 / np.maximum(n, 1) + (r.sum() - s) ** 2 / np.maximum(len(rows) - n, 1), -1) - r.sum() ** 2 / len(rows)
                k = int(gain.argmax())
                if gain[k] > best[0]:
                    best = (gain[k], (j, float(c[k])))
        if best[1]:
            j, t = best[1]
            over = x[rows, j] > t
            todo += [(rows[over], (*path, (j, True, t))), (rows[~over], (*path, (j, False, t)))]
    return nodes


def simplified(path: tuple) -> Rule:
    """One bound a statistic and side: the tightest."""
    bounds: dict[tuple[int, bool], float] = {}
    for j, over, t in path:
        bounds[j, over] = (max if over else min)(t, bounds.get((j, over), t))
    return tuple((NAMES[j], over, t) for (j, over), t in sorted(bounds.items()))


def holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for name, over, t in rule:
        v = x[:, NAMES.index(name)]
        out &= v > t if over else v <= t
    return out


def lasso_logistic(z: np.ndarray, y: np.ndarray, penalty: float, rounds: int = 400) -> tuple[np.ndarray, float]:
    """Accelerated proximal gradient on mean log-loss + penalty * |w|; the intercept is free."""
    n, d = z.shape
    w, b, v, c, t = np.zeros(d), 0.0, np.zeros(d), 0.0, 1.0
    step = 4.0 / (np.linalg.norm(z, 2) ** 2 / n + 1)
    for _ in range(rounds):
        g = (1 / (1 + np.exp(-np.clip(z @ v + c, -30, 30))) - y) / n
        u = v - step * (z.T @ g)
        new = np.sign(u) * np.maximum(np.abs(u) - step * penalty, 0)
        new_b = c - step * g.sum()
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = new + (t - 1) / t2 * (new - w), new_b + (t - 1) / t2 * (new_b - b)
        w, b, t = new, new_b, t2
    return w, b


@dataclass(frozen=True)
class Ensemble:
    rules: tuple[Rule, ...]
    weights: tuple[float, ...]
    intercept: float

    def logits(self, x: np.ndarray) -> np.ndarray:
        return sum((w * holds(r, x) for r, w in zip(self.rules, self.weights)), np.full(len(x), self.intercept))

    def column(self) -> Column:
        """The score from the columns of ``NAMES``."""
        z = F.lit(self.intercept)
        for rule, w in zip(self.rules, self.weights):
            cond = F.lit(True)
            for name, over, t in rule:
                cond = cond & (F.col(name) > t if over else F.col(name) <= t)
            z = z + F.when(cond, F.lit(w)).otherwise(F.lit(0.0))
        return 1 / (1 + F.exp(-z))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 30, depth: int = 3, penalty: float = 0.002, seed: int = 5) -> Ensemble:
    """Boost, extract, select; then move the log-odds so that the best balanced cut scores 0.3.

    With one label, or too few rows for any rule, the score is a constant.
    """
    if len(set(y.tolist())) < 2:
        return Ensemble((), (), 3.0 if len(y) and y[0] == 1 else 0.0)
    random = np.random.default_rng(seed)
    weight = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0.01, 0.99, 48))) for j in range(x.shape[1])]
    z, found = np.zeros(len(y)), {}
    for _ in range(trees):
        part = np.flatnonzero(random.random(len(y)) < 0.6)
        residual = weight * (y - 1 / (1 + np.exp(-z)))
        nodes = grow(x[part], residual[part], cuts, depth, least=20)
        inner = {p[:-1] for _, p in nodes}
        for rows, path in nodes:
            rule = simplified(path)
            found.setdefault(rule)
            if path not in inner:
                z += 0.3 * np.clip(4 * residual[part][rows].mean(), -2, 2) * holds(rule, x)
    rules = list(found)
    if not rules:
        return Ensemble((), (), float(np.log(y.mean() / (1 - y.mean()))))
    hits = np.stack([holds(r, x) for r in rules], 1).astype(np.float64)
    # Rules that hold for the same rows are one rule.
    _, first = np.unique(hits, axis=1, return_index=True)
    rules, hits = [rules[i] for i in sorted(first)], hits[:, sorted(first)]
    w, b = lasso_logistic(hits, y.astype(float), penalty)
    keep = np.flatnonzero(np.abs(w) > 1e-6)
    z = hits[:, keep] @ w[keep] + b
    order = np.argsort(z)
    zs, ys = z[order], y[order]
    # Calls below the cut are junk; a good text lost weighs double.
    lost = np.concatenate([[0], np.cumsum(ys)]) / ys.sum()
    passed = 1 - np.concatenate([[0], np.cumsum(1 - ys)]) / (1 - ys).sum()
    edges = np.concatenate([[zs[0] - 2], zs, [zs[-1] + 2]])
    loss = np.where(np.diff(edges) > 1e-9, 2 * lost + passed, np.inf)
    k = int(loss.argmin())
    goal = np.log(SCORE_AT_THRESHOLD / (1 - SCORE_AT_THRESHOLD))
    return Ensemble(tuple(rules[i] for i in keep), tuple(float(v) for v in w[keep]), float(b + goal - (edges[k] + edges[k + 1]) / 2))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, per_class: int) -> tuple[np.ndarray, np.ndarray]:
    chosen = common.class_sample(labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).alias("y")).where(F.col("y").isin(0, 1)), "doc_id", "y", per_class)
    picked = common.texts(docs).join(F.broadcast(chosen), "doc_id")
    rows = sorted(measured(picked, "doc_id", "y").collect(), key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"]))
    return np.array([[r[n] for n in NAMES] for r in rows], float).reshape(-1, len(NAMES)), np.array([r["y"] for r in rows], np.int64)


def score(docs: DataFrame, model: Ensemble) -> DataFrame:
    """(doc_id, score)."""
    return measured(common.texts(docs), "doc_id").select("doc_id", model.column().alias("score"))


def digest(docs: DataFrame, labels: DataFrame, per_class: int = 5000) -> DataFrame:
    held_out = common.fold("doc_id", 5) == 0
    model = fit(*training_rows(docs, labels.where(~held_out), "quality", per_class))
    return score(docs, model).select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= SCORE_AT_THRESHOLD).cast("int").alias("predicted"))
