"""Convolutional text classifier for toxicity, trained in numpy.

A word's embedding is the sum of learned embeddings of hash buckets: one for the whole word, one each
for its first 3, 4 and 5 letters, so unseen forms of a known stem are recognised.  Filters one, two and three words wide slide
over the whole text, the largest response of each filter is kept, and a logistic layer reads them.
Only the position of a filter's maximum gets a gradient, so a step costs little more than its gathers.

Thresholds by language: texts are told apart by their function words (fixed lists, never a column);
for each such language the threshold that best parts labels on a calibration part of the training
fold is mapped onto the common score 0.7, by a shift of the log-odds.

The fit uses a bounded sample (``per_class`` documents a label); scoring is one narrow pass over whole
texts.  A null or empty text is one padding word; repeated rows score alike; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

BUCKETS, DIM, FILTERS, WIDTHS = 1 << 15, 8, 8, (1, 2, 3)
SCORE_AT_THRESHOLD = 0.7
#: Frequent function words that tell the languages apart.
FUNCTION_WORDS = {
    "en": ("the", "and", "of", "to", "is", "that", "it", "was", "for", "with"),
    "de": ("der", "die", "und", "das", "ist", "von", "nicht", "mit", "den", "ein"),
    "fr": ("le", "et", "les", "des", "du", "une", "pour", "dans", "est", "qui"),
    "es": ("el", "los", "y", "del", "las", "por", "una", "con", "para", "su"),
}
LANGUAGES = ("other", *FUNCTION_WORDS)
_LANGUAGE = {w: i for i, (_, ws) in enumerate(FUNCTION_WORDS.items(), 1) for w in ws}
_EDGES = ".,;:!?\"'()[]{}#*$%&|<>-_"
PAD = 0


def word_buckets(word: str) -> tuple[int, ...]:
    """Buckets of a word and of its beginnings, without case and punctuation at its ends; 0 is for padding."""
    word = word.strip(_EDGES)
    return tuple(zlib.crc32(x.encode()) % (BUCKETS - 1) + 1 for x in (word, "3" + word[:3], "4" + word[:4], "5" + word[:5]))


PARTS = 4


@dataclass
class Texts:
    """Texts one after another as word numbers, each followed by two padding words (number 0)."""

    ids: np.ndarray
    first: np.ndarray
    count: np.ndarray
    language: np.ndarray
    vocabulary: np.ndarray  # the buckets of each word number

    def take(self, rows: np.ndarray) -> Texts:
        n = self.count[rows] + 2
        ends = np.cumsum(n)
        place = np.repeat(self.first[rows] - (ends - n), n) + np.arange(ends[-1])
        return Texts(self.ids[place], ends - n, self.count[rows], self.language[rows], self.vocabulary)


def hashed(column: pa.Array) -> Texts:
    """Words are hashed once per distinct word of the batch."""
    names, codes, offsets = common.coded_words(pc.utf8_lower(pc.fill_null(column, "")))
    vocabulary = np.array([(PAD,) * PARTS, *map(word_buckets, names)], np.int32)
    tongue = np.array([_LANGUAGE.get(w.strip(_EDGES), 0) for w in names] or [0], np.int8)
    n = np.diff(offsets)
    votes = np.stack([common.segment_sums((tongue == k)[codes].astype(np.int32), offsets) for k in range(1, len(LANGUAGES))], 1)
    language = np.where(votes.max(1, initial=0) > 0, votes.argmax(1) + 1, 0) if len(n) else np.zeros(0, np.int64)
    count = np.maximum(n, 1)
    first = np.cumsum(count + 2) - (count + 2)
    ids = np.zeros(int((count + 2).sum()), np.int32)
    ids[np.repeat(first - offsets[:-1], n) + np.arange(len(codes))] = codes + 1
    return Texts(ids, first, count, language, vocabulary)


@dataclass
class Cnn:
    embedding: np.ndarray
    filters: list[np.ndarray]  # one (width, DIM, FILTERS) for each width
    bias: np.ndarray
    out: np.ndarray
    out_bias: float
    shift: np.ndarray  # added to the log-odds, by language

    @classmethod
    def fresh(cls, seed: int) -> Cnn:
        r = np.random.default_rng(seed)
        filters = [(r.normal(0, 0.3, (w, DIM, FILTERS))).astype(np.float32) for w in WIDTHS]
        n = FILTERS * len(WIDTHS)
        return cls(r.normal(0, 0.1, (BUCKETS, DIM)).astype(np.float32), filters, np.zeros(n, np.float32), r.normal(0, 0.3, n).astype(np.float32), 0.0, np.zeros(len(LANGUAGES)))

    def pooled(self, t: Texts, places: bool = False) -> tuple[np.ndarray, np.ndarray | None]:
        """Largest response of each filter in each text, and its position if asked for.

        Responses are formed once per distinct word and place in the filter; the texts only gather and add.
        """
        numbers, at = np.unique(t.ids, return_inverse=True) if places else (slice(None), t.ids)
        words = self.embedding[t.vocabulary[numbers]].sum(1)
        # Windows that start in padding would reach into the next text.
        inside = np.ones(len(t.ids), bool)
        inside[t.first + t.count] = inside[t.first + t.count + 1] = False
        starts = np.flatnonzero(inside)
        cuts = np.cumsum(t.count) - t.count
        best, where = [], []
        for f in self.filters:
            z = (words @ f[0])[at[starts]]
            for k in range(1, len(f)):
                z += (words @ f[k])[at[starts + k]]
            best.append(np.maximum.reduceat(z, cuts, axis=0))
            if places:
                row = np.repeat(np.arange(len(cuts)), t.count)
                r, c = np.nonzero(z == best[-1][row])
                _, earliest = np.unique(row[r] * FILTERS + c, return_index=True)
                where.append(starts[r[earliest]].reshape(-1, FILTERS))
        return np.concatenate(best, 1) + self.bias, np.concatenate(where, 1) if places else None

    def logits(self, t: Texts) -> np.ndarray:
        z, _ = self.pooled(t)
        return np.maximum(z, 0) @ self.out + self.out_bias

    def scores(self, t: Texts) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(t).astype(np.float64) + self.shift[t.language], -30, 30)))

    def train(self, t: Texts, y: np.ndarray, epochs: int, seed: int, rate: float = 0.05, batch: int = 64) -> None:
        """Adagrad on the logistic loss; both labels weigh the same."""
        r = np.random.default_rng(seed)
        weight = np.where(y == 1, 0.5 / max(y.mean(), 1e-9), 0.5 / max(1 - y.mean(), 1e-9))
        seen_e = np.full((BUCKETS, 1), 1e-2, np.float32)
        parts = [*self.filters, self.bias, self.out]
        seen = [np.full_like(p, 1e-2) for p in parts]
        seen_ob = 1e-2
        for _ in range(epochs):
            order = r.permutation(len(y))
            for i in range(0, len(order), batch):
                rows = order[i : i + batch]
                b = t.take(rows)
                # Words drop out at random, so that no single word of a text can stand for all others.
                b.ids = np.where(r.random(len(b.ids), np.float32) < 0.3, 0, b.ids)
                z, at = self.pooled(b, places=True)
                h = np.maximum(z, 0)
                p = 1 / (1 + np.exp(-np.clip(h @ self.out + self.out_bias, -30, 30)))
                g = ((p - y[rows]) * weight[rows] / len(rows)).astype(np.float32)
                gz = g[:, None] * self.out * (z > 0)
                grads, touched, pulls = [], [], []
                for k, f in enumerate(self.filters):
                    cols = slice(k * FILTERS, (k + 1) * FILTERS)
                    gf, pos = gz[:, cols], at[:, cols]
                    gw = np.zeros_like(f)
                    for j in range(len(f)):
                        parts_of = b.vocabulary[b.ids[pos + j]]
                        gw[j] = np.einsum("bf,bfd->df", gf, self.embedding[parts_of].sum(2))
                        touched.append(parts_of.ravel())
                        pulls.append(np.repeat((gf[:, :, None] * f[j].T[None]).reshape(-1, DIM), PARTS, 0))
                    grads.append(gw)
                grads += [gz.sum(0), h.T @ g]
                for q, d, s in zip(parts, grads, seen):
                    s += d * d
                    q -= rate * d / np.sqrt(s)
                ob = float(g.sum())
                seen_ob += ob * ob
                self.out_bias -= rate * ob / seen_ob**0.5
                ids, pull = np.concatenate(touched), np.concatenate(pulls)
                uniq, back = np.unique(ids, return_inverse=True)
                d = np.zeros((len(uniq), DIM), np.float32)
                np.add.at(d, back, pull)
                seen_e[uniq] += (d * d).mean(1, keepdims=True)
                self.embedding[uniq] -= rate * d / np.sqrt(seen_e[uniq])

    def calibrate(self, t: Texts, y: np.ndarray, least: int = 30) -> None:
        """For each language the log-odds cut with the best balanced accuracy, moved to the common score."""
        z = self.logits(t)
        goal = np.log(SCORE_AT_THRESHOLD / (1 - SCORE_AT_THRESHOLD))

        def cut(rows: np.ndarray) -> float:
            order = np.argsort(z[rows])
            zs, ys = z[rows][order], y[rows][order]
            # Cut k calls the rows from k on toxic; wrong calls of clean texts weigh double.
            missed = np.concatenate([[0], np.cumsum(ys)]) / max(ys.sum(), 1)
            false = 1 - np.concatenate([[0], np.cumsum(1 - ys)]) / max((1 - ys).sum(), 1)
            # The widest gap among equal losses holds best on unseen texts.
            loss = missed + 2 * false
            edges = np.concatenate([[zs[0] - 2], zs, [zs[-1] + 2]])
            ties = np.flatnonzero(loss <= loss.min() + 1e-12)
            k = ties[np.argmax(edges[ties + 1] - edges[ties])]
            return (edges[k] + edges[k + 1]) / 2

        whole = cut(np.arange(len(y)))
        for k in range(len(LANGUAGES)):
            rows = np.flatnonzero(t.language == k)
            both = len(rows) and min(y[rows].sum(), (1 - y[rows]).sum()) >= least
            self.shift[k] = goal - (cut(rows) if both else whole)


def fit(rows: list[tuple[str, int]], epochs: int = 10, steps: int = 800, seed: int = 3, batch: int = 64) -> Cnn:
    """rows: (text, label) in a repeatable order; every fourth row is kept for calibration.

    Small samples pass more often, until at least ``steps`` batches were seen.
    """
    model = Cnn.fresh(seed)
    if not rows:
        return model
    t = hashed(pa.array([r[0] for r in rows]))
    y = np.array([r[1] for r in rows], np.int64)
    aside = np.arange(len(y)) % 4 == 3
    if len(set(y[~aside])) < 2 or not aside.any():
        return model
    epochs = max(epochs, -(-steps * batch // int((~aside).sum())))
    model.train(t.take(np.flatnonzero(~aside)), y[~aside], epochs, seed, batch=batch)
    model.calibrate(t.take(np.flatnonzero(aside)), y[aside])
    return model


def training_rows(docs: DataFrame, labels: DataFrame, label: str, per_class: int) -> list[tuple[str, int]]:
    """A bounded sample of labelled texts, about ``per_class`` a label, in hash order."""
    chosen = common.class_sample(labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).alias("y")).where(F.col("y").isin(0, 1)), "doc_id", "y", per_class)
    rows = common.texts(docs).join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "y").collect()
    rows.sort(key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"]))
    return [(r["text"], int(r["y"])) for r in rows]


def score(docs: DataFrame, model: Cnn) -> DataFrame:
    """(doc_id, score)."""
    # A broadcast reaches each executor once, not each task.
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in common.slices(batches):
            s = m.scores(hashed(b.column("text")))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(s)], ["doc_id", "score"])

    return common.texts(docs).mapInArrow(run, "doc_id long, score double")


def digest(docs: DataFrame, labels: DataFrame, per_class: int = 2500) -> DataFrame:
    held_out = common.fold("doc_id", 3) == 1
    model = fit(training_rows(docs, labels.where(~held_out), "toxic", per_class))
    return score(docs, model).select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= SCORE_AT_THRESHOLD).cast("int").alias("predicted"))
