"""Language identification by a bidirectional gated recurrent network over bytes, trained in numpy.

A sequence is a run of words: words of up to three bytes go on into the next word, with a zero byte for
the white space between them, so articles and prepositions are read with what follows.  A sequence has
a boundary mark on either side and is cut after ``LENGTH`` bytes into further ones.  Forward and
backward gated cells read it, and every byte position gets a distribution over languages from both
states.  A document's probabilities are the mean over all its positions, so a short foreign passage
can't outweigh the rest.  ASCII letters are lower-cased and ASCII punctuation after a letter is a word
of its own.  A sequence's positions don't depend on its neighbours, so each distinct sequence of a batch
runs through the network once and counts as often as it occurs; every byte of every text is labelled.

Training is backpropagation through time on sequences of a bounded sample (``per_class`` documents a
language, ``words_per_class`` sequences each).  Scoring is one narrow pass.

Defined results: texts that are null or have no letter are ``und`` with score 0; with nothing to
learn from every text is ``und``; an empty ``lang`` is a language like others; repeated rows agree;
other columns are ignored.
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

from flowdiag.ship import ship

from . import common

HIDDEN, LENGTH = 10, 32  # byte 0 stands for white space and fills rows up
UNKNOWN = "und"


def encoded(words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of LENGTH + 2 bytes with their real lengths, and the word number of each row."""
    pieces, owner = [], []
    for i, w in enumerate(words):
        b = w.encode()
        for k in range(0, len(b), LENGTH):
            pieces.append(b[k : k + LENGTH])
            owner.append(i)
    n = np.array([len(p) for p in pieces], np.int64)
    wide = int(n.max(initial=0)) + 2
    rows = np.frombuffer(b"".join(b"\0" + p.ljust(wide - 1, b"\0") for p in pieces), np.uint8).reshape(-1, wide)
    return rows, n, np.array(owner, np.int64)


def turned(n: np.ndarray, wide: int) -> np.ndarray:
    """(wide, rows) positions that turn each row's n bytes and two marks around and leave the rest; its own inverse."""
    t = np.arange(wide)[:, None]
    return np.where(t <= n + 1, n + 1 - t, t)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


@dataclass
class Cell:
    """Gated recurrent cell: gates z and r, candidate c; the input is a byte, so its part is a table row."""

    table: np.ndarray  # (256, 3H)
    loop: np.ndarray  # (H, 3H)

    @classmethod
    def fresh(cls, r: np.random.Generator, h: int) -> Cell:
        return cls(r.normal(0, 0.3, (256, 3 * h)).astype(np.float32), r.normal(0, h**-0.5, (h, 3 * h)).astype(np.float32))

    def forward(self, rows: np.ndarray) -> tuple[np.ndarray, list]:
        """States (T, N, H) after each column of rows, and what the backward pass needs."""
        h = self.loop.shape[0]
        state = np.zeros((len(rows), h), np.float32)
        states, saved = np.empty((rows.shape[1], len(rows), h), np.float32), []
        for t in range(rows.shape[1]):
            x = self.table[rows[:, t]]
            gates = sigmoid(x[:, : 2 * h] + state @ self.loop[:, : 2 * h])
            z, r = gates[:, :h], gates[:, h:]
            c = np.tanh(x[:, 2 * h :] + (r * state) @ self.loop[:, 2 * h :])
            saved.append((state, z, r, c))
            state = state + z * (c - state)
            states[t] = state
        return states, saved

    def backward(self, rows: np.ndarray, saved: list, pulls: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Gradients of table and loop from the gradients of the states."""
        h = self.loop.shape[0]
        d_table, d_loop = np.zeros_like(self.table), np.zeros_like(self.loop)
        carry = np.zeros_like(pulls[0])
        for t in reversed(range(rows.shape[1])):
            state, z, r, c = saved[t]
            d = pulls[t] + carry
            dc = d * z * (1 - c * c)
            dz = d * (c - state) * z * (1 - z)
            back = dc @ self.loop[:, 2 * h :].T
            dr = back * state * r * (1 - r)
            dx = np.concatenate([dz, dr, dc], 1)
            d_loop[:, : 2 * h] += state.T @ dx[:, : 2 * h]
            d_loop[:, 2 * h :] += (r * state).T @ dc
            np.add.at(d_table, rows[:, t], dx)
            carry = d * (1 - z) + back * r + dx[:, : 2 * h] @ self.loop[:, : 2 * h].T
        return d_table, d_loop


@dataclass
class BiGru:
    languages: tuple[str, ...]
    ahead: Cell
    behind: Cell
    out: np.ndarray  # (2H + 1, K); the last row is the bias

    @classmethod
    def fresh(cls, languages: tuple[str, ...], seed: int, h: int = HIDDEN) -> BiGru:
        r = np.random.default_rng(seed)
        return cls(languages, Cell.fresh(r, h), Cell.fresh(r, h), r.normal(0, 0.3, (2 * h + 1, len(languages))).astype(np.float32))

    def _states(self, rows: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, list, list, np.ndarray]:
        """States of all positions; the backward cell starts at each row's own end, not at its filling."""
        turn = turned(n, rows.shape[1])
        a, saved_a = self.ahead.forward(rows)
        b, saved_b = self.behind.forward(np.take_along_axis(rows, turn.T, 1))
        b = np.take_along_axis(b, turn[:, :, None], 0)
        return np.concatenate([a, b, np.ones((*a.shape[:2], 1), np.float32)], 2), saved_a, saved_b, turn

    def _positions(self, states: np.ndarray) -> np.ndarray:
        z = states @ self.out
        z -= z.max(2, keepdims=True)
        return z - np.log(np.exp(z).sum(2, keepdims=True))

    def word_sums(self, words: list[str], block: int = 4096) -> np.ndarray:
        """Sum over each word's byte positions of the probabilities of the languages."""
        if not words:
            return np.zeros((0, len(self.languages)))
        rows, n, owner = encoded(words)
        sums = np.zeros((len(rows), len(self.languages)))
        order = np.argsort(n, kind="stable")  # rows of like length share a block, so little is padding
        for i in range(0, len(order), block):
            at = order[i : i + block]
            part = rows[at, : int(n[at].max()) + 2]
            p = np.exp(self._positions(self._states(part, n[at])[0]))
            t = np.arange(part.shape[1])[:, None]
            sums[at] = (p * ((t > 0) & (t <= n[at]))[:, :, None]).sum(0)
        out = np.zeros((len(words), len(self.languages)))
        np.add.at(out, owner, sums)
        return out

    def train(self, words: list[str], y: np.ndarray, steps: int, seed: int, batch: int = 256, rate: float = 0.01) -> None:
        """Adam on the mean log-loss over byte positions."""
        rows, n, owner = encoded(words)
        y = y[owner]
        r = np.random.default_rng(seed)
        parts = [self.ahead.table, self.ahead.loop, self.behind.table, self.behind.loop, self.out]
        m1, m2 = [np.zeros_like(p) for p in parts], [np.zeros_like(p) for p in parts]
        for step in range(1, steps + 1):
            at = r.integers(0, len(rows), batch)
            part = rows[at, : int(n[at].max()) + 2]
            states, saved_a, saved_b, turn = self._states(part, n[at])
            t = np.arange(part.shape[1])[:, None]
            real = ((t > 0) & (t <= n[at])).astype(np.float32)
            g = np.exp(self._positions(states))
            g[:, np.arange(batch), y[at]] -= 1
            g *= (real / real.sum())[:, :, None]
            d_out = states.reshape(-1, states.shape[2]).T @ g.reshape(-1, g.shape[2])
            pulls = g @ self.out[:-1].T
            h = self.ahead.loop.shape[0]
            behind = np.take_along_axis(pulls[:, :, h:], turn[:, :, None], 0)
            grads = [*self.ahead.backward(part, saved_a, pulls[:, :, :h]), *self.behind.backward(np.take_along_axis(part, turn.T, 1), saved_b, behind), d_out]
            for p, d, a, b in zip(parts, grads, m1, m2):
                a += 0.1 * (d - a)
                b += 0.001 * (d * d - b)
                p -= rate * min(1, 2 * (1 - step / steps) + 0.02) * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.999**step)) + 1e-8)


def split(column: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Distinct sequences, the sequence number at each place, and each text's first place."""
    column = pc.replace_substring_regex(pc.ascii_lower(pc.fill_null(column, "")), "([a-z])([.,;:!?%&$*#|]+)", r"\1 \2")
    return common.coded_words(pc.replace_substring_regex(column, r"\b([^\x20\x09-\x0D]{1,3})[\x20\x09-\x0D]+", "\\1\x00"))


def fit(rows: list[tuple[str, str]], words_per_class: int = 6000, steps: int = 900, seed: int = 9) -> BiGru | None:
    """rows: (text, language); every language trains on as many words, drawn as often as they occur."""
    languages = tuple(sorted({lang for _, lang in rows}))
    random = np.random.default_rng(seed)
    words, y = [], []
    for k, lang in enumerate(languages):
        names, codes, _ = split(pa.array([text for text, own in rows if own == lang]))
        if len(codes):
            words += [names[i] for i in codes[random.integers(0, len(codes), words_per_class)]]
            y += [k] * words_per_class
    if not words:
        return None
    model = BiGru.fresh(languages, seed)
    model.train(words, np.array(y), steps, seed)
    return model


def training_rows(docs: DataFrame, per_class: int) -> list[tuple[str, str]]:
    chosen = common.class_sample(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("lang").cast("string").alias("lang")), "doc_id", "lang", per_class)
    rows = common.texts(docs).join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "lang").collect()
    rows.sort(key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"]))
    return [(r["text"], r["lang"]) for r in rows]


def identify(docs: DataFrame, model: BiGru | None) -> DataFrame:
    """(doc_id, lang_pred, score)."""
    ship(docs.sparkSession)
    letters = F.coalesce(F.col("text").rlike("\\p{L}"), F.lit(False))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.when(letters, F.col("text")).alias("text"))
    schema = "doc_id long, lang_pred string, score double"
    if model is None:
        return rows.select("doc_id", F.lit(UNKNOWN).alias("lang_pred"), F.lit(0.0).alias("score"))
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in common.slices(batches):
            text = b.column("text")
            names, codes, offsets = split(text)
            sums = common.segment_sums(m.word_sums(names)[codes], offsets)
            p = sums / np.maximum(sums.sum(1, keepdims=True), 1e-9)
            lang = [m.languages[k] if ok else UNKNOWN for k, ok in zip(p.argmax(1), text.is_valid().to_pylist())]
            score = np.where(text.is_valid().to_numpy(zero_copy_only=False), p.max(1), 0.0)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(lang, pa.string()), pa.array(score)], ["doc_id", "lang_pred", "score"])

    return rows.mapInArrow(run, schema)


def digest(docs: DataFrame, per_class: int = 200) -> DataFrame:
    held_out = common.fold("doc_id", 5) == 0
    model = fit(training_rows(docs.where(~held_out), per_class))
    return identify(docs, model).select("doc_id", held_out.alias("held_out"), "lang_pred", "score")
