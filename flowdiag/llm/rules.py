"""Quality rules as a short-circuit cascade, in DataFrame functions only.

Each rule is a named condition over per-document measures.  On a bounded sample every rule's cost
(run time) and selectivity (share rejected) are measured; rules then run in order of rejections per
cost, and a document leaves the cascade at the first rule that rejects it.  The order changes the
work, never the verdict.

Cost: one narrow pass, no shuffle.  Documents with null or empty text have no words and are
rejected by the base rule; repeated rows are judged alike; other columns are ignored.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

SYMBOLS = "[#*$%&|<>]"
WINDOW = 8


def word_chars(text: Column) -> Column:
    return F.length(F.regexp_replace(text, f"{common.WHITE}+", "")).cast("long")


def n_symbols(text: Column) -> Column:
    return F.length(F.regexp_replace(text, "[^#*$%&|<>]+", "")).cast("long")


def n_dup_lines(text: Column) -> Column:
    """Lines with a word that equal an earlier line."""
    worded = F.filter(F.split(text, "\n"), lambda line: line.rlike("[^\\x20\\x09-\\x0D]"))
    return common.let(worded, lambda xs: F.size(xs) - F.size(F.array_distinct(xs))).cast("long")


def n_repeat_words(words: Column) -> Column:
    """Words inside a window of 8 words that occurs at least twice, each word once.

    Window hashes are formed in the row; only rows with a repeated hash sort (hash, start) pairs and
    count the starts' coverage: a start covers up to the next one, at most 8 words.
    """
    starts = lambda ws: F.sequence(F.lit(1), F.size(ws) - (WINDOW - 1))
    hashes = lambda ws: F.transform(starts(ws), lambda i: F.xxhash64(F.slice(ws, i, WINDOW)))

    def covered(hs: Column) -> Column:
        pairs = F.sort_array(F.transform(hs, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def repeated(ps: Column) -> Column:
            return F.filter(ps, lambda p, k: ((k > 0) & (F.get(ps, k - 1)["h"] == p["h"])) | F.coalesce(F.get(ps, k + 1)["h"] == p["h"], F.lit(False)))

        at = common.let(pairs, lambda ps: F.sort_array(F.transform(repeated(ps), lambda p: p["i"])))
        gaps = lambda xs: F.transform(xs, lambda x, k: F.least(F.lit(WINDOW), F.coalesce(F.get(xs, k + 1) - x, F.lit(WINDOW))).cast("long"))
        return common.let(at, lambda xs: F.aggregate(gaps(xs), F.lit(0).cast("long"), lambda a, g: a + g))

    some = lambda ws: common.let(hashes(ws), lambda hs: F.when(F.size(F.array_distinct(hs)) < F.size(hs), covered(hs)).otherwise(F.lit(0).cast("long")))
    return F.when(F.size(words) > WINDOW, some(words)).otherwise(F.lit(0).cast("long"))


@dataclass(frozen=True)
class Rule:
    """``reject`` is true for a document that goes; it reads text and the measures before it."""

    name: str
    reject: Callable[[dict[str, Column]], Column]


#: The base rule in its two halves, so that the cheap one can go first.
BASE = (
    Rule("few_words", lambda m: m["n_words"] < 20),
    Rule("repeats", lambda m: 100 * m["n_repeat_words"] > 30 * m["n_words"]),
)

#: Beside the base rule; every limit is far outside clean prose.
RULES = (
    Rule("symbols", lambda m: 5 * m["n_symbols"] > 2 * m["n_words"]),
    Rule("word_length", lambda m: (m["word_chars"] > 20 * m["n_words"]) | (2 * m["word_chars"] < 3 * m["n_words"])),
    Rule("dup_lines", lambda m: (m["n_lines"] >= 10) & (2 * m["n_dup_lines"] > m["n_lines"])),
    Rule("exclaiming", lambda m: m["n_bangs"] > m["n_words"]),
)


def base_failed(m: dict[str, Column]) -> Column:
    return BASE[0].reject(m) | BASE[1].reject(m)


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds the measures to ``(doc_id, text)``; words are split once a row."""
    t = F.col(text)
    split = common.let(common.words(t), lambda ws: F.struct(F.size(ws).cast("long").alias("n_words"), n_repeat_words(ws).alias("n_repeat_words")))
    return docs.withColumn("_w", split).select(
        *docs.columns,
        F.col("_w.n_words").alias("n_words"),
        word_chars(t).alias("word_chars"),
        n_symbols(t).alias("n_symbols"),
        n_dup_lines(t).alias("n_dup_lines"),
        F.col("_w.n_repeat_words").alias("n_repeat_words"),
    )


def _lazy(text: Column, ws: Column) -> dict[str, Column]:
    """Each measure as an expression of text and its words; only those that are reached are formed."""
    return {
        "n_words": F.size(ws).cast("long"),
        "n_repeat_words": n_repeat_words(ws),
        "word_chars": word_chars(text),
        "n_symbols": n_symbols(text),
        "n_dup_lines": n_dup_lines(text),
        "n_lines": F.size(F.split(text, "\n")),
        "n_bangs": n_bangs(text),
    }


def n_bangs(text: Column) -> Column:
    return F.length(F.regexp_replace(text, "[^!]+", ""))


def _alone(rule: Rule, text: Column) -> Column:
    return common.let(common.words(text), lambda ws: rule.reject(_lazy(text, ws)))


def plan_cascade(docs: DataFrame, rules: tuple[Rule, ...] = BASE + RULES, sample_rows: int = 800, repeats: int = 3) -> list[dict]:
    """Cost and selectivity of each rule on a sample of about ``sample_rows`` rows, best rejection per cost first.

    Rows are sampled by a hash of doc_id and text against a count of all, wherever they lie.  A rule's cost is
    the best time of ``repeats`` runs less that of an empty rule, rounded to a power of four above a
    sixteenth of the empty rule's, so that noise seldom changes the order; equal gains go by name.  The
    sample only sets the order in which rules are tried.
    """
    span, n = 1 << 30, docs.count()
    place = F.pmod(F.xxhash64("doc_id", "text", F.lit(7)), F.lit(span))
    rows = common.texts(docs).where(place < F.lit(-(-span * sample_rows // max(n, 1)))).select("text").persist()

    def best(hit: Column) -> tuple[float, int]:
        found = []
        for _ in range(repeats):
            began = time.perf_counter()
            bad = rows.select(F.sum(hit.cast("long")).alias("bad")).first()["bad"] or 0
            found.append(time.perf_counter() - began)
        return min(found), bad

    try:
        n = max(rows.count(), 1)
        empty, _ = best(F.length("text") < 0)
        found = []
        for rule in rules:
            seconds, bad = best(_alone(rule, F.col("text")))
            least = empty / 16
            cost = least * 4.0 ** round(math.log(max(seconds - empty, least) / least, 4))
            found.append({"rule": rule, "cost": cost / n, "selectivity": bad / n, "gain": (bad + 1) / (n + 2) / cost})
    finally:
        rows.unpersist()
    return sorted(found, key=lambda x: (-x["gain"], x["rule"].name))


def cascade(order: list[Rule], m: dict[str, Column]) -> Column:
    """Name of the rule that rejects, null if none does; later rules are not evaluated after a hit."""
    out = F.when(order[0].reject(m), F.lit(order[0].name))
    for rule in order[1:]:
        out = out.when(rule.reject(m), F.lit(rule.name))
    return out


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES, order: list[Rule] | None = None) -> DataFrame:
    """doc_id, text, all measures, ``base_failed`` and ``kept``."""
    if order is None:
        order = [x["rule"] for x in plan_cascade(docs, BASE + rules)]
    measured = measures(common.texts(docs))
    m = {c: F.col(c) for c in measured.columns} | {"n_lines": F.size(F.split("text", "\n")), "n_bangs": n_bangs(F.col("text"))}
    return measured.select(*measured.columns, base_failed(m).alias("base_failed"), cascade(order, m).isNull().alias("kept"))


def verdicts(docs: DataFrame) -> DataFrame:
    return judge(docs).drop("text")


def keep_good(docs: DataFrame) -> DataFrame:
    """Filter form: the rows of docs, with their document columns, that every rule accepts.

    The words are split once; measures are formed inside the cascade, so a rejected row never computes a
    later rule's measure.
    """
    text = F.coalesce("text", F.lit(""))
    order = [x["rule"] for x in plan_cascade(docs)]
    kept = common.let(common.words(text), lambda ws: cascade(order, _lazy(text, ws)).isNull())
    return docs.select(*common.DOC_COLUMNS).where(kept)


ORACLE = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, text, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') AS ws, string_split(text, chr(10)) AS ls FROM d),
win AS (SELECT doc_id, i, array_to_string(ws[i:i + 7], ' ') AS k FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 6)) AS i FROM w WHERE len(ws) >= 8)),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, k) AS n FROM win) WHERE n > 1),
cov AS (SELECT doc_id, sum(least(8, coalesce(nxt - i, 8)))::BIGINT AS n FROM (SELECT doc_id, i, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS nxt FROM rep) GROUP BY doc_id),
dup AS (SELECT doc_id, sum(n - 1)::BIGINT AS n FROM (SELECT doc_id, l, count(*) AS n FROM (SELECT doc_id, unnest(ls) AS l FROM w) WHERE regexp_matches(l, '[^\\x20\\x09-\\x0D]') GROUP BY doc_id, l) GROUP BY doc_id),
m AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(text, '[\\x20\\x09-\\x0D]+', '', 'g'))::BIGINT AS word_chars,
        length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols, coalesce(dup.n, 0)::BIGINT AS n_dup_lines,
        coalesce(cov.n, 0)::BIGINT AS n_repeat_words, len(ls) AS n_lines, length(regexp_replace(text, '[^!]+', '', 'g')) AS n_bangs
      FROM w LEFT JOIN cov USING (doc_id) LEFT JOIN dup USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words OR 5 * n_symbols > 2 * n_words
       OR word_chars > 20 * n_words OR 2 * word_chars < 3 * n_words
       OR (n_lines >= 10 AND 2 * n_dup_lines > n_lines) OR n_bangs > n_words) AS kept
FROM m
"""
