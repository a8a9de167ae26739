"""Secret scan by grammar inference.

Labelled credentials (tokens of public formats, and long tokens inside the base spans of a sample of the
table's own documents) and labelled harmless tokens are turned into symbol strings; each side's prefix
tree is generalised by merging states whose next-symbol frequencies are statistically compatible
(Hoeffding bound), which leaves two probabilistic automata.  Every candidate token of every text is
scored by its log-likelihood ratio.  Three fixed patterns give base spans; automaton spans are added
where no base span lies.

Cost: one narrow pass (``mapInArrow``), no shuffle, and one over a sample of about ``sample`` documents.
The automata are fitted on the driver from at most ``most`` tokens of the sample beside the generated
ones, so their size doesn't depend on the data.

Defined results: a null or empty text has no spans; repeated rows are scanned alike; other columns
are ignored; a text of any length is scanned whole.
"""

from __future__ import annotations

import math
import random
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

#: The base patterns; the kinds' order settles ties of start.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "grammar")

#: Fewest characters of a candidate.
LEAST = 20
CANDIDATE = re.compile(r"(?<![A-Za-z0-9+/_.=-])[A-Za-z0-9+/_.=-]{%d,}" % LEAST)

#: Symbols: digits, hex letters, other lower case, upper case, and punctuation one by one.
_CLASSES = {**{c: "d" for c in "0123456789"}, **{c: "h" for c in "abcdef"}, **{chr(c): "l" for c in range(ord("g"), ord("z") + 1)}, **{chr(c): "U" for c in range(ord("A"), ord("Z") + 1)}}
_SYMBOLS = str.maketrans(_CLASSES)


def symbols(token: str) -> str:
    return token.translate(_SYMBOLS)


@dataclass
class Automaton:
    """Deterministic probabilistic automaton; state 0 starts.  ``ends``: strings that stop in a state."""

    steps: list[dict[str, int]] = field(default_factory=lambda: [{}])
    counts: list[dict[str, int]] = field(default_factory=lambda: [{}])
    ends: list[int] = field(default_factory=lambda: [0])

    @classmethod
    def prefix_tree(cls, strings: list[str]) -> Automaton:
        a = cls()
        for s in strings:
            at = 0
            for c in s:
                if c not in a.steps[at]:
                    a.steps[at][c] = len(a.steps)
                    a.steps.append({})
                    a.counts.append({})
                    a.ends.append(0)
                a.counts[at][c] = a.counts[at].get(c, 0) + 1
                at = a.steps[at][c]
            a.ends[at] += 1
        return a

    def seen(self, q: int) -> int:
        return self.ends[q] + sum(self.counts[q].values())

    def compatible(self, p: int, q: int, alpha: float) -> bool:
        """No next-symbol or end frequency below p and q differs by more than the Hoeffding bound."""
        open_pairs = [(p, q)]
        width = math.sqrt(0.5 * math.log(2 / alpha))
        while open_pairs:
            p, q = open_pairs.pop()
            n, m = self.seen(p), self.seen(q)
            if not n or not m:
                continue
            bound = width * (1 / math.sqrt(n) + 1 / math.sqrt(m))
            if abs(self.ends[p] / n - self.ends[q] / m) > bound:
                return False
            for c in self.counts[p].keys() | self.counts[q].keys():
                if abs(self.counts[p].get(c, 0) / n - self.counts[q].get(c, 0) / m) > bound:
                    return False
                if c in self.steps[p] and c in self.steps[q]:
                    open_pairs.append((self.steps[p][c], self.steps[q][c]))
        return True

    def fold(self, into: int, tree: int) -> None:
        """Add the counts of the subtree at ``tree`` to ``into`` and its successors."""
        todo = [(into, tree)]
        while todo:
            p, q = todo.pop()
            self.ends[p] += self.ends[q]
            for c, n in self.counts[q].items():
                self.counts[p][c] = self.counts[p].get(c, 0) + n
                if c in self.steps[p]:
                    todo.append((self.steps[p][c], self.steps[q][c]))
                else:
                    self.steps[p][c] = self.steps[q][c]

    def generalised(self, alpha: float = 0.01) -> Automaton:
        """Merge compatible states, nearest to the start first, into the latest kept state that fits."""
        kept, fringe = [0], [(0, c) for c in sorted(self.steps[0])]
        while fringe:
            at, c = fringe.pop(0)
            q = self.steps[at][c]
            if q in kept:
                continue
            same = [p for p in reversed(kept) if self.compatible(p, q, alpha)]
            if same:
                self.steps[at][c] = same[0]
                self.fold(same[0], q)
            else:
                kept.append(q)
            known = set(fringe)
            fringe += [(p, s) for p in kept for s in sorted(self.steps[p]) if self.steps[p][s] not in kept and (p, s) not in known]
        number = {q: i for i, q in enumerate(kept)}
        return Automaton([{c: number[r] for c, r in self.steps[q].items()} for q in kept], [self.counts[q] for q in kept], [self.ends[q] for q in kept])

    def logs(self, alphabet: str) -> list[dict[str, tuple[float, int]]]:
        """Smoothed log-probability and successor of each symbol in each state; unseen symbols restart."""
        out = []
        for q in range(len(self.steps)):
            total = sum(self.counts[q].values()) + 0.5 * len(alphabet)
            out.append({c: (math.log((self.counts[q].get(c, 0) + 0.5) / total), self.steps[q].get(c, 0)) for c in alphabet})
        return out


def score(logs: list[dict[str, tuple[float, int]]], string: str) -> float:
    at, total = 0, 0.0
    for c in string:
        p, at = logs[at][c]
        total += p
    return total


def labelled_tokens(per_format: int, seed: int) -> tuple[list[str], list[str]]:
    """Generated labelled examples: credentials of public formats, and harmless long tokens."""
    r = random.Random(seed)
    lower, upper, digit = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    some = lambda alphabet, n: "".join(r.choice(alphabet) for _ in range(n))
    word = lambda: some(lower, r.randint(3, 9))
    base62, base64 = lower + upper + digit, lower + upper + digit + "+/"
    good = [
        lambda: "ghp_" + some(base62, 36),
        lambda: "sk_live_" + some(base62, 24),
        lambda: "xoxb-" + some(digit, 12) + "-" + some(base62, 24),
        lambda: "eyJ" + some(base62, 17) + "." + some(base62 + "_-", 40) + "." + some(base62 + "_-", 43),
        lambda: "AIza" + some(base62 + "_-", 35),
        lambda: some(base64, 43) + "=",
        lambda: some(base62, 40),
        lambda: some("0123456789abcdef", 40),
    ]
    bad = [
        lambda: some(lower, r.randint(20, 34)),
        lambda: some(upper, r.randint(20, 34)),
        lambda: "-".join(word() for _ in range(r.randint(4, 6))),
        lambda: "_".join(word() for _ in range(r.randint(4, 6))),
        lambda: "/".join(word() for _ in range(r.randint(4, 6))),
        lambda: ".".join(word() for _ in range(r.randint(4, 6))),
        lambda: "".join(word().capitalize() for _ in range(4)),
        lambda: some(digit, r.randint(20, 30)),
        lambda: some("-=_.", 1) * r.randint(20, 40),
        lambda: f"20{some(digit, 2)}-{some(digit, 2)}-{some(digit, 2)}-{word()}-{word()}.{some(lower, 3)}",
    ]
    return [f() for f in good for _ in range(per_format)], [f() for f in bad for _ in range(per_format)]


@dataclass(frozen=True)
class GrammarModel:
    secret: list
    plain: list
    threshold: float

    def accepts(self, token: str) -> bool:
        """Likelier as a credential by ``threshold`` nats a symbol."""
        s = symbols(token)
        return (score(self.secret, s) - score(self.plain, s)) / len(s) > self.threshold


def fit(per_format: int = 150, seed: int = 7, alpha: float = 0.01, threshold: float = 0.2, found: list[str] = (), without: int | None = None) -> GrammarModel:
    """``found``: labelled credentials beside the generated ones; ``without``: number of a format to leave out."""
    good, bad = labelled_tokens(per_format, seed)
    if without is not None:
        del good[without * per_format : (without + 1) * per_format]
    alphabet = "dhlU+/_.=-"
    learn = lambda tokens: Automaton.prefix_tree([symbols(t) for t in tokens]).generalised(alpha).logs(alphabet)
    return GrammarModel(learn([*good, *found]), learn(bad), threshold)


def labelled_spans(docs: DataFrame, sample: int = 20_000, most: int = 1_200) -> list[str]:
    """Distinct long tokens inside base spans of a hash sample of documents; at most ``most``, by their hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in common.slices(batches):
            tokens = []
            for text in b.column("text").to_pylist():
                base = base_spans(text)
                if base:
                    values = [m.group(2) for m in ASSIGN.finditer(text)] + [text[s:e] for s, kind, e in base if kind]
                    tokens += [v for v in values if len(v) >= LEAST]
            yield pa.RecordBatch.from_arrays([pa.array(tokens, pa.string())], ["token"])

    span, n = 1 << 30, docs.count()
    chosen = common.texts(docs).where(F.pmod(F.xxhash64("doc_id", "text", F.lit(7)), F.lit(span)) < F.lit(-(-span * sample // max(n, 1))))
    tokens = chosen.mapInArrow(run, "token string").distinct().orderBy(F.xxhash64("token"), "token").limit(most)
    return [r["token"] for r in tokens.collect()]


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) of the fixed patterns."""
    found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    found += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text)]
    found += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(found)


def grammar_spans(text: str, base: list[tuple[int, int, int]], model: GrammarModel, known: dict[str, bool]) -> list[tuple[int, int, int]]:
    """Candidates that the automata accept and that no base span touches."""
    out = []
    for m in CANDIDATE.finditer(text):
        token = m.group()
        verdict = known.get(token)
        if verdict is None:
            if len(known) > 100_000:
                known.clear()
            verdict = known[token] = model.accepts(token)
        if verdict and not any(s < m.end() and m.start() < e for s, _, e in base):
            out.append((m.start(), 3, m.end()))
    return out


SPANS = "doc_id long, spans array<struct<start:int,kind:string,end:int>>"


def scan(docs: DataFrame, model: GrammarModel | None = None) -> DataFrame:
    """``(doc_id, spans)``: spans in order of start, then kind; offsets in code points, end exclusive."""
    model = model or fit(found=labelled_spans(docs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, bool] = {}
        kind = pa.struct([("start", pa.int32()), ("kind", pa.string()), ("end", pa.int32())])
        for b in common.slices(batches):
            rows = []
            for text in b.column("text").to_pylist():
                base = base_spans(text)
                spans = sorted(base + grammar_spans(text, base, model, known))
                rows.append([{"start": s, "kind": KINDS[k], "end": e} for s, k, e in spans])
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(rows, pa.list_(kind))], ["doc_id", "spans"])

    return common.texts(docs).mapInArrow(run, SPANS)


def digest(spans: DataFrame) -> DataFrame:
    """Counts and joined forms of the base spans and of all spans."""
    n = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    joined = lambda xs: F.array_join(F.transform(xs, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    base = F.filter("spans", lambda s: s["kind"] != "grammar")
    return spans.select("doc_id", n("assign").alias("n_assign"), n("access").alias("n_access"), n("hex").alias("n_hex"), F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"), n("grammar").alias("n_grammar"))
