"""Packing documents into token windows by multiway differencing.

Every task packs what it streams: documents are tokenised, whole windows are cut off long documents,
and the remainders, cut into pieces of at most ``grain`` tokens, are collected in blocks.  A block ends
``slack`` tokens a window short of a whole number of windows (a piece is cut there), which leaves the
differencing just enough room to fit.  A block of T tokens needs at least m = ceil(T / window) windows.  Each piece starts as a partial partition (one
filled window, m - 1 empty ones); the two partial partitions with the largest spread are merged with
opposing imbalances (fullest beside emptiest) until one is left, whose windows are near-equal.  If
one exceeds the capacity, m rises by one and the block is differenced again.

Token ids come from a public vocabulary file whose path is a parameter.  Its words never cross white
space, so a document's ids are its words' ids in order; word ids are kept in a bounded table.

Cost: one narrow pass (``mapInArrow``), no shuffle; memory depends on block, slice and longest text.

Defined results: a null or empty text is one end token; repeated rows are packed one by one; a piece
never spans two documents; sequence ids are unique (task number in the high bits).  Each task leaves
at most one block that isn't full.
"""

from __future__ import annotations

import functools
import heapq
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame

from . import common

WINDOW, END = 2048, 1

#: Fixed value: the vocabulary's special token that parts words in one call; it never merges with a neighbour.
PART = "<|endoftext|>"


#: A text whose ids tell whether a vocabulary can be read word by word.
PROBE = "One two,Three four! it's 5-6.\n\n  seven\tEIGHT\u00e9 nine"


class WordIds:
    """Ids of words by a tokenizer file; a bounded table answers for words met before.

    The table keeps all ids in one array, and for each word the place of its run there.
    """

    def __init__(self, path: str, most: int = 250_000) -> None:
        # A task has one core; threads of the tokenizer's own would each keep an arena of memory.
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer, self.most = Tokenizer.from_file(path), most
        self.part = self.tokenizer.token_to_id(PART)
        # For words of lower-case ASCII letters the file's normaliser and splitter change nothing.
        self.plain = Tokenizer.from_file(path)
        self.plain.normalizer = None
        self.plain.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        self.clear()
        whole = self.tokenizer.encode(PROBE, add_special_tokens=False).ids
        if self.part is None or whole != self.ids(pa.array([PROBE]))[0].tolist():
            raise ValueError(f"{path}: ids of words don't make up the ids of a text (words cross white space, or capitals count)")
        self.clear()

    def clear(self) -> None:
        self.known: dict[str, int] = {}
        self.flat, self.first = np.zeros(0, np.uint32), np.zeros(1, np.int64)

    def learn(self, new: list[str]) -> None:
        simple = lambda w: w.isascii() and w.isalpha() and w.islower()
        plain, other = [w for w in new if simple(w)], [w for w in new if not simple(w)]
        # A word that holds a special token's text would be cut there, so it goes alone.
        odd = [w for w in other if "<|" in w]
        even = [w for w in other if "<|" not in w]
        runs, sizes = [], []
        for tokenizer, some in ((self.plain, plain), (self.tokenizer, even)):
            joined = [f" {PART} ".join(some[i : i + 256]) + f" {PART}" for i in range(0, len(some), 256)]
            for i in range(0, len(joined), 16):
                for e in tokenizer.encode_batch_fast(joined[i : i + 16], add_special_tokens=False):
                    ids = np.array(e.ids, np.uint32)
                    at = np.flatnonzero(ids == self.part)
                    sizes.append(np.diff(at, prepend=-1) - 1)
                    runs.append(np.delete(ids, at))
        for e in self.tokenizer.encode_batch_fast(odd, add_special_tokens=False):
            runs.append(np.array(e.ids, np.uint32))
            sizes.append([len(runs[-1])])
        for w in (*plain, *even, *odd):
            self.known[w] = len(self.known)
        self.flat = np.concatenate([self.flat, *runs])
        self.first = np.concatenate([self.first, self.first[-1] + np.cumsum(np.concatenate(sizes))])

    def ids(self, column: pa.Array) -> list[np.ndarray]:
        """The ids of each text.

        Lower-casing and a space between a letter and ASCII punctuation (no apostrophe) leave the ids as
        they are and make words repeat; texts that spell a special token are left alone.
        """
        column = pc.fill_null(column, "")
        if not pc.any(pc.match_substring(column, "<|")).as_py():
            column = pc.replace_substring_regex(pc.ascii_lower(column), "([a-z])([.,;:!?%&$*#|]+)", r"\1 \2")
        names, codes, offsets = common.coded_words(column)
        new = [w for w in names if w not in self.known and w]
        if len(self.known) + len(new) > self.most:
            self.clear()
            new = [w for w in names if w]
        if new:
            self.learn(new)
        number = np.array([self.known.get(w, -1) for w in names], np.int64)[codes]
        first = self.first[number]
        # Gather every occurrence's run of ids at once.
        n = self.first[number + 1] - first
        ends = np.cumsum(n)
        stream = self.flat[np.repeat(first - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)]
        cuts = np.concatenate([[0], ends])[offsets]
        return [stream[a:b] for a, b in zip(cuts, cuts[1:])]


#: Bytes of text that a worker handles at once.
SLICE = 3 << 20


@functools.lru_cache(1)
def word_ids(path: str) -> WordIds:
    """One table for each Python worker, so later tasks find earlier tasks' words."""
    return WordIds(path)


def difference(sizes: list[int], m: int) -> list[list[int]]:
    """Indices of sizes in m groups of near-equal sum, by merging partial partitions of largest spread.

    A partial partition lists its filled windows in falling order of load; loads are kept relative to the
    smallest window (0 while one is empty), so its spread is the first entry.
    """
    if m == 1:
        return [list(range(len(sizes)))]
    heap = [(-s, i, np.array([s]), [i]) for i, s in enumerate(sizes)]
    heapq.heapify(heap)
    while len(heap) > 1:
        _, i, a, x = heapq.heappop(heap)
        _, _, b, y = heapq.heappop(heap)
        # Fullest beside emptiest: only the windows beyond m meet, a's last with b's last in reverse.
        over = max(0, len(a) + len(b) - m)
        sums = np.concatenate([a, b[: len(b) - over]])
        items = x + y[: len(y) - over]
        if over:
            # b's smallest `over` windows join a's smallest ones, the smallest beside the largest.
            sums[len(a) - over : len(a)] += b[len(b) - over :][::-1]
            for k, q in zip(range(len(a) - over, len(a)), reversed(y[len(y) - over :])):
                items[k] = (items[k], q)
        order = np.argsort(-sums, kind="stable")
        sums = sums[order]
        if len(sums) == m:
            sums -= sums[-1]
        heapq.heappush(heap, (-int(sums[0]), i, sums, [items[k] for k in order.tolist()]))
    out = []
    for tree in heap[0][3] if heap else []:
        group, todo = [], [tree]
        while todo:
            t = todo.pop()
            if isinstance(t, tuple):
                todo += (t[1], t[0])
            else:
                group.append(t)
        out.append(group)
    return out


def windows(sizes: list[int], capacity: int) -> list[list[int]]:
    """Groups of at most ``capacity``; the group count rises whenever differencing exceeds it."""
    m = max(1, -(-sum(sizes) // capacity))
    while True:
        groups = difference(sizes, m)
        if all(sum(sizes[i] for i in g) <= capacity for g in groups):
            return groups
        m += 1


PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class Packer:
    """Collects pieces of one task and lays out windows block by block."""

    def __init__(self, window: int, grain: int, block_windows: int, first_id: int, slack: int = 8) -> None:
        self.window, self.grain, self.full, self.next_id = window, grain, block_windows * (window - slack), first_id
        self.pieces: list[tuple] = []  # doc_id, start, length, crc, doc_tokens
        self.tokens = 0
        self.rows: list[tuple] = []

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        n, start = len(ids), 0
        while n - start >= self.window:
            self.rows.append((doc_id, start, self.window, zlib.crc32(ids[start : start + self.window].tobytes()), n, self.next_id, 0))
            self.next_id += 1
            start += self.window
        while start < n:
            stop = min(n, start + self.grain, start + self.full - self.tokens)
            self.pieces.append((doc_id, start, stop - start, zlib.crc32(ids[start:stop].tobytes()), n))
            self.tokens += stop - start
            start = stop
            if self.tokens == self.full:
                self.flush()

    def flush(self) -> None:
        if not self.pieces:
            return
        for group in windows([p[2] for p in self.pieces], self.window):
            offset = 0
            for i in sorted(group):
                self.rows.append((*self.pieces[i], self.next_id, offset))
                offset += self.pieces[i][2]
            self.next_id += bool(group)
        self.pieces, self.tokens = [], 0

    def take(self) -> pa.RecordBatch:
        columns = list(zip(*self.rows)) or [()] * 7
        self.rows = []
        names = [c.split()[0] for c in PIECES.split(", ")]
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names)


def pack(docs: DataFrame, tokenizer_file: str, window: int = WINDOW, grain: int = 256, block_windows: int = 128) -> DataFrame:
    """One row a piece: document, place in it, checksum of its ids, and place in its sequence."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = word_ids(tokenizer_file)
        packer = Packer(window, grain, block_windows, TaskContext.get().partitionId() << 36)
        for b in common.slices(batches, limit=SLICE):
            for doc_id, ids in zip(b.column("doc_id").to_pylist(), words.ids(b.column("text"))):
                packer.add(doc_id, np.append(ids, np.uint32(END)).astype("<u4"))
            yield packer.take()
            common.tidy()
        packer.flush()
        yield packer.take()

    return common.texts(docs).mapInArrow(run, PIECES)
