"""Near-duplicates by SimHash fingerprints and pivot tables, verified and made whole by exact Jaccard similarity.

Texts are linked if their sets of five-word shingles have a similarity of at least 0.8.  First each set has a
fingerprint, the majority of its shingles' bits; equal fingerprints and those that ``simhash`` finds near by block
buckets and pivot tables are candidates, verified on the whole sets.  Fingerprints of similar sets may differ in more
bits, so what they miss is found by rare-first prefixes, which look only at sets not yet connected.  Two similar sets
of n shingles share at least 4n/5 of either, so under any common order the first n - ceil(4n/5) + 1
shingles of both have one in common (the longest prefix of one that the other could miss, and one
more).  The order puts shingles that are frequent in a bounded sample last; any order is exact, this
one keeps buckets small.  Inside a bucket pairs are discarded by their sizes and by parity sketches (a
bit a slot, flipped by each shingle: differing bits never exceed the shingles that are in one set
only), and only survivors are verified on the whole sets.

Scale: sets are formed in one pass, which keeps of each its prefix and sketches; exact copies are one
key from then on, before any shingle is dealt.  Pairs of a bucket are taken by their distance in it, two
positions first (and an anchor row that many share) and eight times as many in each later round, and
those that earlier rounds connected are left out: a crowd of copies costs a few pairs a copy.  Pairs meet a wide sketch next, a bit a
shingle or more, which unlike texts of any length fail; whole sets are formed again for the documents
of the pairs that are left, one for each key.  Unlike texts whose rarest shingles are all the same still
meet in pairs; no bucket is cut.

Defined results: texts without words are one class; fewer words than a shingle make one shingle;
repeated rows are one row each with the same class.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowdiag import storage

from . import common, graph, simhash

#: Similarity as a fraction, so that comparisons are exact.
WIDTH, PART, WHOLE = 5, 4, 5
SLOTS = 256
#: Sampled documents, the least count of a frequent shingle in them, and how many are told to all tasks.
SAMPLE, OFTEN, MOST = 20_000, 3, 100_000
#: Positions in the first round, and the factor of later rounds.
WINDOW, FACTOR = 2, 8
#: Rows of a bucket that share an anchor in the first round.
ANCHOR = 64
#: Keys up to this number are broadcast; more are joined by a shuffle.
FEW_KEYS = 500_000

#: Parts that sets of one fingerprint are dealt into, each with a set that stands for it.
PARTS = 256

Briefs = "doc_id long, key long, n int, fp long, sketch binary, wide binary, tops binary"
Sets = "doc_id long, key long, items binary"


class Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        h = self[word] = xxhash.xxh64_intdigest(word, 42)
        return h


def shingles(text: str, known: Hashes, width: int = WIDTH) -> np.ndarray:
    """Sorted distinct hashes of the shingles."""
    words = text.encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    w = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    k = max(1, len(w) - width + 1)
    h = np.zeros(k, np.uint64)
    for i in range(min(width, len(w))):
        h = (h ^ w[i : i + k]) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(32)
    return np.unique(h)


def sketch(items: np.ndarray, slots: int = SLOTS) -> bytes:
    bits = np.bincount((items % np.uint64(slots)).astype(np.int64), minlength=slots) & 1
    return np.packbits(bits.astype(np.uint8)).tobytes()


def wide_slots(n: int) -> int:
    """A power of two, at least the number of shingles."""
    return max(SLOTS, 1 << (max(n, 1) - 1).bit_length())


def differing(x: bytes, y: bytes) -> int:
    """Differing bits of two wide sketches; the longer is folded, slot by slot, to the shorter's length."""
    x, y = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
    if len(x) < len(y):
        x, y = y, x
    while len(x) > len(y):
        x = x[: len(x) // 2] ^ x[len(x) // 2 :]
    return int(np.bitwise_count(x ^ y).sum(dtype=np.int64))


def may_be_similar(differ, n, m):
    """No similar sets of n and m shingles have more shingles in one of them only."""
    return (WHOLE + PART) * differ <= (WHOLE - PART) * (n + m)


def formed(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[pa.Array, list[np.ndarray], np.ndarray]]:
    """(ids, sets, keys) of some texts at a time: a key is a hash of the whole set."""
    for b in common.slices(batches):
        known = Hashes()
        found = [shingles(t, known, width) for t in b.column("text").to_pylist()]
        yield b.column("doc_id"), found, np.array([xxhash.xxh64_intdigest(x.tobytes()) for x in found], np.uint64).view(np.int64)
    common.tidy()


def sets(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, key, items)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, found, keys in formed(batches, width):
            yield pa.RecordBatch.from_arrays([ids, pa.array(keys), pa.array([x.tobytes() for x in found], pa.binary())], ["doc_id", "key", "items"])

    return common.texts(docs).mapInArrow(run, Sets)


def briefs(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, key, n, fp, sketch, wide, tops): what candidates are found by; tops is the prefix."""
    often, counts = frequent(docs, width)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, found, keys in formed(batches, width):
            binary = lambda xs: pa.array(xs, pa.binary())
            fps = np.array([simhash.majority(x) for x in found], np.uint64).view(np.int64)
            columns = [ids, pa.array(keys), pa.array([len(x) for x in found], pa.int32()), pa.array(fps), binary([sketch(x) for x in found])]
            columns += [binary([sketch(x, wide_slots(len(x))) for x in found]), binary([prefix(x, often, counts).tobytes() for x in found])]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "key", "n", "fp", "sketch", "wide", "tops"])

    return common.texts(docs).mapInArrow(run, Briefs)


def frequent(docs: DataFrame, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that are frequent in a sample of the documents, sorted, and their counts there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, found, _ in formed(batches, width):
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view(np.int64))], ["item"])

    n, span = docs.count(), 1 << 20
    some = common.texts(docs).where(F.pmod(F.xxhash64("doc_id", F.lit(20)), F.lit(span)) < F.lit(-(-span * SAMPLE // max(n, 1))))
    counts = some.mapInArrow(run, "item long").groupBy("item").count().where(F.col("count") >= OFTEN)
    told = counts.orderBy(F.desc("count"), "item").limit(MOST).toArrow()
    items = told.column("item").to_numpy().view(np.uint64)
    order = np.argsort(items)
    return items[order], told.column("count").to_numpy()[order]


def prefix(items: np.ndarray, often: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The rarest shingles of a set of which any similar set must hold one."""
    size = len(items) - -(-PART * len(items) // WHOLE) + 1
    if len(often):
        at = np.minimum(np.searchsorted(often, items), len(often) - 1)
        items = items[np.argsort(np.where(often[at] == items, counts[at], 0), kind="stable")]
    return items[:size]


def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of whole buckets from batches sorted by ``item``; a bucket may go on in the next batch."""
    kept: list[pa.RecordBatch] = []
    for b in batches:
        if not b.num_rows:
            continue
        items = b.column("item").to_numpy()
        cut = int(np.searchsorted(items, items[-1]))
        if cut or (kept and kept[-1].column("item")[-1].as_py() != items[0]):
            yield pa.Table.from_batches([*kept, *([b.slice(0, cut)] if cut else [])])
            kept = []
        kept.append(b.slice(cut))
    if kept:
        yield pa.Table.from_batches(kept)


def shared(keyed: DataFrame) -> DataFrame:
    """(item, key, n): prefix shingles that several sets of fitting sizes have."""

    def dealt(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, 1000):
                some = b.slice(i, 1000)
                tops = [np.frombuffer(raw, np.int64) for raw in some.column("tops").to_pylist()]
                sizes = [len(x) for x in tops]
                rows = [np.concatenate(tops), np.repeat(some.column("key").to_numpy(), sizes), np.repeat(some.column("n").to_numpy(), sizes)]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in rows], ["item", "key", "n"])
        common.tidy()

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole(batches):
            item, key, n = (t.column(c).to_numpy() for c in ("item", "key", "n"))
            new = np.ones(len(item), bool)
            new[1:] = (item[1:] != item[:-1]) | (key[1:] != key[:-1])
            item, key, n = item[new], key[new], n[new]
            same = item[1:] == item[:-1]
            # Sorted by size: a row without a neighbour of fitting size has no partner at all.
            fits = same & (WHOLE * n[:-1].astype(np.int64) >= PART * n[1:].astype(np.int64))
            keep = np.append(fits, False) | np.append(False, fits)
            yield pa.RecordBatch.from_arrays([pa.array(x[keep]) for x in (item, key, n)], ["item", "key", "n"])

    rows = keyed.where("n > 0").select("key", "n", "tops").mapInArrow(dealt, "item long, key long, n int")
    return rows.repartition("item").sortWithinPartitions("item", "n", "key").mapInArrow(met, "item long, key long, n int")


def candidates(met: DataFrame, low: int, high: int) -> DataFrame:
    """(a, b): sets ``low`` to ``high - 1`` positions apart in a bucket that may be similar and aren't connected."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole(batches):
            item, key, n, root = (t.column(c).to_numpy() for c in ("item", "key", "n", "root"))
            n = n.astype(np.int64)
            bits = np.frombuffer(b"".join(t.column("sketch").to_pylist()), np.uint64).reshape(len(item), -1)

            def open_pairs(x: np.ndarray, y: np.ndarray) -> Iterator[pa.RecordBatch]:
                for i in range(0, len(x), 65_536):
                    p, q = x[i : i + 65_536], y[i : i + 65_536]
                    some = (root[p] != root[q]) & (WHOLE * n[p] >= PART * n[q])
                    p, q = p[some], q[some]
                    differ = np.bitwise_count(bits[p] ^ bits[q]).sum(1, dtype=np.int64)
                    some = may_be_similar(differ, n[p], n[q])
                    p, q = p[some], q[some]
                    if len(p):
                        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(key[p], key[q])), pa.array(np.maximum(key[p], key[q]))], ["a", "b"])

            at = np.arange(len(item))
            if low == 1:
                # An anchor for every so many rows of a bucket, so that a crowd hangs together by few steps.
                place = at - np.searchsorted(item, item)
                span = np.where(place % ANCHOR, ANCHOR, ANCHOR * ANCHOR)  # anchors have anchors of their own
                anchor = at - place + (place - 1) // span * span
                far = at[place >= high]
                yield from open_pairs(anchor[far], far)
            for step in range(low, high):
                at = at[at + step < len(item)]
                # Sorted by bucket and size: once either is too far it stays so.
                at = at[(item[at] == item[at + step]) & (WHOLE * n[at] >= PART * n[at + step])]
                if not len(at):
                    break
                yield from open_pairs(at, at + step)

    return met.repartition("item").sortWithinPartitions("item", "n", "key").mapInArrow(run, "a long, b long").distinct()


def unlike_dropped(pairs: DataFrame, keyed: DataFrame) -> DataFrame:
    """The pairs (a, b) whose wide sketches leave it open whether they are similar."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = zip(*(b.column(c).to_pylist() for c in ("x", "y", "n", "m")))
            yield b.select(["a", "b"]).filter(pa.array([may_be_similar(differing(x, y), n, m) for x, y, n, m in rows], pa.bool_()))

    side = lambda k, c, n: keyed.select(F.col("key").alias(k), F.col("wide").alias(c), F.col("n").alias(n))
    return pairs.join(side("a", "x", "n"), "a").join(side("b", "y", "m"), "b").select("a", "b", "x", "y", "n", "m").mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, pool: DataFrame) -> DataFrame:
    """The pairs whose sets are similar."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = []
            for x, y in zip(b.column("x").to_pylist(), b.column("y").to_pylist()):
                both = np.concatenate([np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)])
                union = len(np.unique(both))
                keep.append(WHOLE * (len(both) - union) >= PART * union)
            yield b.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))
        common.tidy()

    side = lambda k, c: pool.select(F.col("key").alias(k), F.col("items").alias(c))
    return pairs.join(side("a", "x"), "a").join(side("b", "y"), "b").select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def chosen(docs: DataFrame, pairs: DataFrame, keyed: DataFrame, width: int) -> DataFrame:
    """(key, items) of the sets in the pairs, formed anew from one document of each."""
    need = pairs.select(F.col("a").alias("key")).unionByName(pairs.select(F.col("b").alias("key"))).distinct()
    need = common.stored(keyed.select("key", "least").join(need, "key", "left_semi"))
    few = need.count() <= FEW_KEYS
    side = lambda df: F.broadcast(df) if few else df
    # Documents first, by id, so that only theirs are formed; a repeated id may have other sets, too.
    here = common.texts(docs).join(side(need.select(F.col("least").alias("id")).distinct()), F.col("doc_id").eqNullSafe(F.col("id")), "left_semi")
    wanted = need.select(F.col("key").alias("k"), "least")
    found = sets(here, width).join(side(wanted), (F.col("key") == F.col("k")) & F.col("doc_id").eqNullSafe(F.col("least")), "left_semi")
    return found.select("key", "items").dropDuplicates(["key"])


def by_fingerprints(keyed: DataFrame) -> DataFrame:
    """(a, b): sets of equal or near fingerprints, a few pairs a set: each with the one that stands for its part of the
    fingerprint, these with the fingerprint's own, and those with the own ones of near fingerprints."""
    sets_ = keyed.where("n > 0").select("key", "fp", F.pmod("key", F.lit(PARTS)).alias("part"))
    parts = common.stored(sets_.groupBy("fp", "part").agg(F.min("key").alias("first")))
    own = common.stored(parts.groupBy("fp").agg(F.min("first").alias("own")))
    inside = sets_.join(parts, ["fp", "part"]).select(F.col("first").alias("a"), F.col("key").alias("b"))
    across = parts.join(own, "fp").select(F.col("own").alias("a"), F.col("first").alias("b"))
    side = lambda fp, key: own.select(F.col("fp").alias(fp), F.col("own").alias(key))
    near = simhash.near_fingerprints(own.select("fp")).toDF("f", "g").join(side("f", "a"), "f").join(side("g", "b"), "g").select("a", "b")
    out = common.stored(inside.unionByName(across).where("a <> b").unionByName(near))
    storage.discard(parts, own)
    return out


def with_links(docs: DataFrame, keyed: DataFrame, named: DataFrame, open_: DataFrame, width: int) -> DataFrame:
    """(node, root) with those of the pairs ``open_`` (spent here) that hold on the whole sets."""
    # Where earlier rounds joined all that may be similar, a later one finds nothing to do.
    pairs = common.stored(unlike_dropped(open_, keyed)) if not open_.isEmpty() else open_
    if pairs.isEmpty():
        storage.discard(open_, pairs)
        return named
    storage.discard(open_)
    pool = common.stored(chosen(docs, pairs, keyed, width))
    before, found = named, verified(pairs, pool)
    named = common.stored(graph.components(found.unionByName(named.select(F.col("node").alias("a"), F.col("root").alias("b")))))
    storage.discard(before, pairs, pool)
    return named


def roots(docs: DataFrame, keyed: DataFrame, width: int) -> DataFrame:
    """(node, root) of the keys that are linked to others."""
    named = common.stored(graph.components(keyed.select(F.col("key").alias("a"), F.col("key").alias("b")).limit(0)))
    named = with_links(docs, keyed, named, by_fingerprints(keyed), width)
    met = common.stored(shared(keyed))
    largest = met.groupBy("item").count().agg(F.max("count")).first()[0] or 0
    low, high = 1, WINDOW + 1
    while low < largest:
        marked = keyed.select("key", "sketch").join(named.withColumnRenamed("node", "key"), "key", "left").withColumn("root", F.coalesce("root", "key"))
        open_ = common.stored(candidates(met.join(marked, "key"), low, high))
        low, high = high, FACTOR * high
        named = with_links(docs, keyed, named, open_, width)
    storage.discard(met)
    return named


def classes(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, component_id): component_id is the least doc_id of the class.

    Sets are larger than their texts, so they are never stored whole.
    """
    brief = common.stored(briefs(docs, width))
    firsts = [F.first(c).alias(c) for c in ("n", "fp", "sketch", "wide", "tops")]
    keyed = common.stored(brief.groupBy("key").agg(F.min("doc_id").alias("least"), *firsts))
    ids = common.stored(brief.select("doc_id", "key"))
    storage.discard(brief)
    linked = roots(docs, keyed, width)
    named = keyed.select("key", "least").join(linked.withColumnRenamed("node", "key"), "key", "left").select("key", "least", F.coalesce("root", "key").alias("root"))
    best = named.groupBy("root").agg(F.min("least").alias("component_id"))
    out = common.stored(named.join(best, "root").select("key", "component_id"))
    storage.discard(keyed)
    return ids.join(out, "key").select("doc_id", "component_id")
