"""Near-duplicates by 64-bit fingerprints of word shingles, with pivot distance tables.

Equal fingerprints are one class.  Distinct fingerprints are dealt into buckets in which any two
within ``distance`` bits are sure to meet: 64 bits in distance + 2 blocks, of which at least two must
be equal, so a bucket is a pair of blocks and its values.  Inside a bucket each fingerprint has a row of
a pivot table, its distances to fixed reference fingerprints.  Two fingerprints whose rows differ by
more than ``distance`` in any coordinate can't be near (triangle inequality), so pairs are discarded by
their largest coordinate difference, first coordinate by sorting, and only survivors are verified.

Scale: one fingerprint row a document is written; buckets hold distinct fingerprints only, so copies
never meet; a task streams sorted buckets, joins as it goes and sends on a spanning star, at most one
edge a fingerprint and bucket.  Any fingerprints may share two blocks, so a bucket with over ``HOT`` of
them is split by a third block, which two within the distance must share as well; what is left in a
split bucket agrees in some 30 of 64 bits and is one task's work, 40 bytes a fingerprint.

Defined results: null, empty and blank texts have fingerprint 0 and link like others; fewer words than
a shingle make one shingle; repeated rows are one row each with the same class.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common, graph

WIDTH, DISTANCE, PIVOTS = 4, 4, 24


def fingerprint(text: str, width: int = WIDTH) -> int:
    """Majority of the shingle hashes' bits, as an unsigned number."""
    words = text.encode().lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    k = max(1, len(words) - width + 1)
    last = ends[width - 1 :] if len(words) >= width else ends[-1:]
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(joined[a:b], 42) for a, b in zip(starts[:k].tolist(), last.tolist())], "<u8")
    return majority(hashes)


def majority(hashes: np.ndarray) -> int:
    """The bits that over half the hashes have, as an unsigned number; 0 for no hashes."""
    k, counts = len(hashes), np.zeros(64, np.int64)
    for i in range(0, k, 65_536):
        counts += np.unpackbits(hashes[i : i + 65_536].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * counts > k, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, fp): fp as a signed long with the fingerprint's bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in common.slices(batches):
            fps = np.array([fingerprint(t, width) for t in b.column("text").to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    return common.texts(docs).mapInArrow(run, "doc_id long, fp long")


def cuts_of(n: int, width: int = 64) -> list[int]:
    """Ends of n blocks of like size."""
    return [round(width * i / n) for i in range(n + 1)]


def bucket_keys(fp: Column, distance: int) -> Column:
    """All pairs of blocks with their values, as one long each."""
    n, cuts = distance + 2, cuts_of(distance + 2)
    block = [F.shiftrightunsigned(fp, a).bitwiseAND(F.lit((1 << (b - a)) - 1)) for a, b in zip(cuts, cuts[1:])]
    wide = max(b - a for a, b in zip(cuts, cuts[1:]))
    return F.array(*[F.shiftleft(block[i], wide).bitwiseOR(block[j]).bitwiseOR(F.lit(k << (2 * wide))) for k, (i, j) in enumerate(combinations(range(n), 2))])


def pivots(n: int = PIVOTS) -> np.ndarray:
    return np.random.default_rng(20).integers(0, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.arange(n, dtype=np.uint64) % np.uint64(2)


def tables_of(fps: np.ndarray, refs: np.ndarray) -> np.ndarray:
    """The pivot table: each fingerprint's distances to the reference fingerprints."""
    return np.bitwise_count(fps[:, None] ^ refs[None, :]).astype(np.int8)


def near(tables: np.ndarray, fps: np.ndarray, i: np.ndarray, j: np.ndarray, distance: int) -> np.ndarray:
    """Which pairs (i, j) are within ``distance`` bits: discarded by any coordinate, survivors verified."""
    at = np.arange(len(i))
    for c in range(tables.shape[1]):
        at = at[np.abs(tables[j[at], c] - tables[i[at], c]) <= distance]
    return at[np.bitwise_count(fps[i[at]] ^ fps[j[at]]) <= distance]


def window_ends(keys: np.ndarray, first: np.ndarray, distance: int) -> np.ndarray:
    """Sorted by key and first coordinate: the position after the last that may be near each row."""
    rank = np.concatenate([[0], np.cumsum(keys[1:] != keys[:-1])]).astype(np.int64) * 256 + first
    return np.searchsorted(rank, rank + distance, side="right")


def near_pairs(keys: np.ndarray, fps: np.ndarray, distance: int, refs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions of all pairs of equal key within ``distance`` bits, for small tables only."""
    fps = fps.view(np.uint64)
    tables = tables_of(fps, refs)
    order = np.lexsort((tables[:, 0], keys))
    keys, tables, fps = keys[order], tables[order], fps[order]
    n = np.maximum(window_ends(keys, tables[:, 0], distance) - np.arange(len(keys)) - 1, 0)
    i = np.repeat(np.arange(len(keys)), n)
    j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n)
    some = near(tables, fps, i, j, distance)
    return order[i[some]], order[j[some]]


def stars(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Least position linked to each of n positions, by repeated minima over the links."""
    root = np.arange(n)
    while True:
        before = root.copy()
        low = np.minimum(root[a], root[b])
        np.minimum.at(root, a, low)
        np.minimum.at(root, b, low)
        root = root[root]
        if (root == before).all():
            return root


def roots(keys: np.ndarray, fps: np.ndarray, distance: int, refs: np.ndarray) -> np.ndarray:
    """For rows of whole buckets: a position that stands for all rows linked in the row's bucket."""
    return joining(keys, fps, distance, refs)[0]


def joining(keys: np.ndarray, fps: np.ndarray, distance: int, refs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(root, x, y) for rows of whole buckets: a position that stands for all rows linked in the row's bucket, and the
    positions of the linked pairs that were found while their ends were still apart.

    Each row looks at later rows of its window one by one and jumps over runs that it is already joined
    to, so a crowd of near fingerprints costs a few looks a row, and no pair is held after it was used.
    """
    fps = fps.view(np.uint64)
    tables = tables_of(fps, refs)
    order = np.lexsort((tables[:, 0], keys))
    keys, tables, fps = keys[order], tables[order], fps[order]
    n, end = len(keys), window_ends(keys, tables[:, 0], distance)
    root, at = np.arange(n), np.arange(n)
    ptr, after = at + 1, at + 1  # after: the next row with another root
    pairs = [(at[:0], at[:0])]
    while True:
        alive = ptr < end[at]
        at, ptr = at[alive], ptr[alive]
        if not len(at):
            break
        joined = root[ptr] == root[at]
        ptr[joined] = after[ptr[joined]]
        inside = ptr < end[at]
        x, y = at[inside], ptr[inside]
        linked = near(tables, fps, x, y, distance)
        ptr[inside] += 1
        if len(linked):
            pairs.append((order[x[linked]], order[y[linked]]))
            ends, place = np.unique(np.concatenate([root[x[linked]], root[y[linked]]]), return_inverse=True)
            moved = np.arange(n)
            moved[ends] = ends[stars(place[: len(linked)], place[len(linked) :], len(ends))]
            root = moved[root]
            cuts = np.append(np.flatnonzero(root[1:] != root[:-1]) + 1, n)
            after = cuts[np.searchsorted(cuts, np.arange(n), side="right")] if n > 1 else np.array([n])
    out = np.empty(n, np.int64)
    out[order] = order[root]
    return out, *(np.concatenate(p) for p in zip(*pairs))


#: A bucket with more fingerprints than this is dealt anew by a third block.
HOT = 20_000


def third_keys(fp: Column, key: Column, distance: int) -> Column:
    """Keys that split a bucket: its pair of blocks is equal, so all differing bits are among the others; of
    distance + 1 cuts of these at least one is equal."""
    edges = cuts_of(distance + 2)
    wide = max(b - a for a, b in zip(edges, edges[1:]))
    rests = []
    for i, j in combinations(range(distance + 2), 2):
        rest, width = F.lit(0).cast("long"), 0
        for k, (a, b) in enumerate(zip(edges, edges[1:])):
            if k not in (i, j):
                rest = rest.bitwiseOR(F.shiftleft(F.shiftrightunsigned(fp, a).bitwiseAND(F.lit((1 << (b - a)) - 1)), width))
                width += b - a
        at = cuts_of(distance + 1, width)
        rests.append(F.array(*[F.xxhash64(key, F.lit(c), F.shiftrightunsigned(rest, a).bitwiseAND(F.lit((1 << (b - a)) - 1))) for c, (a, b) in enumerate(zip(at, at[1:]))]))
    return F.element_at(F.array(*rests), (F.shiftrightunsigned(key, 2 * wide) + 1).cast("int"))


def dealt(distinct: DataFrame, distance: int, hot: int) -> DataFrame:
    """(fp, key): any two within ``distance`` bits share a key; crowded buckets are split."""
    rows = distinct.select("fp", F.explode(bucket_keys(F.col("fp"), distance)).alias("key"))
    # Counted by key with partial sums; a crowded key has over ``hot`` rows, so these are few.
    crowded = common.stored(rows.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot).select("key", F.lit(True).alias("split")))
    if crowded.isEmpty():
        return rows
    marked = rows.join(crowded, "key", "left")
    return marked.select("fp", F.explode(F.when(F.col("split"), third_keys(F.col("fp"), F.col("key"), distance)).otherwise(F.array("key"))).alias("key"))


def whole_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(keys, fps) of whole buckets from batches sorted by key."""
    held: list[tuple[np.ndarray, np.ndarray]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        keys, fps = batch.column("key").to_numpy(), batch.column("fp").to_numpy()
        # The last bucket may go on in the next batch.
        cut = int(np.searchsorted(keys, keys[-1]))
        if cut:
            held.append((keys[:cut], fps[:cut]))
            yield tuple(np.concatenate(x) for x in zip(*held))
            held = []
        held.append((keys[cut:], fps[cut:]))
    if held:
        yield tuple(np.concatenate(x) for x in zip(*held))


def links(distinct: DataFrame, distance: int = DISTANCE, n_pivots: int = PIVOTS, hot: int = HOT) -> DataFrame:
    """(a, b): for the fingerprints of each bucket, edges that connect exactly what links connect."""
    refs = pivots(n_pivots)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, fps in whole_buckets(batches):
            root = roots(keys, fps, distance, refs)
            child = np.flatnonzero(root != np.arange(len(fps)))
            yield pa.RecordBatch.from_arrays([pa.array(fps[child]), pa.array(fps[root[child]])], ["a", "b"])

    return dealt(distinct, distance, hot).repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long")


def near_fingerprints(distinct: DataFrame, distance: int = DISTANCE, n_pivots: int = PIVOTS, hot: int = HOT) -> DataFrame:
    """(a, b): pairs of distinct fingerprints within ``distance`` bits, for a check on the texts to follow.

    Found as ``links`` finds its edges, inside block buckets and by pivot tables, but as pairs that were really
    compared: those that joined two groups when they were looked at.
    """
    refs = pivots(n_pivots)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, fps in whole_buckets(batches):
            x, y = joining(keys, fps, distance, refs)[1:]
            yield pa.RecordBatch.from_arrays([pa.array(fps[x]), pa.array(fps[y])], ["a", "b"])

    pairs = dealt(distinct, distance, hot).repartition("key").sortWithinPartitions("key").mapInArrow(run, "a long, b long")
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def classes(docs: DataFrame, width: int = WIDTH, distance: int = DISTANCE) -> DataFrame:
    """(doc_id, fp, component_id)."""
    fps = common.stored(fingerprints(docs, width))
    distinct = common.stored(fps.groupBy("fp").agg(F.min("doc_id").alias("least")))
    roots = graph.components(links(distinct, distance)).withColumnRenamed("node", "fp")
    named = distinct.join(roots, "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    best = named.groupBy("root").agg(F.min("least").alias("component_id"))
    return fps.join(common.stored(named.join(best, "root").select("fp", "component_id")), "fp").select("doc_id", "fp", "component_id")


def digest(docs: DataFrame) -> DataFrame:
    return classes(docs).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame) -> DataFrame:
    """Stage form: one document of each class stays, the one with the smallest doc_id (of repeated rows, all with it).

    The stage's classes are those of ``neardup`` (five-word shingles, similarity 0.8), not the digest's: fingerprints
    and pivot tables find the near pairs first, whole sets verify them, and an exact way finds what they missed.
    """
    from . import neardup  # which stands on this module

    docs = docs.select(*common.DOC_COLUMNS)
    gone = neardup.classes(docs).where(F.col("doc_id") != F.col("component_id")).select("doc_id")
    return docs.join(gone, "doc_id", "left_anti").select(*common.DOC_COLUMNS)
