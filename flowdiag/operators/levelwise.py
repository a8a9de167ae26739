"""Level-wise miner over partition-local vertical databases (tid lists).

Each input partition is verticalised on its own, so lists stay short and never leave it: only
transactions are dealt, once, if the partition count is to differ from how they lie, and only
candidate counts are exchanged.  A level counts its candidates first, in a narrow pass over the lists;
the counts are summed, and the lists of the sets that are frequent overall are formed in a second
narrow pass.  The reduction's partition count comes from a policy.

Lists come in three forms: ``array`` (tids), ``bitmap`` (a bit a transaction of the partition) and
``difference`` (tids of the shorter set that the longer one lacks).  A task holds one class, the lists
that share all but their last item, at a time.

Rows of a part have to lie in one task, in order of their itemsets, as ``verticalise`` and ``extend``
leave them and ``storage.cut`` brings them back; a Parquet round trip may split a part.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowdiag import storage
from flowdiag.operators import encode
from flowdiag.plans import measure
from flowdiag.plans.policy import Observation, Policy, Static
from flowdiag.ship import ship

#: Frequent sets up to this many rows are sent to every executor when lists are formed.
BROADCAST_SETS = 1_000_000
#: Rows of an output batch, about.
BATCH = 4096

LISTS = {
    "array": "part int, itemset array<int>, tids array<long>, n long",
    "bitmap": "part int, itemset array<int>, bits binary, n long",
    "difference": "part int, itemset array<int>, tids array<long>, n long",
}
COUNTS = "part int, itemset array<int>, local long"


def partitioned(paths: DataFrame, n_input: int | None, part: Column | None = None) -> DataFrame:
    """(part, tid, path), a part in one task: dealt by the given part, else by a hash of the tid.

    Without a count the input's own partitions are the parts and nothing moves.
    """
    if n_input is None:
        return paths.select(F.spark_partition_id().alias("part"), "tid", "path")
    own = (F.pmod(F.xxhash64("tid"), F.lit(n_input)) if part is None else part).cast("int")
    return paths.select(own.alias("part"), "tid", "path").repartitionById(n_input, F.col("part"))


def _arrays(values: np.ndarray, sizes: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(values, kind))


class _Lists:
    """Rows of lists gathered into batches."""

    def __init__(self, form: str) -> None:
        self.form, self.rows, self.held = form, [], 0

    def add(self, part: int, codes: np.ndarray, tids: list[np.ndarray], n: np.ndarray) -> Iterator[pa.RecordBatch]:
        """codes: a row an itemset, one list of tids (or bytes of bits) each."""
        if len(n):
            self.rows.append((part, codes, tids, n))
            self.held += len(n)
        if self.held >= BATCH:
            yield from self.out()

    def out(self) -> Iterator[pa.RecordBatch]:
        if not self.rows:
            return
        parts = np.concatenate([np.full(len(n), p, np.int32) for p, _, _, n in self.rows])
        codes = np.concatenate([c for _, c, _, _ in self.rows]).astype(np.int32)
        lists = [t for _, _, ts, _ in self.rows for t in ts]
        if self.form == "bitmap":
            column = pa.array([t.tobytes() for t in lists], pa.binary())
        else:
            column = _arrays(np.concatenate(lists).astype(np.int64), np.array([len(t) for t in lists]), pa.int64())
        sets = _arrays(codes.reshape(-1), np.full(len(codes), codes.shape[1]), pa.int32())
        n = np.concatenate([n for _, _, _, n in self.rows]).astype(np.int64)
        self.rows, self.held = [], 0
        yield pa.RecordBatch.from_arrays([pa.array(parts), sets, column, pa.array(n)], ["part", "itemset", "bits" if self.form == "bitmap" else "tids", "n"])


def verticalise(tx: DataFrame, form: str = "array") -> DataFrame:
    """(part, itemset, tids, n) with one item each, a pass over each task's own transactions."""
    ship(tx.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, items, tids = [], [], []
        for b in batches:
            paths = b.column("path")
            row = pa.compute.list_parent_indices(paths).to_numpy()
            items.append(paths.flatten().to_numpy())
            parts.append(b.column("part").to_numpy()[row])
            tids.append(b.column("tid").to_numpy()[row])
        if not parts:
            return
        part, item, tid = (np.concatenate(x) for x in (parts, items, tids))
        order = np.lexsort((tid, item, part))
        part, item, tid = part[order], item[order], tid[order]
        made = _Lists(form)
        for a, z in _runs(part[1:] != part[:-1], len(part)):
            seats, seat = np.unique(tid[a:z], return_inverse=True)
            for i, j in _runs(item[a + 1 : z] != item[a : z - 1], z - a):
                own = _bits(seat[i:j], len(seats)) if form == "bitmap" else tid[a + i : a + j]
                yield from made.add(int(part[a]), item[a + i : a + i + 1].reshape(1, 1), [own], np.array([j - i]))
        yield from made.out()

    return tx.select("part", "tid", "path").mapInArrow(run, LISTS[form])


def _runs(starts: np.ndarray, n: int) -> list[tuple[int, int]]:
    """Ends of the runs of n rows, given where a next row differs."""
    cuts = [0, *(np.flatnonzero(starts) + 1).tolist(), n]
    return [(a, z) for a, z in zip(cuts, cuts[1:]) if z > a]


def _bits(seats: np.ndarray, n: int) -> np.ndarray:
    own = np.zeros(-(-n // 64) * 64, np.uint8)
    own[seats] = 1
    return np.packbits(own, bitorder="little")


def _classes(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray, pa.Table]]:
    """(part, codes, rows) of each class; a class may go on in the next batch."""
    held: list[pa.RecordBatch] = []
    last = None
    for b in batches:
        if not b.num_rows:
            continue
        part, codes = b.column("part").to_numpy(), b.column("itemset").flatten().to_numpy().reshape(b.num_rows, -1)
        key = np.column_stack([part, codes[:, :-1]])
        for a, z in _runs((key[1:] != key[:-1]).any(1), len(key)):
            if held and (last != key[a]).any():
                yield _class(held)
                held = []
            held.append(b.slice(a, z - a))
            last = key[a]
    if held:
        yield _class(held)


def _class(held: list[pa.RecordBatch]) -> tuple[int, np.ndarray, pa.Table]:
    rows = pa.Table.from_batches(held)
    sets = rows.column("itemset").combine_chunks()
    return rows.column("part")[0].as_py(), sets.flatten().to_numpy().reshape(rows.num_rows, -1), rows


def _pairs(rows: pa.Table, form: str, single: bool) -> Iterator[tuple[int, np.ndarray, Callable[[np.ndarray], list[np.ndarray]]]]:
    """For each list of a class: its number, how many transactions it shares with each later one, and a
    function that forms the lists of chosen pairs.  ``single``: the sets are single items."""
    n = rows.column("n").to_numpy()
    if form == "bitmap":
        bits = np.frombuffer(b"".join(rows.column("bits").to_pylist()), np.uint64).reshape(len(n), -1)
        for i in range(len(n) - 1):
            both = bits[i] & bits[i + 1 :]
            yield i, np.bitwise_count(both).sum(1, dtype=np.int64), lambda at, both=both: list(both[at])
        return
    column = rows.column("tids").combine_chunks()
    tids, cuts = column.flatten().to_numpy(), np.asarray(column.offsets).astype(np.int64)
    cuts = cuts - cuts[0]
    _, seat = np.unique(tids, return_inverse=True)
    inside = np.zeros(len(tids), bool)
    for i in range(len(n) - 1):
        a, z = cuts[i], cuts[i + 1]
        inside[seat[a:z]] = True
        hit = inside[seat[z:]]
        shared = np.diff(np.concatenate([[0], np.cumsum(hit)])[cuts[i + 1 :] - z])
        inside[seat[a:z]] = False
        of = lambda at, i=i: [(cuts[i + 1 + j], cuts[i + 2 + j]) for j in at.tolist()]
        if form == "array":
            yield i, shared, lambda at, of=of, hit=hit, z=z: [tids[x:y][hit[x - z : y - z]] for x, y in of(at)]
        elif single:
            yield i, shared, lambda at, of=of, a=a, z=z: [np.setdiff1d(tids[a:z], tids[x:y], assume_unique=True) for x, y in of(at)]
        else:
            missing = np.diff(cuts[i + 1 :]) - shared
            yield i, n[i] - missing, lambda at, of=of, hit=hit, z=z: [tids[x:y][~hit[x - z : y - z]] for x, y in of(at)]


def _form(lists: DataFrame, form: str) -> None:
    ship(lists.sparkSession)
    if ("bits" in lists.columns) != (form == "bitmap"):
        raise ValueError(f"the lists aren't of form {form}")


def count_candidates(lists: DataFrame, form: str = "array") -> DataFrame:
    """(part, itemset, local): the local counts of sets one item longer, without forming their lists."""
    _form(lists, form)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, sets, counts = [], [], []

        def out() -> pa.RecordBatch:
            codes = np.concatenate(sets).astype(np.int32)
            columns = [pa.array(np.concatenate(parts)), _arrays(codes.reshape(-1), np.full(len(codes), codes.shape[1]), pa.int32()), pa.array(np.concatenate(counts))]
            for x in (parts, sets, counts):
                x.clear()
            return pa.RecordBatch.from_arrays(columns, ["part", "itemset", "local"])

        for part, codes, rows in _classes(batches):
            for i, n, _ in _pairs(rows, form, codes.shape[1] == 1):
                at = np.flatnonzero(n)
                parts.append(np.full(len(at), part, np.int32))
                sets.append(np.column_stack([np.repeat(codes[i : i + 1], len(at), 0), codes[i + 1 + at, -1]]))
                counts.append(n[at].astype(np.int64))
                if sum(map(len, counts)) >= BATCH:
                    yield out()
        if parts:
            yield out()

    return lists.mapInArrow(run, COUNTS)


def extend(lists: DataFrame, form: str = "array", wanted: set[bytes] | None = None) -> DataFrame:
    """Lists of sets one item longer, formed from pairs with a common beginning; of the ``wanted`` sets only,
    if given (int32 codes as bytes)."""
    _form(lists, form)
    shared = lists.sparkSession.sparkContext.broadcast(wanted) if wanted is not None else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = _Lists(form)
        for part, codes, rows in _classes(batches):
            for i, n, lists_of in _pairs(rows, form, codes.shape[1] == 1):
                at = np.flatnonzero(n)
                sets = np.column_stack([np.repeat(codes[i : i + 1], len(at), 0), codes[i + 1 + at, -1]]).astype(np.int32)
                if shared is not None:
                    good = np.fromiter((s.tobytes() in shared.value for s in sets), bool, len(sets))
                    at, sets = at[good], sets[good]
                yield from made.add(part, sets, lists_of(at), n[at])
        yield from made.out()

    return lists.mapInArrow(run, LISTS[form])


def local_counts(lists: DataFrame) -> DataFrame:
    return lists.select("itemset", F.col("n").alias("local"))


def global_counts(counts: DataFrame, n_reduce: int | None = None) -> DataFrame:
    """(itemset, support); with ``n_reduce`` the reduction has exactly so many partitions."""
    if n_reduce:
        # A part counts a set once, so there is nothing to sum before the exchange; adaptive execution
        # leaves an explicit count alone.
        counts = counts.repartition(n_reduce, "itemset")
    return counts.groupBy("itemset").agg(F.sum("local").alias("support"))


def survivors(lists: DataFrame, frequent: DataFrame, n_input: int | None, form: str = "array") -> DataFrame:
    """Lists of the frequent sets, one item longer than ``lists``.

    Up to BROADCAST_SETS frequent sets travel to the lists.  More are joined: every candidate's list is
    formed and dealt by itemset, and what stays is dealt back to its part.
    """
    if frequent.limit(BROADCAST_SETS + 1).count() <= BROADCAST_SETS:
        known = frequent.select("itemset").toArrow().column("itemset").to_pylist()
        return extend(lists, form, {np.array(s, np.int32).tobytes() for s in known})
    n = n_input or lists.rdd.getNumPartitions()
    return prune(extend(lists, form), frequent).repartitionById(n, F.col("part")).sortWithinPartitions("part", "itemset")


def prune(lists: DataFrame, frequent: DataFrame) -> DataFrame:
    """The lists of frequent sets, by a join."""
    return lists.join(frequent.select("itemset"), "itemset", "left_semi").select(*lists.columns)


def bitmap_lists(lists: DataFrame) -> DataFrame:
    """(part, itemset, bucket, bits): the same lists as bitmaps of tids, 32,768 a bucket, by built-in functions."""
    rows = lists.select("part", "itemset", F.explode("tids").alias("tid"))
    return rows.groupBy("part", "itemset", F.bitmap_bucket_number("tid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("tid")).alias("bits"))


def extend_bitmaps(lists: DataFrame) -> DataFrame:
    """extend() on bitmap_lists(): both sides' buckets are and-ed by an aggregate."""
    side = lambda name: lists.select("part", "bucket", F.expr("slice(itemset, 1, size(itemset) - 1)").alias("head"), F.element_at("itemset", -1).alias(f"{name}_last"), F.col("bits").alias(f"{name}_bits"))
    pairs = side("a").join(side("b"), ["part", "bucket", "head"]).where("a_last < b_last")
    both = pairs.select("part", "bucket", F.concat("head", F.array("a_last", "b_last")).alias("itemset"), F.explode(F.array("a_bits", "b_bits")).alias("bits"))
    met = both.groupBy("part", "itemset", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"))
    return met.where(F.bitmap_count("bits") > 0).select("part", "itemset", "bucket", "bits")


def replication(lists: DataFrame) -> DataFrame:
    """One row: lists over all partitions, distinct itemsets, entries."""
    return lists.agg(F.count(F.lit(1)).alias("lists"), F.count_distinct("itemset").alias("itemsets"), F.sum("n").alias("entries"))


def mine_codes(paths: DataFrame, min_count: int, n_input: int | None = 16, policy: Policy | None = None, part: Column | None = None, log: list | None = None, read_bytes: int | None = None, tids: str = "array") -> DataFrame:
    """(itemset array<int>, support) of length 2 and more; ``log`` gathers one row a level.

    ``read_bytes`` is what the job reads before its first shuffle, for the policy's first selectivity; the
    payload of the first lists stands in for it if it isn't given.  ``tids`` is the lists' form.
    """
    policy, seen = policy or Static(None), []
    lists = storage.cut(verticalise(partitioned(paths, n_input, part), tids))
    parts = n_input or lists.rdd.getNumPartitions()
    out, level = None, 2
    while True:
        counts = storage.keep(count_candidates(lists, tids))
        input_bytes, written = measure.list_bytes(lists), measure.count_bytes(counts)
        if level == 2 and read_bytes is not None:
            input_bytes = read_bytes
        n = policy.next(level - 1, seen, parts, input_bytes, written)
        frequent = storage.keep(global_counts(counts, n).where(F.col("support") > min_count))
        seen.append(Observation(n or 0, 0.0, input_bytes, written))
        if log is not None:
            log.append((level, lists.count(), counts.count(), input_bytes, written, n))
        storage.discard(counts)
        if frequent.isEmpty():
            storage.discard(lists)
            return out if out is not None else frequent
        out = frequent if out is None else out.unionByName(frequent)
        longer = storage.cut(survivors(lists, frequent, n_input, tids))
        storage.discard(lists)
        lists = longer
        level += 1


def mine_levelwise(tx: DataFrame, min_count: int, n_input: int | None = 16, policy: Policy | None = None, part: Column | None = None, read_bytes: int | None = None, tids: str = "array") -> DataFrame:
    """(itemset, size, support) of itemsets in more than ``min_count`` transactions."""
    items = storage.keep(encode.frequent_items(tx, min_count))
    longer = mine_codes(encode.encode(tx, items), min_count, n_input, policy, part, read_bytes=read_bytes, tids=tids)
    ones = items.select(F.array("code").alias("itemset"), "support")
    return encode.decode(ones.unionByName(longer), items)
