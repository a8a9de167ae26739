"""Line dedup with sharded cuckoo filters over exact reference tables.

A line's key is the stripped, lower-cased line; keys travel as two 64-bit hashes.  The index has
* postings: one row a line that is long enough, with its document and place, the exact reference table;
* frequent: keys held by at least ``min_docs`` documents, with their reference count and keeper (the
  largest doc_id, which keeps its lines);
* filters: one cuckoo filter a shard over the frequent keys' first hash.
A line is looked up in the filter first; only lines that pass reach the exact table, which corrects
the filter's rare false positives.  Inserting documents adds postings, deleting hides them; either
counts only the keys of the documents concerned anew, and the filters take in or give up exactly the
keys whose frequency changed, so dedup can be undone.  ``compact`` writes the postings anew after many
changes.

Scale: keys are counted with map-side combining, so a line held by every document is one row a task.
Shards grow in number with the keys.  Filters are broadcast while all of them fit ``BROADCAST_BYTES``;
beyond that every posting goes to the exact table.  A document's drops are places of lines, applied in
time linear in its lines; texts are shuffled to meet them only where lines drop (up to ``MOST_IDS`` such
documents, which are told to every executor; with more of them all texts are).

Defined results: a null or empty text is one empty line; repeated rows of a doc_id count once as a
holder and lose their own lines each; lines under ``min_length`` code points always stay.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

MIN_LENGTH, MIN_DOCS = 40, 5
BROADCAST_BYTES = 64 << 20
#: Fewest shards, and keys a shard beyond them.
SHARDS, SHARD_KEYS = 64, 1_000_000
#: Documents, or changed keys, that are broadcast at most (some 40 bytes each).
MOST_IDS = 1_000_000
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


class Cuckoo:
    """Cuckoo filter of 16-bit fingerprints, four to a bucket; 0 marks a free slot."""

    SLOTS, KICKS = 4, 200

    def __init__(self, buckets: int = 64) -> None:
        self.table = np.zeros((buckets, self.SLOTS), np.uint16)

    def _places(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        keys = np.asarray(keys).astype(np.uint64)
        mask = np.uint64(len(self.table) - 1)
        mark = ((keys >> np.uint64(48)) % np.uint64(65535) + np.uint64(1)).astype(np.uint16)
        first = keys & mask
        return mark, first, self._other(first, mark)

    def _other(self, bucket: np.ndarray, mark: np.ndarray) -> np.ndarray:
        mask = np.uint64(len(self.table) - 1)
        with np.errstate(over="ignore"):  # the product wraps around
            return (bucket ^ ((mark.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(20))) & mask

    def contains(self, keys: np.ndarray) -> np.ndarray:
        mark, a, b = self._places(keys)
        return (self.table[a] == mark[:, None]).any(1) | (self.table[b] == mark[:, None]).any(1)

    def insert(self, keys: np.ndarray) -> bool:
        """False if a key found no place; the filter is then to be rebuilt larger."""
        for mark, a, b in zip(*self._places(keys)):
            if not (self._put(a, mark) or self._put(b, mark) or self._kick(a, mark)):
                return False
        return True

    def _put(self, bucket: np.uint64, mark: np.uint16) -> bool:
        free = np.flatnonzero(self.table[bucket] == 0)
        if len(free):
            self.table[bucket, free[0]] = mark
        return bool(len(free))

    def _kick(self, bucket: np.uint64, mark: np.uint16) -> bool:
        for turn in range(self.KICKS):
            slot = turn % self.SLOTS
            mark, self.table[bucket, slot] = self.table[bucket, slot], mark
            bucket = self._other(np.uint64(bucket), np.uint16(mark))
            if self._put(bucket, mark):
                return True
        return False

    def delete(self, keys: np.ndarray) -> None:
        """Only for keys that were inserted."""
        for mark, a, b in zip(*self._places(keys)):
            for bucket in (a, b):
                at = np.flatnonzero(self.table[bucket] == mark)
                if len(at):
                    self.table[bucket, at[0]] = 0
                    break

    @classmethod
    def of(cls, keys: np.ndarray) -> Cuckoo:
        buckets = 64
        while buckets * cls.SLOTS * 0.8 < len(keys):
            buckets *= 2
        while not (out := cls(buckets))._fill(keys):
            buckets *= 2
        return out

    def _fill(self, keys: np.ndarray) -> bool:
        """Insert into an empty filter: all at once into first, then second buckets; the rest one by one."""
        mark, *buckets = self._places(keys)
        load, left = np.zeros(len(self.table), np.int64), np.arange(len(mark))
        for bucket in buckets:
            order = left[np.argsort(bucket[left], kind="stable")]
            b = bucket[order].astype(np.int64)
            rank = np.arange(len(b)) - np.searchsorted(b, b)
            fits = load[b] + rank < self.SLOTS
            self.table[b[fits], (load[b] + rank)[fits]] = mark[order[fits]]
            np.add.at(load, b[fits], 1)
            left = order[~fits]
        return self.insert(np.asarray(keys)[left])

    def dump(self) -> bytes:
        return struct.pack("<q", len(self.table)) + self.table.tobytes()

    @classmethod
    def load(cls, data: bytes) -> Cuckoo:
        out = cls(1)
        out.table = np.frombuffer(data, np.uint16, offset=8).reshape(struct.unpack_from("<q", data)[0], cls.SLOTS).copy()
        return out


def lines(text: Column) -> Column:
    return F.split(text, "\n")


def key_of(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(common.BLANKS)), _UPPER, _LOWER)


def key_hash(line: Column, min_length: int) -> Column:
    """Two hashes of the key; null for a line that is too short to matter."""
    pair = lambda k: F.when(F.length(k) >= min_length, F.struct(F.xxhash64(k).alias("k1"), F.xxhash64(F.lit("line"), k).alias("k2")))
    return F.when(F.length(line) >= min_length, common.let(key_of(line), pair))


def body(text: Column) -> Column:
    """Tells texts of a repeated doc_id apart."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def postings(docs: DataFrame, min_length: int = MIN_LENGTH) -> DataFrame:
    """(k1, k2, doc_id, body, at): a row a line that is long enough, with its place."""
    keyed = F.transform(lines(F.col("text")), lambda x, i: F.struct(key_hash(x, min_length).alias("k"), i.alias("at")))
    rows = common.texts(docs).select("doc_id", body(F.col("text")).alias("body"), F.explode(F.filter(keyed, lambda x: x["k"].isNotNull())).alias("x"))
    return rows.select("x.k.k1", "x.k.k2", "doc_id", "body", "x.at")


def shards_for(n_keys: int) -> int:
    n = SHARDS
    while n * SHARD_KEYS < n_keys:
        n *= 2
    return n


def shard(k1: Column, n: int) -> Column:
    return F.pmod(F.shiftright(k1, 24), F.lit(n)).cast("int")


def few(df: DataFrame) -> DataFrame:
    """df as a broadcast side if it has at most MOST_IDS rows."""
    return F.broadcast(df) if df.limit(MOST_IDS + 1).count() <= MOST_IDS else df


FILTERS = "shard int, data binary"


def build_filters(frequent: DataFrame, shards: int = SHARDS) -> DataFrame:
    def build(keys: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"shard": [keys["shard"].iloc[0]], "data": [Cuckoo.of(keys["k1"].to_numpy()).dump()]})

    return frequent.select(shard(F.col("k1"), shards).alias("shard"), "k1").groupBy("shard").applyInPandas(build, FILTERS)


def update_filters(filters: DataFrame, changed: DataFrame, shards: int = SHARDS) -> DataFrame:
    """changed: (k1, added).  Added keys go in, others come out; a full filter is an error of the caller's size."""

    def update(old: pd.DataFrame, keys: pd.DataFrame) -> pd.DataFrame:
        number = (old if len(old) else keys)["shard"].iloc[0]
        box = Cuckoo.load(old["data"].iloc[0]) if len(old) else Cuckoo()
        if len(keys):
            box.delete(keys.loc[~keys["added"], "k1"].to_numpy())
            # ``full`` tells the caller to rebuild this shard from the exact table.
            if not box.insert(keys.loc[keys["added"], "k1"].to_numpy()):
                return pd.DataFrame({"shard": [number], "data": [b""]})
        return pd.DataFrame({"shard": [number], "data": [box.dump()]})

    changed = changed.select(shard(F.col("k1"), shards).alias("shard"), "k1", "added")
    return filters.groupBy("shard").cogroup(changed.groupBy("shard")).applyInPandas(update, FILTERS)


def probe(rows: DataFrame, filters: DataFrame, shards: int = SHARDS) -> DataFrame:
    """The rows whose k1 a filter admits; all rows if the filters are too large to broadcast."""
    size = filters.agg(F.sum(F.octet_length("data"))).first()[0] or 0
    if size > BROADCAST_BYTES:
        return rows
    boxes = rows.sparkSession.sparkContext.broadcast({r["shard"]: bytes(r["data"]) for r in filters.collect()})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        loaded = {s: Cuckoo.load(d) for s, d in boxes.value.items()}
        for b in batches:
            k1 = b.column("k1").to_numpy(zero_copy_only=False)
            number = (k1 >> 24) % shards
            hit = np.zeros(len(k1), bool)
            for s, box in loaded.items():
                at = np.flatnonzero(number == s)
                hit[at] = box.contains(k1[at])
            yield b.filter(pa.array(hit))

    return rows.mapInArrow(run, rows.schema)


def frequent_keys(held: DataFrame, min_docs: int) -> DataFrame:
    """(k1, k2, n_docs, keeper) of keys with at least min_docs distinct documents."""
    once = held.select("k1", "k2", "doc_id").distinct()
    return once.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n_docs"), F.max("doc_id").alias("keeper")).where(F.col("n_docs") >= min_docs)


@dataclass(frozen=True)
class LineIndex:
    """postings, frequent keys and filters; the postings may be a view of several stored tables."""

    held: DataFrame
    frequent: DataFrame
    filters: DataFrame
    min_length: int
    min_docs: int
    shards: int

    @classmethod
    def build(cls, docs: DataFrame, min_length: int = MIN_LENGTH, min_docs: int = MIN_DOCS) -> LineIndex:
        """Rows per key bound documents per key from above; only keys that pass get a filter entry and an exact count."""
        held = common.stored(postings(docs, min_length))
        rough = common.stored(held.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_docs).select("k1"))
        shards = shards_for(rough.count())
        filters = common.stored(build_filters(rough, shards))
        frequent = common.stored(frequent_keys(probe(held, filters, shards), min_docs))
        return cls(held, frequent, filters, min_length, min_docs, shards)

    def _changed(self, held: DataFrame, touched: DataFrame) -> LineIndex:
        """touched: the keys (k1, k2) of the documents that came or went; only they are counted anew."""
        keys = few(common.stored(touched.select("k1", "k2").distinct()))
        again = common.stored(frequent_keys(held.join(keys, ["k1", "k2"], "left_semi"), self.min_docs))
        frequent = common.stored(self.frequent.join(keys, ["k1", "k2"], "left_anti").select(*self.frequent.columns).unionByName(again))
        was, now = self.frequent.join(keys, ["k1", "k2"], "left_semi").select("k1", "k2"), again.select("k1", "k2")
        changed = now.join(was, ["k1", "k2"], "left_anti").withColumn("added", F.lit(True)).unionByName(was.join(now, ["k1", "k2"], "left_anti").withColumn("added", F.lit(False)))
        filters = common.stored(update_filters(self.filters, changed, self.shards))
        full = filters.where(F.octet_length("data") == 0).select("shard")
        rebuilt = build_filters(frequent.withColumn("shard", shard(F.col("k1"), self.shards)).join(full, "shard", "left_semi"), self.shards)
        return replace(self, held=held, frequent=frequent, filters=common.stored(filters.where(F.octet_length("data") > 0).unionByName(rebuilt)))

    def insert(self, docs: DataFrame) -> LineIndex:
        new = common.stored(postings(docs, self.min_length))
        return self._changed(self.held.unionByName(new), new)

    def delete(self, doc_ids: DataFrame) -> LineIndex:
        gone = few(common.stored(doc_ids.select("doc_id").distinct()))
        removed, left = (self.held.join(gone, "doc_id", how).select(*self.held.columns) for how in ("left_semi", "left_anti"))
        return self._changed(left, removed)

    def compact(self) -> LineIndex:
        return replace(self, held=common.stored(self.held))

    def dropped(self) -> DataFrame:
        """(doc_id, body, drop): the places of the lines that the text loses."""
        hits = probe(self.held, self.filters, self.shards)
        lost = hits.join(self.frequent, ["k1", "k2"]).where(F.col("doc_id") < F.col("keeper"))
        return lost.groupBy("doc_id", "body").agg(F.collect_set("at").alias("drop"))


def trim(docs: DataFrame, index: LineIndex) -> DataFrame:
    """docs with ``kept_text``, ``n_lines`` and ``n_dropped`` added."""
    drop = common.stored(index.dropped()).select(F.col("doc_id").alias("_id"), F.col("body").alias("_body"), F.col("drop").alias("_drop"))
    here = docs["doc_id"] == F.col("_id")
    ids = drop.select("_id").distinct()
    side = few(ids)
    some, rest = (docs, None) if side is ids else (docs.join(side, here, "left_semi"), docs.join(side, here, "left_anti"))
    joined = some.join(drop, (some["doc_id"] == F.col("_id")) & (body(some["text"]) == F.col("_body")), "left").drop("_id", "_body")
    if rest is not None:
        joined = joined.unionByName(rest.withColumn("_drop", F.lit(None).cast("array<int>")))
    text = F.coalesce("text", F.lit(""))
    stay = lambda xs: F.array_except(F.sequence(F.lit(0), F.size(xs) - 1), F.col("_drop"))
    kept = F.when(F.col("_drop").isNull(), F.struct(text.alias("text"), F.lit(0).alias("n"))).otherwise(
        common.let(lines(text), lambda xs: common.let(stay(xs), lambda at: F.struct(F.array_join(F.transform(at, lambda i: F.get(xs, i)), "\n").alias("text"), (F.size(xs) - F.size(at)).alias("n"))))
    )
    n_lines = (F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1).cast("long")
    out = joined.withColumn("_kept", kept)
    return out.select(*docs.columns, F.col("_kept.text").alias("kept_text"), n_lines.alias("n_lines"), F.col("_kept.n").cast("long").alias("n_dropped"))


def digest(docs: DataFrame) -> DataFrame:
    trimmed = trim(common.texts(docs), LineIndex.build(docs))
    return trimmed.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text"), 256).alias("kept_sha256"))


def keep_lines(docs: DataFrame) -> DataFrame:
    """Stage form: every row of docs with its text trimmed and n_chars counted anew; null texts stay null."""
    docs = docs.select(*common.DOC_COLUMNS)
    trimmed = trim(docs, LineIndex.build(docs))
    text = F.when(F.col("text").isNotNull(), F.col("kept_text"))
    return trimmed.select("doc_id", text.alias("text"), "lang", "source", F.when(F.col("n_dropped") > 0, F.length(text).cast("long")).otherwise(F.col("n_chars")).alias("n_chars"))


ORACLE = f"""
WITH l AS (SELECT doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS i FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents)),
k AS (SELECT *, translate(regexp_replace(line, '^[\\x20\\x09-\\x0D]+|[\\x20\\x09-\\x0D]+$', '', 'g'), '{_UPPER}', '{_LOWER}') AS key FROM l),
f AS (SELECT key, max(doc_id) AS keeper FROM k WHERE length(key) >= {MIN_LENGTH} GROUP BY key HAVING count(DISTINCT doc_id) >= {MIN_DOCS}),
j AS (SELECT k.doc_id, k.line, k.i, coalesce(k.doc_id < f.keeper, false) AS gone FROM k LEFT JOIN f ON k.key = f.key)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '')) AS kept_sha256
FROM j GROUP BY doc_id
"""
