"""Iterative link ranker: each node shares its rank evenly among its neighbours, a fixed number of times.

By default ranks start at 1, are undamped, a node that receives nothing leaves and a node without
out-links loses its mass; damping, keeping all nodes, redistributing lost mass and stopping at a
tolerance are options.

Adjacency is stored once, bucketed by its node, and stays where it is: an iteration moves ranks to it
and sums from it.  For several runs it is packed: targets are numbered once, and a round adds shares by place.  A hub's neighbours are several rows, so no list and no task holds them all.
"""

from __future__ import annotations

import math
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowdiag import storage
from flowdiag.plans.policy import Observation, Policy, Static

#: Neighbours in one row, about; a node with more is a hub and has several rows.
CHUNK = 100_000
#: Hubs up to this number are told to every executor; the chunk grows where there would be more.
MOST_HUBS = 100_000
#: Distinct targets that a task sums up before it sends them on.
HELD = 1_000_000
#: Distinct targets of a section of packed adjacency, about.
MOST_TARGETS = 4_000_000


def adjacency(links: DataFrame, n: int | None = None, chunk: int = CHUNK, parts: int | None = None) -> DataFrame:
    """(src, nbrs, deg), a row a node, several for a hub; dealt into n partitions by src if given.

    A pair may come more than once.  Nodes of few pairs are listed in one pass, which makes their neighbours distinct;
    for links of many more rows than nodes, they are dealt into ``parts`` before, without sets that are merged later."""
    links = links.select("src", "dst")
    # A node has no more neighbours than pairs, and there are at most pairs / chunk such nodes.
    found = links.groupBy("src").agg(F.count(F.lit(1)).alias("pairs")).where(F.col("pairs") > chunk).select("src")
    hubs = found.limit(MOST_HUBS + 1).collect()
    if len(hubs) > MOST_HUBS:
        return adjacency(links, n, 2 * chunk, parts)
    hubs = F.broadcast(links.sparkSession.createDataFrame(hubs, found.schema)) if hubs else None
    few = links.join(hubs, "src", "left_anti") if hubs else links
    few = few.repartition(parts, "src") if parts else few
    lists = few.groupBy("src").agg(F.collect_set("dst").alias("nbrs")).select("src", "nbrs", F.size("nbrs").alias("deg"))
    if hubs:
        many = links.join(hubs, "src", "left_semi").distinct()
        degrees = F.broadcast(many.groupBy("src").agg(F.count("dst").cast("int").alias("deg")))
        dealt = many.join(degrees, "src").withColumn("_piece", F.pmod(F.xxhash64("dst"), F.ceil(F.col("deg") / chunk)))
        pieces = dealt.groupBy("src", "_piece").agg(F.collect_list("dst").alias("nbrs"), F.max("deg").alias("deg"))
        lists = lists.unionByName(pieces.select("src", "nbrs", "deg"))
    return lists.repartition(n, "src") if n else lists


def stored(adj: DataFrame, n: int | None = None) -> DataFrame:
    """Adjacency as a table bucketed by src, for all iterations."""
    return storage.keep_dealt(adj, "src", n or int(adj.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def packed(adj: DataFrame, n: int) -> DataFrame:
    """Adjacency stored for ``sums``: a list as places of its neighbours among all targets of its section, which is a run of
    rows of a partition with some MOST_TARGETS distinct targets.

    (src, deg, seg, at, base, fresh, rows, brought): the section, places as 32-bit numbers, and in some rows targets that are new with the
    place of the first of them; a section's last row says how many rows and targets it has, so that it is whole in any order."""
    most, held = MOST_TARGETS, 4 * HELD

    def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, links = [], 0
        for b in batches:
            if b.num_rows:
                rows.append(b)
                links += len(b["nbrs"].flatten())
            if links >= held:
                yield pa.concat_batches(rows)
                rows, links = [], 0
        if rows:
            yield pa.concat_batches(rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seg, rows, known, last = 0, 0, pa.array([], pa.int64()), None

        def out(columns: list, *ends: int | None) -> pa.RecordBatch:
            padded = [pa.array([None] * (len(columns[0]) - 1) + [x], pa.int64()) for x in ends]
            return pa.RecordBatch.from_arrays([*columns, *padded], ["src", "deg", "seg", "at", "base", "fresh", "rows", "brought"])

        for b in gathered(batches):
            if len(known) >= most:
                yield out(last, rows, len(known))
                seg, rows, known = seg + 1, 0, known[:0]
            elif last:
                yield out(last, None, None)
            flat, base, size = b["nbrs"].flatten(), len(known), b.num_rows
            at = pc.index_in(flat, value_set=known)
            new = pc.is_null(at)
            fresh = flat.filter(new).dictionary_encode()
            places = at.fill_null(0).to_numpy().astype("<i4")
            places[new.to_numpy(zero_copy_only=False)] = base + fresh.indices.to_numpy()
            known = pa.concat_arrays([known, fresh.dictionary])
            ends = np.concatenate([[0], np.cumsum(b["nbrs"].value_lengths().to_numpy(), dtype=np.int64)])
            last = [
                b["src"], b["deg"], pa.array(np.full(size, seg, np.int64)),
                pa.LargeBinaryArray.from_buffers(pa.large_binary(), size, [None, pa.py_buffer(4 * ends), pa.py_buffer(places)]).cast(pa.binary()),
                pa.array([base] + [None] * (size - 1), pa.int64()),
                pa.array([fresh.dictionary.to_numpy().astype("<i8").tobytes()] + [None] * (size - 1), pa.binary()),
            ]
            rows += size
        if last:
            yield out(last, rows, len(known))

    dealt = adj.select("src", "nbrs", "deg").repartition(n, "src")
    dealt = dealt.mapInArrow(run, "src long, deg int, seg long, at binary, base long, fresh binary, rows long, brought long")
    out = storage.keep_dealt(dealt, "src", n, moved=True)
    # Targets over all sections: as many as there are, or more.
    out._flowdiag_targets = out.agg(F.sum("brought")).first()[0] or 0
    return out


class _Section:
    """What a section's targets have received in a round."""

    def __init__(self) -> None:
        self.targets, self.got, self.nothing, self.seen, self.rows = [], np.zeros(0), [], 0, None

    def add(self, b: pa.RecordBatch) -> None:
        share, column = b["share"], b["at"]
        ends = np.frombuffer(column.buffers()[1], np.int32, column.offset + len(column) + 1)[column.offset :]
        at = np.frombuffer(column.buffers()[2], "<i4", (ends[-1] - ends[0]) // 4, ends[0]) if ends[-1] > ends[0] else np.zeros(0, "<i4")
        each = share.fill_null(0.0).to_numpy(zero_copy_only=False)
        lengths = np.diff(ends) // 4
        shares = np.repeat(each, lengths)
        if len(at):
            if (most := int(at.max()) + 1) > len(self.got):
                self.got = np.concatenate([self.got, np.zeros(most - len(self.got))])
            if len(at) < len(self.got) // 4:
                np.add.at(self.got, at, shares)
            else:
                self.got += np.bincount(at, shares, len(self.got))
            # A share of 0 is received as well; no share, where a node has left, is not.
            zero = (each == 0.0) & share.is_valid().to_numpy(zero_copy_only=False)
            if zero.any():
                self.nothing.append(np.unique(at[np.repeat(zero, lengths)]))
        for base, fresh in zip(b["base"].drop_null().to_pylist(), b["fresh"].drop_null()):
            self.targets.append((base, np.frombuffer(fresh.as_buffer(), "<i8")))
        self.seen += b.num_rows
        if len(rows := b["rows"].drop_null()):
            self.rows = rows[0].as_py()

    def blocks(self, n: int, subs: int) -> pa.RecordBatch:
        """(part, sub, dst, share): a row for each part and sub-part that receives something."""
        received = self.got != 0.0
        for at in self.nothing:
            received[at] = True
        targets = np.zeros(len(self.got), np.int64)
        for base, fresh in self.targets:
            targets[base : base + len(fresh)] = fresh
        dst, share = (targets, self.got) if received.all() else (targets[received], self.got[received])
        mixed = (dst.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)
        block = (mixed % np.uint64(n * subs)).astype(np.uint16 if n * subs < 1 << 16 else np.int64)
        order = np.argsort(block, kind="stable")
        counts = np.bincount(block, minlength=n * subs)
        some = np.flatnonzero(counts)
        ends = pa.py_buffer(np.concatenate([[0], 8 * np.cumsum(counts[some])]).astype(np.int64))
        binary = lambda x: pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(some), [None, ends, pa.py_buffer(x[order])]).cast(pa.binary())
        return pa.RecordBatch.from_arrays([pa.array((some % n).astype(np.int32)), pa.array((some // n).astype(np.int32)), binary(dst), binary(share)], ["part", "sub", "dst", "share"])


def sums(ranks: DataFrame, adj: DataFrame, n: int, subs: int = 1) -> DataFrame:
    """(part, sub, dst, share) from ``packed`` adjacency: what ``contributions`` sends, summed by section and cut into n parts
    by target, a part into subs; a narrow pass over places, which needs neither a row a link nor a look-up of its target."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begun: dict[int, _Section] = {}
        for b in batches:
            for s in b["seg"].unique().to_pylist():
                here = pc.equal(b["seg"], s)
                section = begun.setdefault(s, _Section())
                section.add(b if pc.all(here).as_py() else b.filter(here))
                if section.seen == section.rows:
                    yield begun.pop(s).blocks(n, subs)

    # Ranks are the side that is built, and adjacency streams by in the order it is stored, whether its nodes have a rank or not.
    held = adj.join(ranks.hint("shuffle_hash"), F.col("src") == F.col("node"), "left")
    return held.select("seg", "at", "base", "fresh", "rows", F.try_divide("rank", "deg").alias("share")).mapInArrow(run, "part int, sub int, dst binary, share binary")


def merged(blocks: DataFrame) -> DataFrame:
    """(node, rank) from blocks that lie by part and sub-part; a task holds the targets of one sub-part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows, held = None, [], 0

        def total() -> pa.Table:
            t = pa.concat_tables(rows).group_by("node", use_threads=False).aggregate([("rank", "sum")])
            return t.rename_columns(["node", "rank"] if t.column_names[0] == "node" else ["rank", "node"]).select(["node", "rank"])

        for b in batches:
            for part, sub, dst, share in zip(b["part"].to_pylist(), b["sub"].to_pylist(), b["dst"], b["share"]):
                if (part, sub) != key and rows:
                    yield from total().to_batches(max_chunksize=HELD)
                    rows, held = [], 0
                key = part, sub
                rows.append(pa.table({"node": np.frombuffer(dst.as_buffer(), "<i8"), "rank": np.frombuffer(share.as_buffer(), "<f8")}))
                held += rows[-1].num_rows
                if held > 4 * HELD + 2 * rows[0].num_rows:
                    rows = [total()]
                    held = rows[0].num_rows
        if rows:
            yield from total().to_batches(max_chunksize=HELD)

    return blocks.mapInArrow(run, "node long, rank double")


def initial(adj: DataFrame) -> DataFrame:
    """(node, rank); only a hub's rows are more than one."""
    return adj.groupBy(F.col("src").alias("node")).agg(F.lit(1.0).alias("rank"))


def contributions(ranks: DataFrame, adj: DataFrame) -> DataFrame:
    """(dst, share)."""
    held = adj.join(ranks, F.col("src") == F.col("node"))
    return held.select(F.explode("nbrs").alias("dst"), (F.col("rank") / F.col("deg")).alias("share"))


def combined(shares: DataFrame) -> DataFrame:
    """(dst, share) summed inside each task, a narrow pass; sums are sent on whenever HELD targets are held."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, held = [], 0

        def total() -> pa.Table:
            t = pa.Table.from_batches(rows).group_by("dst").aggregate([("share", "sum")])
            return t.rename_columns(["dst", "share"] if t.column_names[0] == "dst" else ["share", "dst"]).select(["dst", "share"])

        for b in batches:
            rows.append(b)
            held += b.num_rows
            if held >= HELD:
                t = total().combine_chunks()
                # Where sums don't save rows there is no use in holding them.
                if t.num_rows > HELD // 2:
                    yield from t.to_batches()
                    rows, held = [], 0
                else:
                    rows, held = t.to_batches(), t.num_rows
        if rows:
            yield from total().to_batches()

    return shares.mapInArrow(run, shares.schema)


def update(shares: DataFrame, n_reduce: int | None = None) -> DataFrame:
    """(node, rank); shares of a node are summed in each task before they are dealt, with or without a count.

    A count in the plan itself needs ``combined``; ``rank_links`` plans its rounds inside ``storage.dealt_into``
    instead, where the engine sums before it deals."""
    if n_reduce:
        shares = combined(shares).repartition(n_reduce, "dst")
    return shares.groupBy("dst").agg(F.sum("share").alias("rank")).withColumnRenamed("dst", "node")


def received(ranks: DataFrame, adj: DataFrame, n: int | None = None) -> DataFrame:
    """(node, rank): one round, planned inside ``storage.dealt_into`` n."""
    targets = getattr(adj, "_flowdiag_targets", None)
    if targets is None:
        return update(contributions(ranks, adj))
    parts = n or int(adj.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    subs = max(1, math.ceil(targets / (parts * MOST_TARGETS)))
    blocks = sums(ranks, adj, parts, subs)
    dealt = blocks.repartitionById(n, "part") if n else blocks.repartition("part")
    return merged(dealt.sortWithinPartitions("part", "sub") if subs > 1 or not n else dealt)


def mass(ranks: DataFrame) -> DataFrame:
    return ranks.agg(F.sum("rank").alias("mass"), F.count(F.lit(1)).alias("nodes"))


def top(ranks: DataFrame, k: int) -> DataFrame:
    return ranks.orderBy(F.desc(F.round("rank", 9)), "node").limit(k)


def over_all(received: DataFrame, nodes: DataFrame) -> DataFrame:
    """What each of all nodes received."""
    return nodes.join(received, "node", "left").select("node", F.coalesce("rank", F.lit(0.0)).alias("rank"))


def damp(kept: DataFrame, damping: float, lost: float = 0.0) -> DataFrame:
    """(1 - d) + d * (rank + lost); ``lost`` is the mass a node that dangling nodes lost."""
    return kept.select("node", ((1 - damping) + damping * (F.col("rank") + lost)).alias("rank"))


def rank_links(links: DataFrame, iterations: int = 10, n_input: int | None = None, policy: Policy | None = None, damping: float | None = None, keep_all_nodes: bool = False, dangling: str = "drop", tol: float | None = None, every: int = 5, log: list | None = None, adj: DataFrame | None = None) -> DataFrame:
    """(node, rank).  Lineage is cut every few rounds, each round if the policy observes times or lost mass
    is dealt out, where the count changes, and at the end; spent rounds are deleted.  ``adj`` is the links' adjacency
    as ``stored`` or ``packed`` it, for several runs; it stays."""
    policy, seen, spark = policy or Static(None), [], links.sparkSession
    own = stored(adjacency(links), n_input) if adj is None else None
    adj = adj if own is None else own
    everyone = links.select(F.explode(F.array("src", "dst")).alias("node")).distinct() if keep_all_nodes or damping is not None else None
    nodes = storage.keep(everyone) if everyone is not None else None
    ranks = nodes.select("node", F.lit(1.0).alias("rank")) if nodes is not None else initial(adj)
    total = float(nodes.count()) if nodes is not None else 0.0
    last, before = None, None
    for i in range(1, iterations + 1):
        n = policy.next(i, seen, n_input or 0, 0, 0)
        if n != before and i > 1 and getattr(ranks, "_flowdiag_path", None) is None:
            with storage.dealt_into(spark, before):
                ranks = storage.keep(ranks)
            storage.discard(last)
            last = ranks
        before, began = n, time.perf_counter()
        new, spread = received(ranks, adj, n), None
        if nodes is not None:
            new, lost = over_all(new, nodes), 0.0
            if dangling == "redistribute":
                with storage.dealt_into(spark, n):
                    new = spread = storage.keep(new)
                lost = (total - (new.agg(F.sum("rank")).first()[0] or 0.0)) / total if total else 0.0
            new = damp(new, 1.0 if damping is None else damping, lost)
        if policy.observes or i % every == 0 or tol is not None or spread is not None or i == iterations:
            with storage.dealt_into(spark, n):
                new = storage.keep(new)
            storage.discard(spread)
        seen.append(Observation(n or 0, time.perf_counter() - began, 0, 0))
        if log is not None:
            log.append((i, n, seen[-1].seconds))
        done = i == iterations
        if tol is not None:
            moved = new.join(ranks.withColumnRenamed("rank", "was"), "node", "full").agg(F.max(F.abs(F.coalesce("rank", F.lit(0.0)) - F.coalesce("was", F.lit(0.0))))).first()[0]
            done = done or (moved or 0.0) <= tol
        if getattr(new, "_flowdiag_path", None):
            storage.discard(last)
            last = new
        ranks = new
        if done:
            break
    if last is ranks:
        storage.discard(own, nodes)
    return ranks
