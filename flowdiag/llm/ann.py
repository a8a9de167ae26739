"""Approximate nearest neighbours by learned partitions.

A neighbour graph over a bounded sample of vectors is cut into balanced parts (label propagation with
a capacity, from a balanced seeding); a small softmax network learns to predict a vector's part from
the vector.  A part with over ``leaf`` vectors is cut again in the same way, from a sample of its own,
so parts grow in number with the table and not in size.  Every vector is indexed in its most probable
leaf; a query visits its ``probes`` most probable leaves, and what it meets there is ranked by the exact
distance on the original vectors.  ``probes`` and the depth of the tree are measured on sampled vectors.

Scale: the index is two columns a vector.  A leaf's vectors and queries are dealt in blocks of bounded
size on both sides, so a leaf of any size, or a vector with a million copies, is spread over tasks; each
pair of blocks answers with the best k a query, and these are merged once more.  Deeper routers are
fitted by the executors; all routers together are at most some 30 MB (``most_parts`` to the power of
``depth`` - 1 networks).  Vectors without structure need most of the leaves, and then the search is as
dear as a plain one: no partition can help there.

Defined results: vectors that are null, zero, of another length, or have null or non-finite components
take no part; equal distances go to the smaller id; repeated rows of an id are one candidate, at the
distance of its nearest row, and one query, by its least vector; a query never meets its own id; with
fewer candidates than k all are returned; under 2 * LEAST vectors there is one part and the search is exact.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flowdiag.ship import ship

from . import common


def usable(vectors: DataFrame, key: str, vector: str, dim: int) -> DataFrame:
    ship(vectors.sparkSession)
    v = F.col(vector)
    fine = (F.size(v) == dim) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return vectors.select(F.col(key).cast("long").alias("vec_id"), v.cast("array<double>").alias("v")).where(F.coalesce(fine, F.lit(False)))


def neighbour_graph(x: np.ndarray, k: int, block: int = 512) -> np.ndarray:
    """The k nearest others of each row, by blocks."""
    out, norms = np.empty((len(x), k), np.int64), (x * x).sum(1)
    for i in range(0, len(x), block):
        d = norms - 2 * (x[i : i + block] @ x.T)
        d[np.arange(len(d)), np.arange(i, i + len(d))] = np.inf
        out[i : i + block] = np.argpartition(d, k, axis=1)[:, :k]
    return out


def balanced_parts(x: np.ndarray, graph: np.ndarray, parts: int, slack: float = 1.1, rounds: int = 12, seed: int = 4) -> np.ndarray:
    """Labels of graph nodes: few cut edges, at most slack * n / parts nodes a part.

    Seeds are far apart; then nodes move to the part that holds most of their neighbours (in either
    direction), strongest wish first, as long as that part has room.
    """
    n, r = len(x), np.random.default_rng(seed)
    room = int(np.ceil(slack * n / parts))
    centres = [int(r.integers(n))]
    gap = np.full(n, np.inf)
    for _ in range(parts - 1):
        gap = np.minimum(gap, ((x - x[centres[-1]]) ** 2).sum(1))
        centres.append(int(gap.argmax()))
    centre = x[centres]
    label = np.full(n, -1)
    for turn in range(rounds):
        if turn < 2:
            wish = -((centre**2).sum(1) - 2 * x @ centre.T)
        else:
            wish = np.zeros((n, parts))
            for c in range(graph.shape[1]):
                np.add.at(wish, (np.arange(n), label[graph[:, c]]), 1)
                np.add.at(wish, (graph[:, c], label), 1)
        top = np.argsort(-wish, axis=1, kind="stable")[:, : min(8, parts)]
        strength = wish[np.arange(n), top[:, 0]] - wish.mean(1)
        load, new = np.zeros(parts, np.int64), np.full(n, -1)
        for i in np.argsort(-strength, kind="stable"):
            for p in (*top[i], int(load.argmin())):
                if load[p] < room:
                    new[i] = p
                    load[p] += 1
                    break
        if (new == label).all():
            break
        label = new
        centre = np.stack([x[label == p].mean(0) if (label == p).any() else centre[p] for p in range(parts)])
    return label


@dataclass
class Router:
    """One hidden layer and a softmax over parts."""

    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: np.ndarray
    scale: float

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, parts: int, hidden: int = 64, epochs: int = 25, batch: int = 256, rate: float = 0.01, seed: int = 6) -> Router:
        r = np.random.default_rng(seed)
        scale = 1 / max(float(x.std()), 1e-12)
        m = cls(r.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), np.zeros(hidden), r.normal(0, hidden**-0.5, (hidden, parts)), np.zeros(parts), scale)
        ps = [m.w1, m.b1, m.w2, m.b2]
        a, b, step = [np.zeros_like(p) for p in ps], [np.zeros_like(p) for p in ps], 0
        for _ in range(epochs):
            order = r.permutation(len(x))
            for i in range(0, len(order), batch):
                at = order[i : i + batch]
                u = x[at] * scale
                h = np.maximum(u @ m.w1 + m.b1, 0)
                g = cls._softmax(h @ m.w2 + m.b2)
                g[np.arange(len(at)), y[at]] -= 1
                g /= len(at)
                gh = (g @ m.w2.T) * (h > 0)
                step += 1
                for p, d, s, t in zip(ps, (u.T @ gh, gh.sum(0), h.T @ g, g.sum(0)), a, b):
                    s += 0.1 * (d - s)
                    t += 0.001 * (d * d - t)
                    p -= rate * (s / (1 - 0.9**step)) / (np.sqrt(t / (1 - 0.999**step)) + 1e-8)
        return m

    @staticmethod
    def _softmax(z: np.ndarray) -> np.ndarray:
        z = np.exp(z - z.max(1, keepdims=True))
        return z / z.sum(1, keepdims=True)

    def logs(self, x: np.ndarray) -> np.ndarray:
        """Log-probabilities of the parts."""
        z = np.maximum(x * self.scale @ self.w1 + self.b1, 0) @ self.w2 + self.b2
        z -= z.max(1, keepdims=True)
        return z - np.log(np.exp(z).sum(1, keepdims=True))

    def ranked(self, x: np.ndarray, probes: int) -> np.ndarray:
        """The probes most probable parts of each row, best first."""
        return np.argsort(-self.logs(x), axis=1, kind="stable")[:, :probes]


#: Leaf numbers: a part's number is its parent's times this, plus one, plus its place there; the root is 0.
FAN = 64


@dataclass(frozen=True)
class Index:
    """``router`` deals among ``parts``; ``deeper`` has the routers of parts that are cut again."""

    router: Router | None
    parts: int
    probes: int
    deeper: dict[int, Router] = field(default_factory=dict)

    def leaves(self, x: np.ndarray, probes: int) -> tuple[np.ndarray, np.ndarray]:
        """(row, leaf) of the probes most probable leaves of each row, best first in a row."""
        row, at, log = np.arange(len(x)), np.zeros(len(x), np.int64), np.zeros(len(x))
        todo = {0: self.router} if self.router else {}
        while todo:
            rows, leaves, logs = [row[~np.isin(at, list(todo))]], [at[~np.isin(at, list(todo))]], [log[~np.isin(at, list(todo))]]
            for node, router in todo.items():
                mine = np.flatnonzero(at == node)
                if len(mine):
                    below = router.logs(x[row[mine]])
                    rows.append(np.repeat(row[mine], below.shape[1]))
                    leaves.append(np.tile(node * FAN + 1 + np.arange(below.shape[1]), len(mine)))
                    logs.append((log[mine][:, None] + below).reshape(-1))
            row, at, log = (np.concatenate(v) for v in (rows, leaves, logs))
            order = np.lexsort((at, -log, row))
            row, at, log = row[order], at[order], log[order]
            place = np.arange(len(row)) - np.searchsorted(row, row)
            row, at, log = (v[place < probes] for v in (row, at, log))
            todo = {int(node): self.deeper[int(node)] for node in np.unique(at) if int(node) in self.deeper}
        return row, at


#: Fewest sampled vectors a part.
LEAST = 50


def learn(x: np.ndarray, parts: int, degree: int) -> tuple[Router, np.ndarray, np.ndarray]:
    """(router, neighbour graph, which rows it wasn't fitted on)."""
    graph = neighbour_graph(x, min(degree, len(x) - 1))
    label = balanced_parts(x, graph, parts)
    test = np.arange(len(x)) % 5 == 0
    return Router.fit(x[~test], label[~test], parts), graph, test


def parts_for(n: int, per_part: int, most: int) -> int:
    """A number of parts for n sampled vectors; 1 if they are too few."""
    return min(most, max(2, n // per_part)) if n >= 2 * LEAST else 1


def sampled(vectors: DataFrame, n: Column, sample: int) -> DataFrame:
    """About ``sample`` of n rows, by a hash of the id."""
    span = 1 << 20
    return vectors.where(F.pmod(F.xxhash64("vec_id", F.lit(31)), F.lit(span)) < F.ceil(F.lit(float(span)) * sample / F.greatest(n, F.lit(1))))


def fit(vectors: DataFrame, sample: int = 8000, per_part: int = 100, most_parts: int = 32, degree: int = 10, recall: float = 0.95, leaf: int = 20_000, depth: int = 3, most_probes: int = 64) -> Index:
    """Fit on samples of about ``sample`` usable vectors, one of the table and one of each part that is cut again.

    Sampled vectors that the first router wasn't fitted on are asked for their neighbours in the sample:
    for each depth, ``probes`` is the least number of leaves with which they find ``recall`` of them, and
    the depth with the smallest share of vectors visited is taken.  If none does, all first parts are visited.
    """
    n = vectors.count()
    rows = sampled(vectors, F.lit(n), sample).orderBy("vec_id").collect()
    x = np.array([r["v"] for r in rows], float)
    parts = parts_for(len(x), per_part, most_parts)
    if parts < 2:
        return Index(None, 1, 1)
    router, graph, test = learn(x, parts, degree)
    flat = Index(router, parts, parts)
    trees = [flat]
    while len(trees) < depth:
        tree = trees[-1]
        counts = routed(vectors, tree, 1).groupBy("part").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > leaf)
        if not (big := {r["part"]: r["n"] for r in counts.collect()}):  # at most a number a leaf of the tree
            break
        sizes = F.broadcast(vectors.sparkSession.createDataFrame(list(big.items()), "part long, n long"))
        own = sampled(routed(vectors, tree, 1).join(sizes, "part"), F.col("n"), sample).select("part", "vec_id", "v")

        def cut(rows: pd.DataFrame) -> pd.DataFrame:
            rows = rows.sort_values("vec_id")
            v = np.stack(rows["v"])
            made = learn(v, parts_for(len(v), per_part, most_parts), degree)[0] if len(v) >= 2 * LEAST else None
            return pd.DataFrame({"part": [rows["part"].iloc[0]], "router": [pickle.dumps(made)]})

        made = {r["part"]: pickle.loads(r["router"]) for r in own.groupBy("part").applyInPandas(cut, "part long, router binary").collect()}
        made = {k: v for k, v in made.items() if v is not None}
        if not made:
            break
        trees.append(Index(router, parts, parts, tree.deeper | made))
    best = (1.0, flat)
    for tree in trees:
        home = tree.leaves(x, 1)[1]
        row, at = tree.leaves(x[test], most_probes)
        place = np.arange(len(row)) - np.searchsorted(row, row)
        known = {(r, a): p for r, a, p in zip(row.tolist(), at.tolist(), place.tolist())}
        met = np.array([known.get((i, int(h)), most_probes) for i, near in enumerate(graph[test]) for h in home[near]])
        share = np.array([(met < p).mean() for p in range(1, most_probes + 1)])
        if share[-1] < recall:
            continue
        probes = min(int(np.argmax(share >= recall)) + 2, most_probes)  # one more for vectors not sampled
        sizes = dict(zip(*np.unique(home, return_counts=True)))
        visited = sum(sizes.get(a, 0) for a, p in zip(at.tolist(), place.tolist()) if p < probes) / (len(x) * test.sum())
        if visited < best[0]:
            best = (visited, Index(router, parts, probes, tree.deeper))
    return best[1]


def routed(vectors: DataFrame, index: Index, probes: int) -> DataFrame:
    """(vec_id, v, part): one row for each of the ``probes`` most probable leaves."""
    if index.router is None:
        return vectors.select("vec_id", "v", F.lit(0).cast("long").alias("part"))
    shared = vectors.sparkSession.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for i in range(0, whole.num_rows, 2048):
                b = whole.slice(i, 2048)
                x = b.column("v").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
                row, leaf = shared.value.leaves(x, probes)
                picked = b.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([picked.column("vec_id"), picked.column("v"), pa.array(leaf)], ["vec_id", "v", "part"])

    return vectors.mapInArrow(run, "vec_id long, v array<double>, part long")


FOUND = "query_id long, vec_id long, score double"


def nearest(q: np.ndarray, q_ids: np.ndarray, x: np.ndarray, ids: np.ndarray, k: int, chunk: int = 64) -> pd.DataFrame:
    """The k nearest ids of x for each row of q but for its own; exact distances, ties to the smaller id.

    Products give all distances up to rounding; whoever could be among the best k is measured exactly.
    With repeated ids all are, and each id answers by its nearest row.
    """
    out, norms = [], (x * x).sum(1)
    repeated = len(np.unique(ids)) < len(ids)
    for i in range(0, len(q), chunk):
        part = q[i : i + chunk]
        own = (part * part).sum(1)
        d = own[:, None] + norms - 2 * part @ x.T
        d[q_ids[i : i + chunk, None] == ids] = np.inf
        kth = np.partition(d, min(k, d.shape[1]) - 1, axis=1)[:, min(k, d.shape[1]) - 1]
        error = 1e-11 * (own + norms.max(initial=0))
        for j in range(len(part)):
            near = np.flatnonzero(np.isfinite(d[j]) & (repeated | (d[j] <= kth[j] + error[j])))
            exact = np.sqrt(((x[near] - part[j]) ** 2).sum(1))
            order = np.lexsort((ids[near], exact))
            if repeated:
                order = order[np.sort(np.unique(ids[near][order], return_index=True)[1])]
            best = near[order[:k]]
            out.append(pd.DataFrame({"query_id": np.full(len(best), q_ids[i + j]), "vec_id": ids[best], "score": np.sqrt(((x[best] - part[j]) ** 2).sum(1))}))
    return pd.concat(out) if out else pd.DataFrame({"query_id": [], "vec_id": [], "score": []})


def search(vectors: DataFrame, queries: DataFrame, index: Index, k: int = 10, block: int = 8192, ask: int = 2048) -> DataFrame:
    """(query_id, rank, vec_id, score) for usable ``(vec_id, v)`` rows of both sides.

    ``block`` vectors and ``ask`` queries, about, meet in one group.
    """
    homes = common.stored(routed(vectors, index, 1))
    asked = common.stored(routed(queries.groupBy("vec_id").agg(F.min("v").alias("v")), index, index.probes))
    tally = lambda df, most, name: df.groupBy("part").agg(F.ceil(F.count(F.lit(1)) / F.lit(most)).cast("int").alias(name))
    # At most a row a leaf.
    sizes = F.broadcast(tally(homes, block, "blocks").join(tally(asked, ask, "asks"), "part"))
    deal = lambda n: F.pmod(F.xxhash64("vec_id", F.lit(17)), F.col(n)).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    x = homes.join(sizes, "part").select("vec_id", "v", "part", deal("blocks").alias("block"), each("asks").alias("ask"))
    q = asked.join(sizes, "part").select("vec_id", "v", "part", each("blocks").alias("block"), deal("asks").alias("ask"))

    def run(q: pd.DataFrame, x: pd.DataFrame) -> pd.DataFrame:
        if not len(q) or not len(x):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []})
        return nearest(np.stack(q["v"]), q["vec_id"].to_numpy(), np.stack(x["v"]), x["vec_id"].to_numpy(), k)

    keys = ["part", "block", "ask"]
    found = q.groupBy(keys).cogroup(x.groupBy(keys)).applyInPandas(run, FOUND)
    found = found.groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def dimension(vectors: DataFrame, vector: str) -> int:
    """The most frequent length."""
    row = vectors.where(F.col(vector).isNotNull()).groupBy(F.size(vector).alias("n")).count().orderBy(F.desc("count"), "n").first()
    return row["n"] if row else 0


def digest(embeddings: DataFrame, every: int = 100, k: int = 10) -> DataFrame:
    vectors = usable(embeddings, "vec_id", "embedding", dimension(embeddings, "embedding"))
    index = fit(vectors)
    return search(vectors, vectors.where(F.pmod("vec_id", F.lit(every)) == 0), index, k)
