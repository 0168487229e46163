"""Approximate nearest neighbours by learned partitions.

Fit, on a bounded sample (``sample`` rows in the order of a hash of the id; the documented bound): the exact neighbour graph of the
sample by inner product, a balanced partition of that graph (size-capped moves of vertices to the part most of their neighbours
are in), and a two-layer softmax classifier that predicts the parts of a vector's neighbours. Lengths are kept: vectors are
only divided by the sample's mean length.

Index: the classifier puts every row into its most probable part. There are more parts the more rows there are, up to ``most_parts``.
Parts are stored in blocks of bounded size, so a part that a third of all rows fall in is many blocks, not one. Search: the
classifier routes a query to its most probable parts; all rows there are reranked by the exact measure, the inner product in double
precision. How many parts is measured on the sample: the fewest that reach ``target`` recall for rows kept out of the fit. A
query goes on to further parts until those it is sent to hold ``k`` rows besides its own, so results are never short.

Rows with a null id, or a vector that is null, zero, or holds null or non-finite components, take no part. Repeated ids are
candidates each; a query leaves out all rows with its own id. An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import materialize
from .vectors import best_of, clean, matrix, pack, unpack


def neighbour_graph(x: np.ndarray, k: int) -> np.ndarray:
    """Row numbers of the ``k`` nearest by inner product, exact, in blocks."""
    k = min(k, len(x) - 1)
    out = np.empty((len(x), max(k, 0)), np.int64)
    for a in range(0, len(x), 1024):
        s = x[a : a + 1024] @ x.T
        s[np.arange(len(s)), a + np.arange(len(s))] = -np.inf
        if k > 0:
            out[a : a + 1024] = np.argpartition(-s, k - 1, axis=1)[:, :k]
    return out


def balanced_partition(x: np.ndarray, graph: np.ndarray, parts: int, slack: float = 1.1, rounds: int = 12, seed: int = 3) -> np.ndarray:
    """Parts of at most ``slack`` times the mean size with few cut edges: capped assignment to seeds, then capped moves."""
    rng = np.random.Generator(np.random.PCG64(seed))
    n = len(x)
    parts = min(parts, n)
    cap = int(np.ceil(slack * n / parts))
    centre = x[rng.choice(n, parts, replace=False)]
    label = np.zeros(n, np.int64)
    for _ in range(8):
        score = x @ centre.T
        size = np.zeros(parts, np.int64)
        first = np.sort(score, axis=1)
        gain = first[:, -1] - first[:, -2] if parts > 1 else first[:, -1]
        wish = np.argsort(-score, axis=1)
        for i in np.argsort(-gain).tolist():
            for p in wish[i].tolist():
                if size[p] < cap:
                    label[i] = p
                    size[p] += 1
                    break
        for p in range(parts):
            if size[p]:
                centre[p] = x[label == p].mean(0)
        centre /= np.maximum(np.linalg.norm(centre, axis=1, keepdims=True), 1e-12)
    votes_of = [[] for _ in range(n)]
    for i, row in enumerate(graph.tolist()):
        for j in row:
            votes_of[i].append(j)
            votes_of[j].append(i)
    size = np.bincount(label, minlength=parts)
    for _ in range(rounds):
        moved = 0
        for i in rng.permutation(n).tolist():
            votes = np.bincount(label[votes_of[i]], minlength=parts) if votes_of[i] else None
            if votes is None:
                continue
            p, mine = int(np.argmax(np.where((size < cap) | (np.arange(parts) == label[i]), votes, -1))), int(label[i])
            if p != mine and votes[p] > votes[mine]:
                size[p] += 1
                size[mine] -= 1
                label[i] = p
                moved += 1
        if not moved:
            break
    return label


@dataclass
class Router:
    """Two layers and a softmax over the parts. ``probes`` parts reach the wanted recall; ``sizes`` are the parts' rows."""

    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: np.ndarray
    unit: float = 1.0
    probes: int = 1
    sizes: np.ndarray | None = None

    def scores(self, x: np.ndarray) -> np.ndarray:
        d = self.w1.shape[0]
        x = x[:, :d] if x.shape[1] >= d else np.pad(x, ((0, 0), (0, d - x.shape[1])))
        return np.tanh((x / self.unit) @ self.w1 + self.b1) @ self.w2 + self.b2

    def best(self, x: np.ndarray) -> np.ndarray:
        """All parts of each vector, the most probable first."""
        return np.argsort(-self.scores(x), axis=1, kind="stable")

    def routes(self, x: np.ndarray, least: int) -> list[list[int]]:
        """Parts to search for each vector: ``probes``, and more until they hold ``least`` rows or there are no more."""
        order = self.best(x)
        enough = np.cumsum(self.sizes[order], axis=1) < least
        take = np.maximum(self.probes, np.minimum(enough.sum(axis=1) + 1, order.shape[1]))
        return [[p for p in row[:n].tolist() if self.sizes[p]] for row, n in zip(order, take.tolist(), strict=True)]


def fit_router(x: np.ndarray, target: np.ndarray, hidden: int = 96, epochs: int = 25, seed: int = 9) -> Router:
    rng = np.random.Generator(np.random.PCG64(seed))
    d, p = x.shape[1], target.shape[1]
    w = {"w1": rng.normal(0, 1.5, (d, hidden)), "b1": np.zeros(hidden), "w2": rng.normal(0, hidden**-0.5, (hidden, p)), "b2": np.zeros(p)}
    m, v, step = {k: np.zeros_like(a) for k, a in w.items()}, {k: np.zeros_like(a) for k, a in w.items()}, 0
    for _ in range(epochs):
        for at in np.array_split(rng.permutation(len(x)), max(1, len(x) // 128)):
            step += 1
            h = np.tanh(x[at] @ w["w1"] + w["b1"])
            z = h @ w["w2"] + w["b2"]
            z = np.exp(z - z.max(1, keepdims=True))
            e = (z / z.sum(1, keepdims=True) - target[at]) / len(at)
            back = (e @ w["w2"].T) * (1 - h * h)
            grad = {"w1": x[at].T @ back + 1e-5 * w["w1"], "b1": back.sum(0), "w2": h.T @ e + 1e-5 * w["w2"], "b2": e.sum(0)}
            for k, g in grad.items():
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.999 * v[k] + 0.001 * g * g
                w[k] -= 0.004 * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
    return Router(**w)


def fit_partitions(x: np.ndarray, parts: int, k: int = 20, target: float = 0.93, neighbours: int = 20) -> Router:
    """Graph, balanced parts and classifier from the sample, and the number of parts to search."""
    if not len(x):
        return Router(np.zeros((1, 1)), np.zeros(1), np.zeros((1, 1)), np.zeros(1))
    unit = float(np.linalg.norm(x, axis=1).mean())
    x = x / unit
    kept = len(x) // 8 if len(x) >= 64 else 0  # rows out of the fit: the queries that measure recall
    test, fit = x[:kept], x[kept:]
    graph = neighbour_graph(fit, neighbours)
    label = balanced_partition(fit, graph, parts)
    p = int(label.max()) + 1
    target_parts = np.zeros((len(fit), p))
    np.add.at(target_parts, (np.arange(len(fit)), label), 1.0)
    for j in range(graph.shape[1]):
        np.add.at(target_parts, (np.arange(len(fit)), label[graph[:, j]]), 1.0)
    router = fit_router(fit, target_parts / target_parts.sum(1, keepdims=True))
    router.probes = p
    if kept:
        own = router.best(fit)[:, 0]
        place = np.argsort(router.best(test), axis=1)  # place of each part in a query's order
        near = np.argsort(-(test @ fit.T), axis=1, kind="stable")[:, :k]
        found = np.sort(np.take_along_axis(place, own[near], axis=1).ravel())
        router.probes = int(found[min(len(found) - 1, int(np.ceil(target * len(found))) - 1)]) + 1
    router.unit = unit
    return router


def _top(qi: np.ndarray, q: np.ndarray, ci: np.ndarray, c: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The best ``k`` candidates of each query; equal vectors get equal scores whatever their place in the block."""
    rough = q @ c.T
    rough[qi[:, None] == ci[None, :]] = -np.inf
    kth = np.partition(rough, max(0, rough.shape[1] - k), axis=1)[:, max(0, rough.shape[1] - k)]
    near = rough >= (kth - 1e-9 * (1 + np.abs(kth)))[:, None]
    near &= np.isfinite(rough)
    r, col = np.nonzero(near)
    exact = np.einsum("ij,ij->i", q[r], c[col])
    order = np.lexsort((ci[col], -exact, r))
    r, col, exact = r[order], col[order], exact[order]
    start = np.searchsorted(r, np.arange(len(qi)))
    use = np.arange(len(r)) - start[r] < k
    return qi[r[use]], ci[col[use]], exact[use]


def approximate_top_k(
    vectors: DataFrame, is_query: Column, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", most_parts: int = 256, part_rows: int = 64, target: float = 0.93, sample: int = 8192, block_rows: int = 2048, query_rows: int = 512
) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` nearest rows (all, if fewer) in the parts that each query is routed to."""
    spark = vectors.sparkSession
    base = clean(vectors, id_col, vec_col, drop_zero=True)
    copies = base.groupBy("id").agg(F.count("*").alias("n")).agg(F.sum("n").alias("rows"), F.max("n").alias("most")).first()
    parts = max(1, min(most_parts, (copies.rows or 0) // part_rows))
    got = base.orderBy(F.xxhash64("id"), "id").limit(sample).toArrow()  # the documented bound of the fit
    router = fit_partitions(matrix(got.column("vec").combine_chunks()) if got.num_rows else np.zeros((0, 1)), parts, k, target)
    index = spark.sparkContext.broadcast(router)

    def own_part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            best = index.value.best(matrix(b.column(1)))[:, 0] if b.num_rows else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(best)], names=["id", "vec", "part"])

    indexed = base.mapInArrow(own_part, "id bigint, vec array<double>, part bigint")
    n = max(1, -(-(copies.rows or 0) // (parts * block_rows)))
    salted = indexed.withColumn("key", F.col("part") * n + F.pmod(F.xxhash64("id"), F.lit(n)))
    packed_rows = pack(salted, F.col("key"), block_rows).withColumn("part", F.floor(F.col("key") / n).cast("bigint"))
    blocks = materialize(packed_rows.select("part", "ids", "dim", "vecs"), "parts")
    router.sizes = np.zeros(len(router.b2), np.int64)
    for r in blocks.groupBy("part").agg(F.sum(F.length("ids") / 8).cast("bigint").alias("n")).collect():  # ``most_parts`` rows
        router.sizes[r.part] = r.n
    guide = spark.sparkContext.broadcast(router)
    least = k + (copies.most or 0)

    def aim(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            routes = guide.value.routes(matrix(b.column(1)), least) if b.num_rows else []
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(routes, pa.list_(pa.int64()))], names=["id", "vec", "routes"])

    asked = clean(vectors.where(is_query), id_col, vec_col, drop_zero=True).mapInArrow(aim, "id bigint, vec array<double>, routes array<bigint>").select("id", "vec", F.explode("routes").alias("part"))
    m = max(1, -(-(copies.rows or 0) // (parts * query_rows)))
    keyed = asked.withColumn("key", F.col("part") * m + F.pmod(F.xxhash64("id"), F.lit(m)))
    packed = pack(keyed, F.col("key"), query_rows).select(F.floor(F.col("key") / m).cast("bigint").alias("part"), F.col("ids").alias("qids"), F.col("dim").alias("qdim"), F.col("vecs").alias("qvecs"))
    met = blocks.join(packed, "part")

    def rerank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for row in zip(*b.columns[1:], strict=True):
                ids, dim, vecs, qids, qdim, qvecs = (x.as_py() for x in row)
                ci, c = unpack(ids, dim, vecs)
                qi, q = unpack(qids, qdim, qvecs)
                w = max(dim, qdim)
                a, v, s = _top(qi, np.pad(q, ((0, 0), (0, w - qdim))), ci, np.pad(c, ((0, 0), (0, w - dim))), k)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(v, pa.int64()), pa.array(s)], names=["query_id", "vec_id", "score"])

    return best_of(met.mapInArrow(rerank, "query_id bigint, vec_id bigint, score double"), k, "double")
