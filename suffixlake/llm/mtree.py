"""Exact top-k by inner product with an M-tree, best first.

Vectors are dealt to shards by a hash of their id; each shard is bulk-loaded into a paged tree. A node page holds a routing
vector, a covering radius, the distance to its parent's routing vector and the least id below it; leaf entries hold their
distance to the leaf's routing vector. Inner products become distances by one more coordinate: with m2 the largest squared norm of
the shard, x gets sqrt(m2 - |x|^2) and a query gets 0, so |q - x|^2 = |q|^2 + m2 - 2 q.x, a metric.

A search pops the page with the largest possible inner product. Before a distance to a routing vector or an entry is
computed, the stored distance to its parent gives a bound by the triangle inequality; what cannot beat the k-th score (or
tie with it at a smaller id) is passed over. Scores themselves are exact integers.

Queries are packed in blocks, about as large as a shard's tree, so that a tree is copied once for thousands of queries; every block
meets every shard's tree by an equi-join on the shard number, and the k best of each shard are merged by query. A shard has a bounded number of vectors, so memory per task is bounded for any input.

Rows with a null id, or a vector that is null or has null or non-finite components, take no part; an empty table gives no rows.
Repeated ids are candidates each (a query leaves out all rows with its own id); vectors of unequal length are padded with zeros.
"""

from __future__ import annotations

import heapq
import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import materialize
from .vectors import best_of, clean, pack, unpack

LEAF, FAN = 1024, 12


class MTree:
    """Bulk-loaded pages over one shard. ``x`` are integers in float64 (exact below 2**53) or Python integers."""

    def __init__(self, ids: np.ndarray, x: np.ndarray):
        self.ids, self.x = ids, x
        f = x.astype(np.float64)
        norm2 = np.einsum("ij,ij->i", f, f)
        self.m2 = float(norm2.max(initial=0.0))
        self.aug = np.sqrt(np.maximum(self.m2 - norm2, 0.0))
        # pages: routing entry, radius, distance to parent, least id, children (pages) or rows (leaf)
        self.router: list[int] = []
        self.radius: list[float] = []
        self.to_parent: list[float] = []
        self.least: list[int] = []
        self.children: list[np.ndarray | None] = []
        self.rows: list[np.ndarray | slice | None] = []
        self.row_dist: list[np.ndarray | None] = []
        self._f = f
        if len(ids):
            self._load(np.arange(len(ids)), -1, np.random.Generator(np.random.PCG64(1)))
            self._lay_out()
        self._columns()

    def _lay_out(self) -> None:
        """Puts the rows of every leaf side by side, so that a leaf is a slice."""
        order = np.concatenate([r for r in self.rows if r is not None])
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        self.ids, self.x, self.aug, self._f = self.ids[order], self.x[order], self.aug[order], self._f[order]
        self.router = place[self.router].tolist()
        at = 0
        for page, r in enumerate(self.rows):
            if r is not None:
                self.rows[page] = slice(at, at + len(r))
                at += len(r)

    def _columns(self) -> None:
        self.radius_, self.to_parent_, self.least_ = np.array(self.radius), np.array(self.to_parent), np.array(self.least, np.int64)
        self.router_ = np.array(self.router, np.int64)

    def _dist(self, rows: np.ndarray, router: int) -> np.ndarray:
        d = self._f[rows] - self._f[router]
        return np.sqrt(np.einsum("ij,ij->i", d, d) + (self.aug[rows] - self.aug[router]) ** 2)

    def _page(self, rows: np.ndarray, parent_router: int) -> tuple[int, np.ndarray]:
        centre = self._f[rows].mean(0)
        router = int(rows[np.argmin(((self._f[rows] - centre) ** 2).sum(1))])
        d = self._dist(rows, router)
        self.router.append(router)
        self.radius.append(float(d.max()) * (1 + 1e-9))
        self.to_parent.append(float(self._dist(np.array([router]), parent_router)[0]) if parent_router >= 0 else 0.0)
        self.least.append(int(self.ids[rows].min()))
        self.children.append(None)
        self.rows.append(None)
        self.row_dist.append(None)
        return len(self.router) - 1, d

    def _load(self, rows: np.ndarray, parent_router: int, rng: np.random.Generator) -> int:
        me, d = self._page(rows, parent_router)
        if len(rows) <= LEAF:
            self.rows[me], self.row_dist[me] = rows, d
            return me
        seeds = rng.choice(rows, min(FAN, len(rows)), replace=False)
        near = np.argmin(np.stack([self._dist(rows, int(s)) for s in seeds]), axis=0)
        if np.bincount(near, minlength=FAN).max() > 0.9 * len(rows):  # hardly divisible, as among copies: cut by id
            near = np.arange(len(rows)) * FAN // len(rows)
            rows = rows[np.argsort(self.ids[rows], kind="stable")]
        self.children[me] = np.array([self._load(rows[near == c], self.router[me], rng) for c in range(FAN) if (near == c).any()])
        return me

    def search(self, q: np.ndarray, own: int, k: int) -> list[tuple[int, int]]:
        """(score, id) of the best ``k`` rows whose id is not ``own``."""
        if not len(self.ids):
            return []
        f = q.astype(np.float64)
        q2 = float(f @ f)
        base, slack = q2 + self.m2, 1e-9 * (q2 + self.m2) + 1e-6

        def distance(rows: np.ndarray) -> np.ndarray:
            return np.sqrt(np.maximum(base - 2 * (self._f[rows] @ f), 0.0))

        best: list[tuple[int, int]] = []  # heap of (score, -id): the worst on top

        def beats(bound: float, least: int) -> bool:
            if len(best) < k:
                return True
            s, i = best[0]
            b = bound + slack
            return b > s if int(b) > s else b >= s and least < -i

        root = distance(self.router_[:1])[0]
        heap = [(-(base - max(root - self.radius[0], 0.0) ** 2) / 2, 0, root)]
        while heap:
            negative, page, d = heapq.heappop(heap)
            if len(best) == k and -negative + slack < best[0][0]:
                break
            if not beats(-negative, self.least[page]):
                continue
            kids = self.children[page]
            if kids is not None:
                low = np.maximum(np.abs(d - self.to_parent_[kids]) - self.radius_[kids], 0.0)
                if len(best) == k:
                    kids = kids[(base - low * low) / 2 + slack >= best[0][0]]
                if not len(kids):
                    continue
                dk = distance(self.router_[kids])
                low = np.maximum(dk - self.radius_[kids], 0.0)
                for c, u, dc in zip(kids.tolist(), ((base - low * low) / 2).tolist(), dk.tolist(), strict=True):
                    if beats(u, self.least[c]):
                        heapq.heappush(heap, (-u, c, dc))
                continue
            rows = self.rows[page]
            if len(best) == k:
                low = np.abs(d - self.row_dist[page])
                near = np.flatnonzero((base - low * low) / 2 + slack >= best[0][0])
                if not len(near):
                    continue
                if 2 * len(near) < len(low):
                    rows = rows.start + near
            score = self.x[rows] @ q
            ids = self.ids[rows]
            if len(best) == k:
                use = np.flatnonzero(score >= best[0][0])
                score, ids = score[use], ids[use]
            if len(ids) > 4 * k:
                order = np.lexsort((ids, -score))[: k + (ids == own).sum()]
                score, ids = score[order], ids[order]
            for s, i in zip(score.tolist(), ids.tolist(), strict=True):
                if i == own:
                    continue
                item = (int(s), -i)
                if len(best) < k:
                    heapq.heappush(best, item)
                elif item > best[0]:
                    heapq.heapreplace(best, item)
        return [(s, -i) for s, i in sorted(best, reverse=True)]

    def dump(self) -> bytes:
        keep = {a: v for a, v in self.__dict__.items() if a not in ("_f", "radius_", "to_parent_", "least_", "router_")}
        return pickle.dumps(keep, protocol=5)

    @staticmethod
    def load(blob: bytes) -> MTree:
        tree = MTree.__new__(MTree)
        tree.__dict__.update(pickle.loads(blob))
        tree._f = tree.x.astype(np.float64)
        tree._columns()
        return tree


def quantize(x: np.ndarray, scale: float = 64.0) -> np.ndarray:
    return np.floor(scale * x)


def _exact(x: np.ndarray) -> np.ndarray:
    """Float64 where all inner products are exact in it, Python integers otherwise."""
    top = float(np.abs(x).max(initial=0.0))
    if top * top * max(1, x.shape[1]) < 2.0**52:
        return x
    return np.array([[int(v) for v in row] for row in x.tolist()], object)


def exact_top_k(vectors: DataFrame, is_query: Column, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", scale: float = 64.0, shard_rows: int = 8192, query_rows: int = 4096) -> DataFrame:
    """``query_id, rank, vec_id, score`` over the integers floor(scale * component)."""
    base = clean(vectors, id_col, vec_col, drop_zero=False)
    shards = max(1, -(-base.count() // shard_rows))
    dealt = base.withColumn("shard", F.pmod(F.xxhash64("id"), F.lit(shards)))
    blocks = pack(dealt, F.col("shard"), 1 << 30, transform=lambda x: quantize(x, scale))

    def plant(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for key, ids, dim, vecs in zip(*(c.to_pylist() for c in b.columns), strict=True):
                i, x = unpack(ids, dim, vecs)
                yield pa.RecordBatch.from_arrays([pa.array([key], pa.int64()), pa.array([MTree(i, _exact(x)).dump()], pa.binary())], names=["shard", "tree"])

    trees = materialize(blocks.mapInArrow(plant, "shard bigint, tree binary"), "metric-trees")
    asked = clean(vectors.where(is_query), id_col, vec_col, drop_zero=False)
    count = max(1, -(-asked.count() // query_rows))
    packed = pack(asked, F.pmod(F.xxhash64("id"), F.lit(count)), 2 * query_rows, transform=lambda x: quantize(x, scale))
    tasks = packed.select(F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(shards - 1).cast("bigint"))).alias("shard"), "ids", "dim", "vecs")
    met = trees.join(tasks, "shard").select("shard", "tree", "ids", "dim", "vecs")
    met = met.repartition(F.xxhash64("shard", "ids")) if shards * count > 1 else met

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, tree = None, None
        for b in batches:
            for shard, blob, ids, dim, vecs in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if shard != held:
                    held, tree = shard, MTree.load(blob)
                qi, q = unpack(ids, dim, vecs)
                wide = max(dim, tree.x.shape[1])
                if wide > tree.x.shape[1]:
                    tree.x = np.pad(tree.x, ((0, 0), (0, wide - tree.x.shape[1])))
                    tree._f = tree.x.astype(np.float64)
                q = np.pad(q, ((0, 0), (0, wide - dim)))
                big = np.abs(q).max(initial=0.0) * float(np.abs(tree._f).max(initial=0.0)) * wide >= 2.0**52
                if big:
                    tree.x = np.array([[int(v) for v in row] for row in tree.x.tolist()], object)
                    q = np.array([[int(v) for v in row] for row in q.tolist()], object)
                out = [(int(i), v, s) for i, row in zip(qi.tolist(), q, strict=True) for s, v in tree.search(row, i, k)]
                if out:
                    a, v, s = zip(*out, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(v, pa.int64()), pa.array(s, pa.int64())], names=["query_id", "vec_id", "score"])

    return best_of(met.mapInArrow(look, "query_id bigint, vec_id bigint, score bigint"), k, "bigint")


