"""Connected components over an edge table, by alternating star contractions.

Each round replaces the edges by edges to the smallest known neighbour, first towards larger ends and then
towards smaller ones, until every vertex points at the smallest vertex of its component. A round is two
grouped minima and two equi-joins; no vertex's neighbours are gathered in one place, so a hub with a third
of all edges is only a hot join key, which adaptive execution splits.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import cut_lineage


def _smallest_neighbour(both: DataFrame) -> DataFrame:
    return both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))


def _contract_up(edges: DataFrame) -> DataFrame:
    """Larger neighbours of every vertex are tied to the vertex's smallest neighbour."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    up = both.join(_smallest_neighbour(both), "u").where(F.col("v") > F.col("u"))
    return up.select(F.col("v").alias("u"), F.col("m").alias("v"))


def _contract_down(edges: DataFrame) -> DataFrame:
    """Each vertex and its smaller neighbours are tied to the smallest of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct()
    low = down.groupBy("u").agg(F.min("v").alias("m"))
    tied = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return tied.unionByName(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def connected_components(edges: DataFrame, a: str, b: str, max_rounds: int = 60) -> DataFrame:
    """Rows ``(vertex, root)`` for every vertex that has an edge to another; ``root`` is the least vertex of the component.

    Self-edges and nulls are left out; no edges give no rows. Lineage is cut after each round.
    """
    now = cut_lineage(edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u <> v").distinct())
    seen = None
    for _ in range(max_rounds):
        now = cut_lineage(_contract_down(_contract_up(now)))
        mark = now.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        if mark == seen:
            break
        seen = mark
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("u").alias("vertex"), F.col("v").alias("root"))
    return roots.unionByName(now.select(F.col("v").alias("vertex"), F.col("v").alias("root")).distinct())


def spanning_stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges with the components of ``a`` and ``b``: one from the least vertex of each component to every other vertex of it."""
    names, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    i, j = at[: len(a)], at[len(a) :]
    low = np.arange(len(names))
    while len(i):
        least = np.minimum(low[i], low[j])
        np.minimum.at(low, low[i], least)
        np.minimum.at(low, low[j], least)
        while not np.array_equal(low, low[low]):
            low = low[low]
        apart = low[i] != low[j]
        i, j = i[apart], j[apart]
    other = np.flatnonzero(low != np.arange(len(names)))
    return names[low[other]], names[other]


class StarEdges:
    """Edges that a task has found, held as spanning stars until they are passed on, so that what is found again and again leaves once.

    About ``most`` edges are held. The least vertex is the centre in every task, so stars of one component agree for the larger part.
    """

    def __init__(self, most: int = 1 << 18):
        self.most, self.n = most, 0
        self.held: list[tuple[np.ndarray, np.ndarray]] = []

    def _contract(self) -> None:
        a, b = (np.concatenate(x) for x in zip(*self.held, strict=True))
        self.held = [spanning_stars(a, b)]
        self.n = len(self.held[0][0])

    def add(self, a: np.ndarray, b: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
        """Takes edges in; returns those that have to be passed on now."""
        self.held.append((a, b))
        self.n += len(a)
        if self.n <= self.most:
            return []
        self._contract()
        return self.rest() if 2 * self.n > self.most else []

    def rest(self) -> list[tuple[np.ndarray, np.ndarray]]:
        """All edges still held, which are then no longer held."""
        if not self.n:
            return []
        self._contract()
        out, self.held, self.n = self.held, [], 0
        return out
