"""Constructors of sub-trees. All emit the same node rows for the same locations."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...schemas import METRICS, NODES
from ...sources.blocks import BlockReader

Builder = Callable[[np.ndarray, np.ndarray, int, BlockReader, dict], "Arena"]
#: Suffixes that one task works on at once; also the largest single sub-tree, so that a task is bounded.
TASK_ROWS = 1 << 16
MOST_ROWS = 1 << 20


class Arena:
    """Nodes of one sub-tree as growing arrays. Node 0 is the root; its edge is the prefix that all suffixes share."""

    def __init__(self, first: int, prefix_len: int):
        self.start, self.end, self.parent = [first], [first + prefix_len], [-1]
        self.leaf: list[int] = [-1]
        self.kids: list[dict[int, int] | None] = [{}]

    def add_leaf(self, parent: int, symbol: int, start: int, stop: int, g: int) -> int:
        self.start.append(start)
        self.end.append(stop)
        self.parent.append(parent)
        self.leaf.append(g)
        self.kids.append(None)
        self.kids[parent][symbol] = len(self.start) - 1
        return len(self.start) - 1

    def split(self, node: int, at: int, own_symbol: int, first_symbol: int) -> int:
        """Cuts the edge above ``node`` at text index ``at``; ``node`` stays the lower half. Returns the new middle node."""
        up = self.parent[node]
        self.start.append(self.start[node])
        self.end.append(at)
        self.parent.append(up)
        self.leaf.append(-1)
        self.kids.append({own_symbol: node})
        mid = len(self.start) - 1
        if up >= 0:
            self.kids[up][first_symbol] = mid
        self.start[node], self.parent[node] = at, mid
        return mid

    @property
    def nodes(self) -> int:
        return len(self.start)

    def rows(self, pid: int, prefix_len: int) -> dict[str, list]:
        """Canonical node rows; a root with a single child is not a node."""
        order, stack = [], [0]
        while stack:
            v = stack.pop()
            order.append(v)
            stack += self.kids[v].values() if self.kids[v] else []
        n = len(self.start)
        rep, count, depth = [1 << 62] * n, [0] * n, [0] * n
        for v in order:
            depth[v] = prefix_len if v == 0 else depth[self.parent[v]] + self.end[v] - self.start[v]
        for v in reversed(order):
            if self.leaf[v] >= 0:
                rep[v], count[v] = self.leaf[v], 1
            elif self.kids[v]:
                rep[v] = min(rep[c] for c in self.kids[v].values())
                count[v] = sum(count[c] for c in self.kids[v].values())
        out: dict[str, list] = {f.name: [] for f in NODES.fields}
        lone = len(self.kids[0]) == 1 or prefix_len == 0
        for v in order:
            if v == 0 and lone:
                continue
            p = self.parent[v]
            above = (-1, -1) if v == 0 or (p == 0 and lone) else (rep[p], depth[p])
            if prefix_len == 0 and p == 0:
                above = (0, 0)
            row = (pid, rep[v], depth[v], above[0], above[1], rep[v] + max(above[1], 0), rep[v] + depth[v], count[v], self.leaf[v] >= 0)
            for k, x in zip(out, row, strict=True):
                out[k].append(x)
        return out


def _arrow(columns: dict) -> pa.Table:
    kinds = {f.name: pa.bool_() if f.name == "is_leaf" else pa.int64() for f in NODES.fields}
    return pa.table({k: pa.array(v, kinds[k]) for k, v in columns.items()})


def build_groups(locs: DataFrame, reader: Callable[[], BlockReader], builder: Builder, workers: int | None = None) -> DataFrame:
    """All sub-trees. Prefixes are dealt to tasks by a hash, about ``TASK_ROWS`` suffixes a task.

    A prefix has fewer than tau suffixes by construction; one that was too frequent at the longest length may have up to ``MOST_ROWS``,
    beyond which the relational constructor is the one to use. ``workers`` is the number of tasks that run at a time, for measurements.
    """
    from .spines import Spines, tiled, tiled_references

    rows = locs.count()
    largest = locs.groupBy("prefix_id").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    if largest > MOST_ROWS:
        raise ValueError(f"a prefix has {largest} suffixes, more than a task may hold ({MOST_ROWS}); use the method 'refine' or longer prefixes")
    tasks = max(locs.sparkSession.sparkContext.defaultParallelism, -(-rows // TASK_ROWS))

    def run(table: pa.Table) -> pa.Table:
        t = table.sort_by([("prefix_id", "ascending"), ("g", "ascending")])
        pid, g, stop, k = (t.column(c).to_numpy() for c in ("prefix_id", "g", "stop", "prefix_len"))
        if builder in (tiled, tiled_references):
            return _arrow(Spines(pid, g, stop, k).build(reader(), {}, builder is tiled).columns())
        cuts = np.flatnonzero(np.concatenate(([True], pid[1:] != pid[:-1], [True])))
        text, out = reader(), []
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            out.append(_arrow(builder(g[a:b], stop[a:b], int(k[a]), text, {}).rows(int(pid[a]), int(k[a]))))
        return pa.concat_tables(out)

    dealt = locs.select("prefix_id", "prefix_len", "g", "stop", F.pmod(F.xxhash64("prefix_id"), F.lit(workers or tasks)).alias("task"))
    if workers:
        dealt = dealt.repartitionByRange(workers, "task")
    return dealt.groupBy("task").applyInArrow(run, NODES)


def group_metrics(locs: DataFrame, reader: Callable[[], BlockReader], builder: Builder) -> DataFrame:
    """The counters of the same construction: ``prefix_id, step, metric, value``."""

    def run(table: pa.Table) -> pa.Table:
        t = table.sort_by("g")
        r, seen = reader(), {}
        k = int(t.column("prefix_len")[0].as_py())
        arena = builder(t.column("g").to_numpy(), t.column("stop").to_numpy(), k, r, seen)
        nodes = arena.nodes
        seen[0, "block_accesses"], seen[0, "block_reads"] = r.accesses, r.reads
        seen[0, "nodes"], seen[0, "leaves"] = nodes, len(t)
        pid = int(t.column("prefix_id")[0].as_py())
        items = sorted(seen.items())
        return pa.table({"prefix_id": pa.array([pid] * len(items), pa.int64()), "step": pa.array([s for (s, _), _ in items], pa.int32()), "metric": [m for (_, m), _ in items], "value": pa.array([float(v) for _, v in items])})

    return locs.select("prefix_id", "prefix_len", "g", "stop").groupBy("prefix_id").applyInArrow(run, METRICS)


def as_one_group(placed: DataFrame) -> DataFrame:
    """Locations of all suffixes under the empty prefix: the undivided tree."""
    from ...sources.blocks import suffixes

    s = suffixes(placed).join(placed.select("seq_id", "n", "seq_base"), "seq_id")
    return s.select(F.lit(0).cast("bigint").alias("prefix_id"), F.lit(0).alias("prefix_len"), "seq_id", "pos", (F.col("seq_base") + F.col("pos")).alias("g"), (F.col("seq_base") + F.col("n")).alias("stop"))
