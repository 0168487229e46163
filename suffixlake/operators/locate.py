"""Locations of all prefixes."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.blocks import spread, to_blocks, windows
from .tasks import BROADCAST_ROWS, _checked_broadcast

MOST_LOOKS = 1 << 32
#: Symbols that walk down the tree of prefixes at once.
BLOCK = 1 << 16


def locate_all(placed: DataFrame, tasks: DataFrame) -> DataFrame:
    """``prefix_id, prefix_len, seq_id, pos, g, stop`` of every suffix, in one shared pass over the text.

    All suffixes walk down the tree of the prefixes at once, a symbol a step, until they are at a task's prefix or leave the tree; a suffix
    that ends on the way is looked up as a whole. Tasks are prefix-free, so a suffix meets at most one. More than ``BROADCAST_ROWS``
    tasks are met by joins. ``g`` is the global offset, ``stop`` the terminal's.
    """
    inner = tasks.where(~F.col("at_end"))
    rows = inner.select("prefix_id", "prefix").limit(BROADCAST_ROWS + 1).collect()
    if len(rows) > BROADCAST_ROWS:
        return locate_joined(placed, tasks)
    longest = tasks.agg(F.max(F.length("prefix"))).first()[0] or 1
    tree = placed.sparkSession.sparkContext.broadcast(PrefixTree([r.prefix for r in rows], [r.prefix_id for r in rows]))
    blocks = spread(to_blocks(placed, BLOCK, longest).where("payload <> ''"), placed)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        walker = tree.value
        for b in batches:
            for seq_id, base, own, halo, n, start in zip(*(b.column(k).to_pylist() for k in range(6)), strict=True):
                pid, length = walker.walk(np.frombuffer((own + halo).encode("utf-32-le"), "<u4").astype(np.int64), len(own))
                hit = np.flatnonzero(length >= 0)
                pos, same = base + hit, np.ones(len(hit), np.int64)
                cols = (pid[hit], length[hit].astype(np.int32), seq_id * same, pos, start + pos, (start + n) * same)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in cols], names=["prefix_id", "prefix_len", "seq_id", "pos", "g", "stop"])

    within = blocks.select("seq_id", "base", "payload", "halo", "n", "seq_base").mapInArrow(run, "prefix_id bigint, prefix_len int, seq_id bigint, pos bigint, g bigint, stop bigint")
    tails = placed.where("n > 0").withColumn("base", F.greatest(F.col("n") - longest, F.lit(0))).withColumn("t", F.expr(f"substring(symbols, cast(base + 1 as int), {longest})"))
    w = tails.select("seq_id", "n", "seq_base", "base", "t", F.explode(F.sequence(F.lit(0), F.length("t") - 1)).alias("i"))
    w = w.select("seq_id", "n", "seq_base", (F.col("base") + F.col("i")).alias("pos"), F.expr(f"substring(t, i + 1, {longest})").alias("win"))
    return within.unionByName(_ended(w, tasks))


def _ended(w: DataFrame, tasks: DataFrame) -> DataFrame:
    """Locations of the windows ``win`` that are whole suffixes and tasks of their own."""
    last = _checked_broadcast(tasks.where("at_end").select("prefix_id", F.col("prefix").alias("win"), F.col("end_seq").alias("seq_id")))
    found = w.join(last, ["win", "seq_id"])
    return found.select("prefix_id", F.length("win").alias("prefix_len"), "seq_id", "pos", (F.col("seq_base") + F.col("pos")).alias("g"), (F.col("seq_base") + F.col("n")).alias("stop"))


class PrefixTree:
    """The tree of prefix-free prefixes as a table: state and symbol to the next state, or to a prefix."""

    #: Cells of the largest table; beyond, moves are looked up in order.
    CELLS = 1 << 24

    def __init__(self, prefixes: list[str], ids: list[int]):
        self.ids = np.array(ids, np.int64)
        self.lengths = np.array([len(p) for p in prefixes], np.int64)
        points = np.unique(np.frombuffer("".join(prefixes).encode("utf-32-le"), "<u4")).astype(np.int64)
        self.points, self.width = points, max(len(points), 1)
        code = {chr(c): i for i, c in enumerate(points.tolist())}
        moves: dict[int, int] = {}
        states = 1
        for k, p in enumerate(prefixes):
            at = 0
            for c in p[:-1]:
                key = at * self.width + code[c]
                to = moves.get(key)
                if to is None:
                    moves[key] = to = states
                    states += 1
                at = to
            if p:
                moves[at * self.width + code[p[-1]]] = -2 - k  # a prefix ends the walk
        self.keys = np.array(sorted(moves), np.int64)
        self.to = np.array([moves[k] for k in self.keys.tolist()], np.int64)
        self.table = None
        if states * self.width <= self.CELLS:
            self.table = np.full(states * self.width, -1, np.int32)
            self.table[self.keys] = self.to

    def walk(self, text: np.ndarray, starts: int) -> tuple[np.ndarray, np.ndarray]:
        """Prefix and its length at each of the first ``starts`` places of ``text``; length -1 where there is none."""
        pid, length = np.zeros(starts, np.int64), np.full(starts, -1, np.int64)
        if not len(self.keys):
            return pid, length
        code = np.minimum(np.searchsorted(self.points, text), self.width - 1)
        code = np.where(self.points[code] == text, code, -1)
        place, state, k = np.arange(starts), np.zeros(starts, np.int64), 0
        while len(place):
            inside = place + k < len(text)
            if not inside.all():
                place, state = place[inside], state[inside]
            c = code[place + k]
            key = state * self.width + np.maximum(c, 0)
            if self.table is not None:
                to = self.table[key].astype(np.int64)
            else:
                at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
                to = np.where(self.keys[at] == key, self.to[at], -1)
            to[c < 0] = -1
            there = to <= -2
            which = -2 - to[there]
            pid[place[there]], length[place[there]] = self.ids[which], self.lengths[which]
            on = to >= 0
            place, state, k = place[on], to[on], k + 1
        return pid, length


def locate_joined(placed: DataFrame, tasks: DataFrame) -> DataFrame:
    """The same by joins alone, for any number of tasks.

    The text (with offsets) is cut into windows of the longest prefix once. A window's first symbols, as many as the shortest prefix
    has, tell the few lengths that prefixes starting with them have, and only those are probed; a suffix that ends inside its window is
    probed as a whole. Tasks are prefix-free, so a suffix meets at most one.
    """
    inner = tasks.where(~F.col("at_end"))
    longest, shortest = tasks.agg(F.max(F.length("prefix"))).first()[0] or 1, inner.agg(F.min(F.length("prefix"))).first()[0] or 1
    w = windows(placed, longest + 1, ["n", "seq_base"])
    heads = _checked_broadcast(inner.groupBy(F.substring("prefix", 1, shortest).alias("head")).agg(F.collect_set(F.length("prefix")).alias("ks")))
    probe = w.withColumn("head", F.substring("win", 1, shortest)).join(heads, "head").select("seq_id", "pos", "n", "seq_base", "win", F.explode("ks").alias("k")).where(F.col("k") <= F.length("win"))
    named = _checked_broadcast(inner.select("prefix_id", "prefix"))
    within = probe.withColumn("prefix", F.expr("substring(win, 1, k)")).join(named, "prefix")
    cols = ["prefix_id", F.length("prefix").alias("prefix_len"), "seq_id", "pos", (F.col("seq_base") + F.col("pos")).alias("g"), (F.col("seq_base") + F.col("n")).alias("stop")]
    return within.select(*cols).unionByName(_ended(w.where(F.length("win") <= longest), tasks))


def locate_rounds(placed: DataFrame, tasks: DataFrame, per_round: int):
    """The locations in rounds of ``per_round`` tasks (bins), for budgets that cannot hold them all at once."""
    rounds = max(1, math.ceil(tasks.count() / per_round))
    keyed = tasks.withColumn("_r", F.pmod("prefix_id", F.lit(rounds)))
    for r in range(rounds):
        yield locate_all(placed, keyed.where(F.col("_r") == r).drop("_r"))


def locate_each(placed: DataFrame, tasks: DataFrame) -> DataFrame:
    """Baseline: every task looks at every suffix (nested loops). For small inputs: it refuses more than ``MOST_LOOKS`` comparisons."""
    longest, n_tasks = tasks.agg(F.max(F.length("prefix")), F.count("*")).first()
    looks = n_tasks * (placed.agg(F.sum("n")).first()[0] or 0)
    if looks > MOST_LOOKS:
        raise ValueError(f"{looks} comparisons of a task and a suffix are too many for the baseline ({MOST_LOOKS})")
    longest = longest or 1
    w = windows(placed, longest + 1, ["n", "seq_base"])
    fits = F.when(F.col("at_end"), (F.col("win") == F.col("prefix")) & (F.col("seq_id") == F.col("end_seq"))).otherwise(F.col("win").startswith(F.col("prefix")))
    hit = w.join(F.broadcast(tasks.select("prefix_id", "prefix", "at_end", "end_seq")), fits)
    return hit.select("prefix_id", F.length("prefix").alias("prefix_len"), "seq_id", "pos", (F.col("seq_base") + F.col("pos")).alias("g"), (F.col("seq_base") + F.col("n")).alias("stop"))


def hand_over(locs: DataFrame, tasks_with_bins: DataFrame, bins: int) -> DataFrame:
    """All-to-all exchange: locations go to the owner of their prefix, sorted by prefix and offset."""
    owned = locs.join(_checked_broadcast(tasks_with_bins.select("prefix_id", "bin")), "prefix_id")
    return owned.repartition(bins, "bin").sortWithinPartitions("prefix_id", "g")


def locate_cost(tasks: int, n: int, workers: int) -> dict[str, int]:
    """Symbols read: one shared pass per round of tasks, one pass in all (ours), and a scan per task."""
    return {"collective": n * math.ceil(tasks / workers), "single_pass": n, "independent": n * tasks}
