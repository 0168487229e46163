"""Suffix links: from each inner node to the node whose label lacks its first symbol.

Phase 1 finds the topmost nodes of every sub-tree whose shortened label enters another sub-tree; everything below such a node
links into that one sub-tree and is a piece of work. The task that a shortened label falls in is the task of the suffix one place
on, which the location table already holds, so phase 1 is one equi-join. Phase 2 deals the pieces to loads that fit the budget beside
their target, and brings each load together with the one sub-tree it points at. The location table also tells a leaf below the
target of every link, so phase 2 climbs from there and reads no text at all.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.blocks import spelled

LINK_SCHEMA = "src_rep bigint, src_depth bigint, dst_rep bigint, dst_depth bigint"
#: Nodes of target sub-trees that one task holds at once, and leaves of the pieces it loads beside them.
TASK_NODES, LOAD_LEAVES = 1 << 17, 1 << 18


def _aimed(nodes: DataFrame, locs: DataFrame) -> DataFrame:
    """Inner nodes with the task of the suffix after their least one."""
    t = locs.select((F.col("g") - 1).alias("rep"), F.col("prefix_id").alias("dst_prefix"), F.col("prefix_len").alias("dst_len"))
    return nodes.where("not is_leaf and depth > 1").join(t, "rep")


def find_link_tasks(nodes: DataFrame, locs: DataFrame) -> DataFrame:
    """``src_prefix, dst_prefix, rep, depth, piece_nodes``: the crossing pieces and the number of leaves below them."""
    into = _aimed(nodes.where("prefix_id is not null"), locs).where(F.col("depth") - 1 >= F.col("dst_len"))
    crossing = into.where((F.col("parent_depth") - 1 < F.col("dst_len")))
    return crossing.select(F.col("prefix_id").alias("src_prefix"), "dst_prefix", "rep", "depth", F.col("leaf_count").alias("piece_leaves"))


def piece_loads(pieces: DataFrame, load_leaves: int = LOAD_LEAVES) -> DataFrame:
    """``src_prefix, dst_prefix, load``: the pieces of each target in loads of so many leaves (a piece alone may have more)."""
    before = Window.partitionBy("dst_prefix").orderBy("src_prefix").rowsBetween(Window.unboundedPreceding, -1)
    sizes = pieces.groupBy("src_prefix", "dst_prefix").agg(F.sum("piece_leaves").alias("size"))
    return sizes.select("src_prefix", "dst_prefix", F.floor(F.coalesce(F.sum("size").over(before), F.lit(0)) / load_leaves).cast("int").alias("load"))


def _climb(left: pa.Table, right: pa.Table) -> pa.Table:
    """For (rep, depth) of each source the node of depth one less above the leaf one place on, all sources at once."""
    rep, depth, up_rep, up_depth = (right.column(c).to_numpy() for c in ("t_rep", "t_depth", "parent_rep", "parent_depth"))
    src, deep = left.column("src_rep").to_numpy(), left.column("src_depth").to_numpy()
    names = ("src_rep", "src_depth", "dst_rep", "dst_depth")
    if not len(src) or not len(rep):
        return pa.table({n: pa.array([], pa.int64()) for n in names})
    width = int(max(depth.max(), up_depth.max())) + 2
    reps = np.unique(rep)
    rank = lambda r: np.minimum(np.searchsorted(reps, r), len(reps) - 1)
    key = rank(rep) * width + depth
    order = np.argsort(key)
    key = key[order]

    def row(r: np.ndarray, d: np.ndarray) -> np.ndarray:
        want = rank(r) * width + d
        at = np.minimum(np.searchsorted(key, want), len(key) - 1)
        return np.where((reps[rank(r)] == r) & (key[at] == want), order[at], -1)

    parent = row(up_rep, np.maximum(up_depth, 0))
    leaves = np.flatnonzero(right.column("is_leaf").to_numpy(zero_copy_only=False))
    leaves = leaves[np.argsort(rep[leaves])]
    at = np.minimum(np.searchsorted(rep[leaves], src + 1), len(leaves) - 1)
    node = np.where(rep[leaves][at] == src + 1, leaves[at], -1)
    now_rep, now_depth = np.where(node >= 0, rep[node], -1), np.where(node >= 0, depth[node], -1)
    high = np.flatnonzero((node >= 0) & (now_depth > deep - 1))
    while len(high):
        k = node[high]
        now_rep[high], now_depth[high], node[high] = up_rep[k], up_depth[k], parent[k]
        high = high[(node[high] >= 0) & (now_depth[high] > deep[high] - 1)]
    ok = now_depth == deep - 1
    return pa.table(dict(zip(names, (pa.array(x[ok]) for x in (src, deep, now_rep, now_depth)), strict=True)))


def resolve_links(nodes: DataFrame, locs: DataFrame, tasks: DataFrame, top: DataFrame, load_leaves: int = LOAD_LEAVES) -> DataFrame:
    """Links of all inner nodes: pieces against their one target, in loads of ``load_leaves``, and the links into the top tree."""
    from ..plans.lineage import cut

    loads = cut(piece_loads(find_link_tasks(nodes, locs), load_leaves))
    inside = _aimed(nodes, locs).where(F.col("depth") - 1 >= F.col("dst_len")).select(F.col("prefix_id").alias("src_prefix"), "dst_prefix", F.col("rep").alias("src_rep"), F.col("depth").alias("src_depth"))
    inside = inside.join(loads, ["src_prefix", "dst_prefix"], "left").select("dst_prefix", F.coalesce("load", F.lit(0)).alias("load"), "src_rep", "src_depth")
    tasks_n = max(nodes.sparkSession.sparkContext.defaultParallelism, -(-nodes.count() // TASK_NODES))
    task = lambda c: F.pmod(F.xxhash64(c), F.lit(tasks_n)).alias("task")
    times = loads.groupBy(F.col("dst_prefix").alias("prefix_id")).agg(F.max("load").alias("most"))
    target = nodes.where("prefix_id is not null").join(times, "prefix_id", "left").select(
        task("prefix_id"), F.explode(F.sequence(F.lit(0), F.coalesce("most", F.lit(0)))).alias("load"), F.col("rep").alias("t_rep"), F.col("depth").alias("t_depth"), "parent_rep", "parent_depth", "is_leaf"
    )
    sources = inside.select(task("dst_prefix"), "load", "src_rep", "src_depth")
    found = sources.groupBy("task", "load").cogroup(target.groupBy("task", "load")).applyInArrow(_climb, LINK_SCHEMA)
    return found.unionByName(links_top(nodes, locs, tasks, top))


def links_top(nodes: DataFrame, locs: DataFrame, tasks: DataFrame, top: DataFrame) -> DataFrame:
    """Links that end above the sub-trees: to the root from depth one, else to the top node that spells the start of the next suffix's prefix."""
    zero = F.lit(0).cast("bigint")
    ones = nodes.where("not is_leaf and depth = 1").select(F.col("rep").alias("src_rep"), F.col("depth").alias("src_depth"), zero.alias("dst_rep"), zero.alias("dst_depth"))
    above = _aimed(nodes, locs).where(F.col("depth") - 1 < F.col("dst_len")).select("rep", "depth", F.col("dst_prefix").alias("prefix_id"))
    spelled = above.join(tasks.select("prefix_id", "prefix"), "prefix_id").select("rep", "depth", F.expr("substring(prefix, 1, cast(depth - 1 as int))").alias("label"))
    hit = spelled.join(top.select("label", F.col("rep").alias("dst_rep"), F.col("depth").alias("dst_depth")), "label")
    return ones.unionByName(hit.select(F.col("rep").alias("src_rep"), F.col("depth").alias("src_depth"), "dst_rep", "dst_depth"))


def links_by_rank(nodes: DataFrame, max_height: int = 4096) -> DataFrame:
    """Join-only recovery: climb from the leaf one place on, all nodes at once, until the depth fits."""
    from ..plans.lineage import cut

    up = nodes.select(F.col("rep").alias("nr"), F.col("depth").alias("nd"), "parent_rep", "parent_depth")
    leaves = nodes.where("is_leaf").select((F.col("rep") - 1).alias("rep"), F.col("parent_rep").alias("ar"), F.col("parent_depth").alias("ad"))
    at = nodes.where("not is_leaf").select("rep", "depth").join(leaves, "rep")
    done = None
    for _ in range(max_height):
        hit = at.where(F.col("ad") == F.col("depth") - 1)
        hit = hit.select(F.col("rep").alias("src_rep"), F.col("depth").alias("src_depth"), F.col("ar").alias("dst_rep"), F.col("ad").alias("dst_depth"))
        done = cut(hit) if done is None else done.unionByName(cut(hit))
        at = cut(at.where(F.col("ad") > F.col("depth") - 1).join(up, (F.col("ar") == F.col("nr")) & (F.col("ad") == F.col("nd"))).select("rep", "depth", F.col("parent_rep").alias("ar"), F.col("parent_depth").alias("ad")))
        if at.isEmpty():
            break
    else:
        raise RuntimeError(f"links are open after {max_height} levels")
    return done


def links_naive(nodes: DataFrame, placed: DataFrame, most_symbols: int = 1 << 24) -> DataFrame:
    """Baseline without tasks: every inner node's label is spelled out and looked up among all labels (any sub-tree may be touched).

    Labels are as long as nodes are deep, so the baseline refuses inputs whose labels hold more than ``most_symbols`` in all.
    """
    inner = nodes.where("not is_leaf").select("rep", "depth")
    size = inner.agg(F.sum("depth")).first()[0] or 0
    if size > most_symbols:
        raise ValueError(f"the labels of all inner nodes have {size} symbols, too many for the baseline ({most_symbols})")
    named = spelled(inner, placed)
    dst = named.select(F.col("rep").alias("dst_rep"), F.col("depth").alias("dst_depth"), F.col("label").alias("short"))
    far = named.where("depth > 1").withColumn("short", F.expr("substring(label, 2)")).join(dst, "short").select(F.col("rep").alias("src_rep"), F.col("depth").alias("src_depth"), "dst_rep", "dst_depth")
    return far.unionByName(inner.where("depth = 1").select(F.col("rep").alias("src_rep"), F.col("depth").alias("src_depth"), F.lit(0).cast("bigint").alias("dst_rep"), F.lit(0).cast("bigint").alias("dst_depth")))


def apply_links(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """Node rows with a ``link`` struct; one join on the node's name."""
    l = links.select(F.col("src_rep").alias("rep"), F.col("src_depth").alias("depth"), F.struct(F.col("dst_rep").alias("rep"), F.col("dst_depth").alias("depth")).alias("link"))
    return nodes.join(l, ["rep", "depth"], "left")


def link_traffic(nodes: DataFrame, locs: DataFrame) -> DataFrame:
    """``src_prefix, dst_prefix, pieces, leaves``: what phase 2 exchanges."""
    t = find_link_tasks(nodes, locs)
    return t.groupBy("src_prefix", "dst_prefix").agg(F.count("*").alias("pieces"), F.sum("piece_leaves").alias("leaves"))
