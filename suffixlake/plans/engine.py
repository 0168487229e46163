"""The builder: text, tasks, locations, sub-trees, union, links."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import assemble, links, locate, tasks
from ..operators.construct import as_one_group, build_groups, group_metrics, inserters
from ..operators.construct.refine import build_refine
from ..sources.blocks import BlockReader, BroadcastReader, StoreReader, encode_text, with_offsets, write_store
from .budget import BudgetPlan
from .lineage import cut, shared_dir

#: Texts up to this many symbols are broadcast to workers; larger ones are read from the block store.
BROADCAST_SYMBOLS = 50_000_000
METHODS = {"one_pass": inserters.one_pass, "tiled_edges": inserters.tiled_references, "tiled": inserters.tiled, "sorted": inserters.from_order}


@dataclass
class StageTimer:
    """Seconds by stage; a stage counts when its result has been written out."""

    seconds: dict[str, float] = field(default_factory=dict)

    def run(self, stage: str, make: Callable[[], DataFrame]) -> DataFrame:
        t = time.time()
        out = cut(make())
        self.seconds[stage] = self.seconds.get(stage, 0.0) + time.time() - t
        return out


@dataclass
class SuffixIndex:
    placed: DataFrame
    tasks: DataFrame
    locs: DataFrame
    top: DataFrame
    nodes: DataFrame
    links: DataFrame | None
    seconds: dict[str, float]


def make_reader(placed: DataFrame, block_len: int, cache_blocks: int = 2, use_store: bool | None = None, one_block: bool = False) -> Callable[[], BlockReader]:
    """A factory of readers for workers: over a broadcast text if it is small (checked), over the block store otherwise.

    ``one_block``: a broadcast text, which each worker holds as a whole, is one block; where blocks are measured it is cut all the same.
    """
    size = placed.agg(F.sum(F.col("n") + 1)).first()[0] or 0
    if use_store or (use_store is None and size > BROADCAST_SYMBOLS):
        path = write_store(placed, f"{shared_dir(placed.sparkSession)}/blocks-{time.time_ns()}", block_len)
        return lambda: StoreReader(path, block_len, cache_blocks)
    if one_block:
        block_len = max(block_len, size)
    codes = placed.sparkSession.sparkContext.broadcast(encode_text([tuple(r) for r in placed.select("seq_id", "symbols", "seq_base").collect()]))
    return lambda: BroadcastReader(codes, block_len, cache_blocks)


class SuffixIndexBuilder:
    """``method``: one of METHODS, 'refine' (relational), 'whole' (undivided), or 'auto' (the planner's choice)."""

    def __init__(self, plan: BudgetPlan, method: str = "auto", with_links: bool = False, workers: int = 1, max_prefix_len: int = 64, stride: int | None = None):
        self.plan, self.method, self.with_links, self.workers, self.max_prefix_len, self.stride = plan, method, with_links, workers, max_prefix_len, stride

    def build(self, seqs: DataFrame) -> SuffixIndex:
        from .planner import choose_method

        timer = StageTimer()
        placed = timer.run("cache", lambda: with_offsets(seqs))
        plan = self.plan
        todo = timer.run("tasks", lambda: tasks.tasks_for_workers(placed, plan, self.workers, self.max_prefix_len, stride=self.stride)[0])
        locs = timer.run("locate", lambda: locate.locate_all(placed, todo))
        method = choose_method(plan, placed, todo) if self.method == "auto" else self.method
        if method in ("refine", "whole"):
            if method == "refine":
                nodes = timer.run("build", lambda: build_refine(placed))
            else:
                nodes = timer.run("build", lambda: build_groups(as_one_group(placed), make_reader(placed, plan.block_len), inserters.one_pass))
            owner = locs.select(F.col("g").alias("rep"), F.col("prefix_id").alias("pid"), "prefix_len")
            nodes = nodes.drop("prefix_id").join(owner, "rep").withColumn("prefix_id", F.when(F.col("depth") >= F.col("prefix_len"), F.col("pid"))).drop("pid", "prefix_len")
            top = assemble.top_nodes(todo, locs)
        else:
            reader = make_reader(placed, plan.block_len, one_block=True)
            sub = timer.run("build", lambda: build_groups(locs, reader, METHODS[method]))
            top = timer.run("top", lambda: assemble.top_nodes(todo, locs))
            nodes = timer.run("top", lambda: assemble.assemble(top, assemble.stitch(top, todo, sub)))
        found = timer.run("links", lambda: links.resolve_links(nodes, locs, todo, top)) if self.with_links else None
        return SuffixIndex(placed, todo, locs, top, nodes, found, timer.seconds)

    def metrics(self, seqs: DataFrame, method: str = "tiled", block_len: int | None = None, cache_blocks: int = 2) -> DataFrame:
        """Counters of a construction by sub-tree and step."""
        placed = cut(with_offsets(seqs))
        todo = tasks.variable_prefix_tasks(placed, self.plan.tau, self.max_prefix_len)
        locs = locate.locate_all(placed, todo)
        return group_metrics(locs, make_reader(placed, block_len or self.plan.block_len, cache_blocks), METHODS[method])
