"""Choice of the constructor from numbers of the text and the budget, and its explanation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .budget import BudgetPlan, estimate_cost

#: Above so many text blocks the pairs of blocks cost more than rounds of refinement.
MAX_TILED_BLOCKS = 64


def choose_method(plan: BudgetPlan, placed: DataFrame, tasks: DataFrame) -> str:
    n = placed.agg(F.sum(F.col("n") + 1)).first()[0] or 0
    if not tasks.where("oversize").isEmpty():
        return "refine"
    return "tiled" if n <= plan.block_len * MAX_TILED_BLOCKS else "refine"


def explain_build(plan: BudgetPlan, n: int, workers: int) -> str:
    """A few lines: what is charged, what it costs, what will be used."""
    c = estimate_cost(plan, n, workers)
    way = "pairs of blocks" if c["blocks"] <= MAX_TILED_BLOCKS else "relational refinement"
    return "\n".join(
        [
            f"memory {plan.memory} B: sub-tree {plan.subtree_budget} B, two blocks of {plan.block_len}, cache {plan.cache_bytes} B",
            f"prefixes under frequency {plan.tau}; about {c['trees']} sub-trees for {workers} workers",
            f"{c['blocks']} blocks, {c['pairs']:.0f} pairs a sub-tree, {c['reads_per_worker']:.0f} block reads a worker",
            f"constructor: {way}",
        ]
    )
