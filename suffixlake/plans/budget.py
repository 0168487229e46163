"""Memory budget: how a worker's memory is split between text and sub-tree, and what follows from it."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

#: Share of the text part that caches the string; the rest is two blocks.
CACHE_FRACTION = 0.5
#: Bytes of one symbol in a block, of one node, and of one suffix's resumable cursor (edge, offset in it, text index).
SYMBOL_BYTES, NODE_BYTES, CURSOR_BYTES = 1, 32, 24


@dataclass(frozen=True)
class BudgetPlan:
    """Bytes per worker. ``subtree_budget + 2 * block_len < memory`` always holds."""

    memory: int
    subtree_budget: int
    block_len: int
    cache_bytes: int
    node_bytes: int = NODE_BYTES

    @staticmethod
    def from_split(memory: int, text_share: float, node_bytes: int = NODE_BYTES, cache_fraction: float = CACHE_FRACTION) -> BudgetPlan:
        text = int(memory * text_share)
        cache = int(text * cache_fraction)
        block = (text - cache) // (2 * SYMBOL_BYTES)
        plan = BudgetPlan(memory, memory - text, block, cache, node_bytes)
        if block < 1 or plan.subtree_budget < 4 * node_bytes or plan.subtree_budget + 2 * block >= memory + 1:
            raise ValueError(f"no room for a sub-tree and two blocks in {memory} bytes at text share {text_share}")
        return plan

    @property
    def tau(self) -> int:
        """Smallest frequency whose sub-tree might not fit: twice its nodes reach the budget."""
        return math.ceil(self.subtree_budget / (2 * self.node_bytes))

    @staticmethod
    def max_nodes(freq: int) -> int:
        """A sub-tree of so many leaves has at most as many other nodes, its prefix edge counted."""
        return 2 * freq

    def shrunk(self, factor: float = 0.5) -> BudgetPlan:
        return replace(self, subtree_budget=int(self.subtree_budget * factor))

    def charged_bytes(self, freq: int) -> int:
        """All that a group keeps: nodes, two blocks, cache and cursors."""
        return self.max_nodes(freq) * self.node_bytes + 2 * self.block_len * SYMBOL_BYTES + self.cache_bytes + freq * CURSOR_BYTES

    def fill(self, freq: int) -> float:
        return 2 * freq * self.node_bytes / self.subtree_budget


#: The splits of memory (text share) that experiments compare.
SPLITS = {"30S-70T": 0.3, "50S-50T": 0.5, "70S-30T": 0.7}


def split(name: str, memory: int) -> BudgetPlan:
    return BudgetPlan.from_split(memory, SPLITS[name])


def estimate_cost(plan: BudgetPlan, n: int, workers: int) -> dict[str, float]:
    """Blocks of the text, pairs of blocks per sub-tree, sub-trees, and block reads per worker."""
    blocks = math.ceil(n / plan.block_len)
    trees = max(1, math.ceil(n / max(1, plan.tau - 1)))
    pairs = blocks * (blocks + 1) / 2
    return {"blocks": blocks, "pairs": pairs, "trees": trees, "reads_per_worker": (pairs + blocks) * math.ceil(trees / workers)}
