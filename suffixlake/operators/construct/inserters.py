"""Constructors that insert the suffixes of one sub-tree: in one pass each, or from their sorted order.

A mismatch at an edge's first symbol is a branch at the parent, never a split that would leave an empty edge.
"""

from __future__ import annotations

import numpy as np

from ...sources.blocks import BlockReader
from . import Arena
from .spines import tiled, tiled_references

__all__ = ["from_order", "one_pass", "tiled", "tiled_references"]


def one_pass(g: np.ndarray, stop: np.ndarray, prefix_len: int, reader: BlockReader, seen: dict) -> Arena:
    """Each suffix from the root down to its place. Counts how often references jump to another block."""
    arena = Arena(int(g[0]), prefix_len)
    jumps, last, deep = 0, -1, 0
    for start, end in zip(g.tolist(), stop.tolist(), strict=True):
        own, node = start + prefix_len, 0
        while True:
            symbol = reader.at(own)
            child = arena.kids[node].get(symbol)
            if child is None:
                arena.add_leaf(node, symbol, own, end + 1, start)
                break
            ref, own = arena.start[child] + 1, own + 1
            while ref < arena.end[child]:
                block = ref // reader.block_len
                jumps, last = jumps + (block != last), block
                a = reader.at(ref)
                b = reader.at(own)
                if a != b:
                    mid = arena.split(child, ref, a, symbol)
                    arena.add_leaf(mid, b, own, end + 1, start)
                    break
                ref, own = ref + 1, own + 1
            else:
                node = child
                continue
            break
        deep += own - start
    seen[0, "reference_jumps"], seen[0, "matched_symbols"] = jumps, deep
    return arena


def from_order(g: np.ndarray, stop: np.ndarray, prefix_len: int, reader: BlockReader, seen: dict) -> Arena:
    """Independent reference: sort the suffixes, take the common lengths of neighbours, and fold them into a tree.

    Suffixes are dealt by a few symbols at a time and only those still tied are read on, so the text read follows the repeats.
    """
    base = [int(x) + prefix_len for x in g]
    last = [int(x) for x in stop]

    def piece(k: int, depth: int) -> tuple[int, ...]:
        return tuple(reader.at(x) for x in range(base[k] + depth, min(base[k] + depth + 16, last[k] + 1)))

    arena = Arena(int(g[0]), prefix_len)
    path: list[tuple[int, int]] = [(0, 0)]  # (node, symbols below the prefix)
    before = -1
    todo: list[tuple[list[int], int, int]] = [(list(range(len(g))), 0, 0)]  # (tied suffixes, tied length, shared with the predecessor)
    while todo:
        tied, depth, common = todo.pop()
        if len(tied) > 1:
            groups: dict[tuple[int, ...], list[int]] = {}
            for k in tied:
                groups.setdefault(piece(k, depth), []).append(k)
            parts: list[tuple[list[int], int, int]] = []
            left: tuple[int, ...] | None = None
            for now in sorted(groups):
                shared = common if left is None else depth + next(i for i, (a, b) in enumerate(zip(left, now, strict=False)) if a != b)
                parts.append((groups[now], depth + 16, shared))
                left = now
            todo += reversed(parts)
            continue
        k = tied[0]
        while path[-1][1] > common:
            low = path.pop()
            if path[-1][1] < common:  # an inner node belongs between the two
                symbol = next(c for c, x in arena.kids[path[-1][0]].items() if x == low[0])
                cut = arena.start[low[0]] + common - path[-1][1]
                mid = arena.split(low[0], cut, reader.at(base[before] + common), symbol)
                path.append((mid, common))
        leaf = arena.add_leaf(path[-1][0], reader.at(base[k] + common), base[k] + common, last[k] + 1, int(g[k]))
        path.append((leaf, last[k] - base[k] + 1))
        before = k
    return arena
