"""The tiled constructor: many sub-trees at once, in steps over pairs of text blocks, without a tree in memory.

Every suffix follows a *leader*: the least offset among the suffixes that share its path so far. The path to a leader's leaf is the
leader's spine, and all symbols that edges refer to are symbols of leaders. A suffix is compared with its leader's text; where they
first differ, it leaves the spine. The first suffix that leaves a spine at one depth with one symbol is the leader of a new
spine and is finished; later ones follow it. Nodes, parents and counts follow from who left which spine at which depth.

A step fixes one block for the symbols of leaders and walks over the blocks at or after it for the symbols of arriving
suffixes; a suffix is parked when its leader's text runs into a later block, and carried when its own does. Within a step all suffixes
of all sub-trees are compared by slices. A suffix with a smaller offset is never behind one with a larger offset on a shared path, so
leaders are the least offsets, as if suffixes had been inserted one by one.

Kept per suffix are the leader and the depth; the text in memory is two blocks. A reader whose whole text is in memory anyway may give
it as one block, so that no step is made for a pair of blocks that few suffixes meet in.
"""

from __future__ import annotations

import numpy as np

from ...schemas import NODES
from ...sources.blocks import BlockReader

SLICE = 16
#: Symbols that a slice of all suffixes together may reach when slices grow along long common stretches.
SLICE_SYMBOLS = 1 << 18


class Spines:
    """Sub-trees over suffixes ``g`` (ascending in each group) that end at ``stop`` and share ``prefix_len`` symbols in a group ``pid``."""

    def __init__(self, pid: np.ndarray, g: np.ndarray, stop: np.ndarray, prefix_len: np.ndarray):
        self.pid, self.g, self.stop, self.prefix_len = pid, g.astype(np.int64), stop.astype(np.int64), prefix_len.astype(np.int64)
        first = np.concatenate(([True], pid[1:] != pid[:-1])) if len(pid) else np.zeros(0, bool)
        head = np.maximum.accumulate(np.where(first, np.arange(len(pid)), 0)) if len(pid) else np.zeros(0, np.int64)
        self.leader, self.depth = self.g[head], self.prefix_len.copy()
        self.left = np.full(len(pid), -1, np.int64)  # depth at which a finished suffix left its leader's spine
        self.first = first
        self._taken: dict[tuple[int, int, int], int] = {}

    def _leave(self, who: np.ndarray, depth: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        """Suffixes that leave spines: new leaders are finished; the others, which follow one, are returned."""
        order = np.lexsort((self.g[who], symbol, depth, self.leader[who]))
        who, depth, symbol = who[order], depth[order], symbol[order]
        old = self.leader[who]
        new = np.concatenate(([True], (old[1:] != old[:-1]) | (depth[1:] != depth[:-1]) | (symbol[1:] != symbol[:-1])))
        at = np.flatnonzero(new)
        firsts = self.g[who[at]].tolist()
        found = [self._taken.setdefault(key, f) for key, f in zip(zip(old[at].tolist(), depth[at].tolist(), symbol[at].tolist(), strict=True), firsts, strict=True)]
        to = np.repeat(np.array(found, np.int64), np.diff(np.append(at, len(who))))
        done = to == self.g[who]
        self.left[who[done]] = depth[done]
        stay = ~done
        self.leader[who[stay]] = to[stay]
        self.depth[who[stay]] = depth[stay] + 1
        return who[stay]

    def _compare(self, who: np.ndarray, refs: np.ndarray, lo: int, arrivals: np.ndarray | None, own_lo: int, reader: BlockReader) -> tuple[np.ndarray, np.ndarray]:
        """One step over two blocks until every suffix is finished, parked or carried; returns the last two."""
        hi, own_hi = lo + len(refs), own_lo + len(arrivals) if arrivals is not None else 1 << 62
        parked, carried = [], []
        while len(who):
            apart, symbols, width = [], [], SLICE
            while len(who):
                a, b = self.leader[who] + self.depth[who], self.g[who] + self.depth[who]
                out, over = a >= hi, b >= own_hi
                parked.append(who[out])
                carried.append(who[over & ~out])
                stay = ~(out | over)
                if not stay.all():
                    who, a, b = who[stay], a[stay], b[stay]
                if not len(who):
                    break
                room = np.minimum(hi - a, own_hi - b)
                step = np.arange(min(width, int(room.max())))
                inside = step < room[:, None]
                mine = b[:, None] + step
                theirs = refs[np.minimum(a[:, None] - lo + step, len(refs) - 1)]
                mine = arrivals[np.minimum(mine - own_lo, len(arrivals) - 1)] if arrivals is not None else reader.gather(np.minimum(mine, self.stop[who][:, None]))
                differ = (mine != theirs) & inside
                at = differ.argmax(axis=1)
                leaves = differ[np.arange(len(who)), at]
                self.depth[who] += np.where(leaves, at, np.minimum(room, len(step)))
                apart.append(who[leaves])
                symbols.append(mine[leaves, at[leaves]])
                who = who[~leaves]
                width = max(SLICE, min(2 * width, SLICE_SYMBOLS // max(len(who), 1)))
            gone = np.concatenate(apart) if apart else who[:0]
            who = self._leave(gone, self.depth[gone], np.concatenate(symbols)) if len(gone) else gone
        return np.concatenate(parked), np.concatenate(carried) if carried else who

    def build(self, reader: BlockReader, seen: dict, tile_arrivals: bool = True) -> Spines:
        size = reader.block_len
        front, pairs = np.flatnonzero(~self.first), 0
        while len(front):
            block = (self.leader[front] + self.depth[front]) // size
            i = int(block.min())
            work, front = front[block == i], front[block != i]
            refs, most = reader.get(i), 0
            if not tile_arrivals:
                parked, _ = self._compare(work, refs, i * size, None, 0, reader)
                front = np.concatenate([front, parked])
            while tile_arrivals and len(work):
                own = (self.g[work] + self.depth[work]) // size
                j = int(own.min())
                now, work = work[own == j], work[own != j]
                pairs, most = pairs + 1, max(most, len(now))
                parked, carried = self._compare(now, refs, i * size, reader.get(j), j * size, reader)
                front, work = np.concatenate([front, parked]), np.concatenate([work, carried])
            seen[i, "front"] = len(front)
            if tile_arrivals:
                seen[i, "arrivals"] = most
        if tile_arrivals:
            seen[0, "block_pairs"] = pairs
        return self

    def columns(self) -> dict[str, np.ndarray]:
        """Node rows: a finished suffix is a leaf; a place where suffixes leave a spine is an inner node, named by its leader."""
        n = len(self.g)
        order = np.argsort(self.g, kind="stable")
        by_offset = self.g[order]
        lead = order[np.searchsorted(by_offset, self.leader)]
        below = [1] * n
        up, is_first = lead.tolist(), self.first.tolist()
        for k in order[::-1].tolist():  # leaders come before those that leave their spines
            if not is_first[k]:
                below[up[k]] += below[k]
        below = np.array(below, np.int64)
        joins = np.flatnonzero(~self.first)
        at = np.lexsort((self.left[joins], lead[joins]))
        who, deep, weight = lead[joins][at], self.left[joins][at], below[joins][at]
        new = np.concatenate(([True], (who[1:] != who[:-1]) | (deep[1:] != deep[:-1]))) if len(who) else np.zeros(0, bool)
        place = np.flatnonzero(new)
        n_lead, n_depth = who[place], deep[place]
        mass = np.add.reduceat(weight, place) if len(place) else weight
        # leaves below a node: the leader's own and those of all who leave the spine there or deeper
        total = np.cumsum(mass[::-1])[::-1]
        same_next = np.append(n_lead[1:] == n_lead[:-1], False) if len(n_lead) else np.zeros(0, bool)
        ends = np.flatnonzero(~same_next)
        after = np.append(total, 0)[(ends + 1)] if len(ends) else total
        group = np.cumsum(np.concatenate(([0], ~same_next[:-1]))) if len(n_lead) else n_lead
        n_count = 1 + total - after[group] if len(n_lead) else total
        # parents: the next node up the spine, or the place where the leader left its own leader's spine
        off_rep = np.where(self.first, -1, self.leader)
        off_depth = np.where(self.first, -1, self.left)
        n_first = np.concatenate(([True], n_lead[1:] != n_lead[:-1])) if len(n_lead) else np.zeros(0, bool)
        n_up_rep = np.where(n_first, off_rep[n_lead], self.g[n_lead])
        n_up_depth = np.where(n_first, off_depth[n_lead], np.concatenate(([0], n_depth[:-1])) if len(n_lead) else n_depth)
        deepest = np.full(n, -1, np.int64)
        deepest[n_lead] = n_depth  # ascending, so the last one stays
        l_rep, l_depth = np.where(deepest >= 0, self.g, off_rep), np.where(deepest >= 0, deepest, off_depth)
        pid = np.concatenate([self.pid[n_lead], self.pid])
        depth = np.concatenate([n_depth, self.stop - self.g + 1])
        rep = np.concatenate([self.g[n_lead], self.g])
        up_rep, up_depth = np.concatenate([n_up_rep, l_rep]), np.concatenate([n_up_depth, l_depth])
        whole = np.concatenate([self.prefix_len[n_lead], self.prefix_len]) == 0
        up_depth = np.where(whole & (up_depth < 0), 0, up_depth)
        up_rep = np.where(whole & (up_depth == 0), 0, up_rep)
        rows = (pid, rep, depth, up_rep, up_depth, rep + np.maximum(up_depth, 0), rep + depth, np.concatenate([n_count, np.ones(n, np.int64)]), np.arange(len(rep)) >= len(n_lead))
        keep = depth > 0  # the root of an undivided tree is no row
        return {f.name: x[keep] for f, x in zip(NODES.fields, rows, strict=True)}

    def rows(self, pid: int, prefix_len: int) -> dict[str, list]:
        return {k: v.tolist() for k, v in self.columns().items()}

    @property
    def nodes(self) -> int:
        return len(self.columns()["rep"])


def tiled(g: np.ndarray, stop: np.ndarray, prefix_len: int, reader: BlockReader, seen: dict, tile_arrivals: bool = True) -> Spines:
    """One sub-tree, with its counters."""
    return Spines(np.zeros(len(g), np.int64), g, stop, np.full(len(g), prefix_len)).build(reader, seen, tile_arrivals)


def tiled_references(g: np.ndarray, stop: np.ndarray, prefix_len: int, reader: BlockReader, seen: dict) -> Spines:
    """Only the text that edges refer to is tiled."""
    return tiled(g, stop, prefix_len, reader, seen, tile_arrivals=False)
