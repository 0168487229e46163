"""Gradient-boosted trees on binned features with a softmax loss, in NumPy."""

from __future__ import annotations

import numpy as np


class BoostedTrees:
    """Complete trees of one depth per class and round, held as arrays; leaves that were never split repeat their parent."""

    def __init__(self, classes: int, rounds: int = 25, depth: int = 5, rate: float = 0.2, bins: int = 32, least: float = 4.0):
        self.classes, self.rounds, self.depth, self.rate, self.bins, self.least = classes, rounds, depth, rate, bins, least

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        self.cuts = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1])) for c in x.T]
        b = self._bin(x)
        n, f = b.shape
        want = np.eye(self.classes)[y]
        self.start = np.log(want.mean(0) + 1e-6)
        score = np.tile(self.start, (n, 1))
        inner = 2**self.depth - 1
        self.feature = np.zeros((self.rounds * self.classes, inner), np.int64)
        self.cut = np.full((self.rounds * self.classes, inner), self.bins, np.int64)
        self.value = np.zeros((self.rounds * self.classes, inner + 1))
        wide = b.astype(np.int64) + np.arange(f) * self.bins
        for r in range(self.rounds):
            p = np.exp(score - score.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            for c in range(self.classes):
                t = r * self.classes + c
                leaf = self._grow(t, b, wide, p[:, c] - want[:, c], np.maximum(p[:, c] * (1 - p[:, c]), 1e-6))
                score[:, c] += self.value[t][leaf]
        return self

    def _grow(self, t: int, b: np.ndarray, wide: np.ndarray, g: np.ndarray, h: np.ndarray) -> np.ndarray:
        n, f = b.shape
        at = np.zeros(n, np.int64)
        for level in range(self.depth):
            nodes = 2**level
            size = nodes * f * self.bins
            index = (at[:, None] * (f * self.bins) + wide).ravel()
            gs = np.bincount(index, np.repeat(g, f), size).reshape(nodes, f, self.bins)
            hs = np.bincount(index, np.repeat(h, f), size).reshape(nodes, f, self.bins)
            gl, hl = gs.cumsum(2), hs.cumsum(2)
            ga, ha = gl[:, :, -1:], hl[:, :, -1:]
            gain = gl**2 / (hl + 1) + (ga - gl) ** 2 / (ha - hl + 1) - ga**2 / (ha + 1)
            gain[(hl < self.least / 10) | (ha - hl < self.least / 10)] = 0
            best = gain.reshape(nodes, -1).argmax(1)
            ok = gain.reshape(nodes, -1)[np.arange(nodes), best] > 1e-6
            base = nodes - 1
            self.feature[t, base : base + nodes] = np.where(ok, best // self.bins, 0)
            self.cut[t, base : base + nodes] = np.where(ok, best % self.bins, self.bins)
            node = base + at
            at = 2 * at + (b[np.arange(n), self.feature[t][node]] > self.cut[t][node])
        leaves = 2**self.depth
        self.value[t] = -self.rate * np.bincount(at, g, leaves) / (np.bincount(at, h, leaves) + 1)
        return at

    def _bin(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, v, side="left") for c, v in zip(self.cuts, x.T, strict=True)], axis=1).astype(np.uint8)

    def log_probability(self, x: np.ndarray, rows: int = 8192) -> np.ndarray:
        """Log probabilities of the classes; at most ``rows`` rows are worked on at once."""
        parts = [self._log_probability(x[a : a + rows]) for a in range(0, len(x), rows)]
        return np.concatenate(parts) if parts else np.zeros((0, self.classes))

    def _log_probability(self, x: np.ndarray) -> np.ndarray:
        b = self._bin(x)
        trees = len(self.feature)
        at = np.zeros((len(x), trees), np.int64)
        which, row = np.arange(trees), np.arange(len(x))[:, None]
        for level in range(self.depth):
            node = at + 2**level - 1
            at = 2 * at + (b[row, self.feature[which, node]] > self.cut[which, node])
        score = self.value[which, at].reshape(len(x), self.rounds, self.classes).sum(1) + self.start
        score -= score.max(1, keepdims=True)
        return score - np.log(np.exp(score).sum(1, keepdims=True))
