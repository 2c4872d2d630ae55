"""Gradient-boosted regression trees for a yes/no label, in NumPy."""

from __future__ import annotations

import numpy as np


class BoostedTrees:
    """Logistic loss, binned features, trees of fixed depth grown level by level with Newton leaf values."""

    def __init__(self, rounds: int = 60, depth: int = 3, rate: float = 0.3, bins: int = 32, smooth: float = 1.0):
        self.rounds, self.depth, self.rate, self.bins, self.smooth = rounds, depth, rate, bins, smooth

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        cuts = [np.unique(np.quantile(col, np.linspace(0, 1, self.bins + 1)[1:-1])) for col in x.T]
        binned = np.stack([np.searchsorted(c, col, side="left") for c, col in zip(cuts, x.T)], axis=1)
        rate = np.clip(y.mean(), 1e-6, 1 - 1e-6)
        self.start = float(np.log(rate / (1 - rate)))
        margin, self.trees = np.full(len(y), self.start), []
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-margin))
            g, h = y - p, p * (1 - p)
            node, splits = np.zeros(len(y), np.int64), []
            for level in range(self.depth):
                feature, cut = self._best(binned, cuts, node, g, h, 1 << level)
                splits.append((feature, cut))
                node = node * 2 + (x[np.arange(len(y)), feature[node]] > cut[node])
            leaves = np.bincount(node, g, 1 << self.depth) / (np.bincount(node, h, 1 << self.depth) + self.smooth)
            self.trees.append((splits, leaves * self.rate))
            margin += self.trees[-1][1][node]
        return self

    def _best(self, binned, cuts, node, g, h, nodes):
        best = np.full(nodes, -1.0)
        feature, cut = np.zeros(nodes, np.int64), np.full(nodes, np.inf)
        for f, c in enumerate(cuts):
            if not len(c):
                continue
            width = len(c) + 1
            at = node * width + binned[:, f]
            sums = [np.cumsum(np.bincount(at, v, nodes * width).reshape(nodes, width), axis=1) for v in (g, h)]
            (gl, hl), (gt, ht) = (s[:, :-1] for s in sums), (s[:, -1:] for s in sums)
            gain = gl**2 / (hl + self.smooth) + (gt - gl) ** 2 / (ht - hl + self.smooth) - gt**2 / (ht + self.smooth)
            top = gain.argmax(axis=1)
            value = gain[np.arange(nodes), top]
            better = value > best + 1e-12
            best[better], feature[better], cut[better] = value[better], f, c[top[better]]
        return feature, cut

    def probability(self, x: np.ndarray) -> np.ndarray:
        margin, rows = np.full(len(x), self.start), np.arange(len(x))
        for splits, leaves in self.trees:
            node = np.zeros(len(x), np.int64)
            for feature, cut in splits:
                node = node * 2 + (x[rows, feature[node]] > cut[node])
            margin += leaves[node]
        return 1 / (1 + np.exp(-margin))
