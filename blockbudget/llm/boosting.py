"""Gradient-boosted trees for a logistic target, on binned features; small, exact and seeded."""

from __future__ import annotations

import numpy as np


class BoostedTrees:
    """Level-wise trees of a fixed depth, stored as arrays, so that prediction is plain indexing."""

    def __init__(self, trees: int = 80, depth: int = 4, rate: float = 0.25, bins: int = 32, shrink: float = 1.0):
        self.trees, self.depth, self.rate, self.bins, self.shrink = trees, depth, rate, bins, shrink
        self.base, self.forest = 0.0, []

    def _cut(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, f], "right") for f, e in enumerate(self.edges)], 1)

    def _edges(self, col: np.ndarray) -> np.ndarray:
        """Between all values where they are few, else at quantiles."""
        values = np.unique(col)
        return (values[1:] + values[:-1]) / 2 if len(values) <= self.bins else np.unique(np.quantile(col, np.linspace(0, 1, self.bins + 1)[1:-1]))

    def fit(self, x: np.ndarray, y: np.ndarray) -> "BoostedTrees":
        self.edges = [self._edges(col) for col in x.T]
        cut = self._cut(x)
        two = np.array([len(e) <= 1 for e in self.edges])
        self._binary, self._graded = np.flatnonzero(two), np.flatnonzero(~two)
        self._yes = np.ascontiguousarray(cut[:, self._binary], dtype=np.float32)
        share = np.clip(y.mean(), 1e-3, 1 - 1e-3)
        self.base = float(np.log(share / (1 - share)))
        logit = np.full(len(y), self.base)
        for _ in range(self.trees):
            p = 1 / (1 + np.exp(-logit))
            tree, leaf = self._grow(cut, y - p, p * (1 - p))
            self.forest.append(tree)
            logit += tree[2][leaf]
        del self._yes
        return self

    def _grow(self, cut: np.ndarray, grad: np.ndarray, hess: np.ndarray):
        """Yes-or-no features are summed by one matrix product a level, the others by histograms."""
        inner = 2**self.depth - 1
        feature, threshold = np.zeros(inner, np.int64), np.full(inner, self.bins, np.int64)  # all go left
        at, rows = np.zeros(len(cut), np.int64), np.arange(len(cut))
        weights = np.stack([grad, hess], 1).astype(np.float32)
        for level in range(self.depth):
            nodes, first = 2**level, 2**level - 1
            best = np.full(nodes, 1e-6)
            here = at - first
            whole = np.stack([np.bincount(here, w, nodes) for w in (grad, hess)])

            def offer(f: np.ndarray, cuts: np.ndarray, g: np.ndarray, h: np.ndarray) -> None:
                """Takes the best of the splits (nodes, splits) whose left sides sum to g and h."""
                gt, ht = whole[0][:, None], whole[1][:, None]
                gain = g**2 / (h + self.shrink) + (gt - g) ** 2 / (np.maximum(ht - h, 0) + self.shrink) - gt**2 / (ht + self.shrink)
                top = gain.argmax(1)
                value = gain[np.arange(nodes), top]
                better = value > best
                best[better] = value[better]
                feature[first : first + nodes][better], threshold[first : first + nodes][better] = f[top[better]], cuts[top[better]]

            spread = np.zeros((len(cut), 2 * nodes), np.float32)
            spread[rows, here], spread[rows, here + nodes] = weights[:, 0], weights[:, 1]
            right = (self._yes.T @ spread).astype(np.float64).T
            offer(self._binary, np.zeros(len(self._binary), np.int64), whole[0][:, None] - right[:nodes], whole[1][:, None] - right[nodes:])
            bins = np.arange(self.bins + 1)
            for f in self._graded:
                key = here * (self.bins + 1) + cut[:, f]
                g, h = (np.bincount(key, w, nodes * (self.bins + 1)).reshape(nodes, -1).cumsum(1) for w in (grad, hess))
                offer(np.full(len(bins), f), bins, g, h)
            at = 2 * at + 1 + (cut[rows, feature[at]] > threshold[at])
        leaf = at - inner
        g, h = np.bincount(leaf, grad, inner + 1), np.bincount(leaf, hess, inner + 1)
        return (feature, threshold, self.rate * g / (h + self.shrink)), leaf

    def logits(self, x: np.ndarray) -> np.ndarray:
        cut, rows = self._cut(x), np.arange(len(x))
        out = np.full(len(x), self.base)
        for feature, threshold, value in self.forest:
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                at = 2 * at + 1 + (cut[rows, feature[at]] > threshold[at])
            out += value[at - len(feature)]
        return out
