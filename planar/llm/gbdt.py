"""Gradient-boosted trees on binned features in numpy: level-wise trees, logistic loss."""

from __future__ import annotations

import numpy as np


class BoostedTrees:
    def __init__(self, trees: int = 40, depth: int = 4, rate: float = 0.25, bins: int = 32, ridge: float = 1.0, least: int = 8):
        self.trees, self.depth, self.rate, self.bins, self.ridge, self.least = trees, depth, rate, bins, ridge, least

    def _bin(self, x: np.ndarray) -> np.ndarray:
        out = np.empty(x.shape, np.uint8)
        for j, edges in enumerate(self.edges):
            out[:, j] = np.searchsorted(edges, x[:, j], side="right")
        return out

    def _edges(self, values: np.ndarray, column: np.ndarray) -> np.ndarray:
        """Between all values if they are few, else at quantiles: rare flags need a cut of their own."""
        if len(values) <= self.bins:
            return (values[1:] + values[:-1]) / 2
        return np.unique(np.quantile(column, np.linspace(0, 1, self.bins + 1)[1:-1]))

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        self.edges = [self._edges(np.unique(x[:, j]), x[:, j]) for j in range(x.shape[1])]
        binned = self._bin(x).astype(np.int64)
        n, width = binned.shape
        mean = min(1 - 1e-6, max(1e-6, float(y.mean())))
        self.start = float(np.log(mean / (1 - mean)))
        self.built: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        score = np.full(n, self.start)
        cells = binned + np.arange(width) * self.bins
        for _ in range(self.trees):
            p = 1 / (1 + np.exp(-score))
            grad, hess = p - y, p * (1 - p)
            feature = np.zeros(2**self.depth - 1, np.int64)
            cut = np.full(2**self.depth - 1, self.bins, np.int64)  # a cut at the end sends all to the left
            node = np.zeros(n, np.int64)
            for level in range(self.depth):
                first, many = 2**level - 1, 2**level
                at = ((node - first)[:, None] * width * self.bins + cells).ravel()
                size = many * width * self.bins
                sums = [np.bincount(at, np.repeat(v, width), size).reshape(many, width, self.bins).cumsum(axis=2) for v in (grad, hess, np.ones(n))]
                (g, h, c), (gt, ht, ct) = sums, [s[:, :1, -1:] for s in sums]
                gain = g * g / (h + self.ridge) + (gt - g) ** 2 / (ht - h + self.ridge) - gt * gt / (ht + self.ridge)
                gain[(c < self.least) | (ct - c < self.least)] = 0
                best = gain.reshape(many, -1).argmax(axis=1)
                good = gain.reshape(many, -1)[np.arange(many), best] > 1e-6
                feature[first : first + many] = best // self.bins
                cut[first : first + many] = np.where(good, best % self.bins, self.bins)
                node = 2 * node + 1 + (binned[np.arange(n), feature[node]] > cut[node])
            leaf = node - (2**self.depth - 1)
            value = -self.rate * np.bincount(leaf, grad, 2**self.depth) / (np.bincount(leaf, hess, 2**self.depth) + self.ridge)
            score += value[leaf]
            self.built.append((feature, cut, value))
        return self

    def margin(self, x: np.ndarray) -> np.ndarray:
        """Log odds of label 1."""
        binned = self._bin(x)
        rows = np.arange(len(x))
        score = np.full(len(x), self.start)
        for feature, cut, value in self.built:
            node = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                node = 2 * node + 1 + (binned[rows, feature[node]] > cut[node])
            score += value[node - (2**self.depth - 1)]
        return score
