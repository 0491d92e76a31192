"""Histogram gradient-boosted trees for binary labels, in numpy; trees are complete and flattened into arrays."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Forest:
    """Trees of one depth, as heaps: feature and threshold of each inner node, value of each leaf."""

    feature: np.ndarray  # (trees, 2**depth - 1)
    threshold: np.ndarray
    value: np.ndarray  # (trees, 2**depth)
    base: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        rows = np.arange(len(x))
        inner = self.feature.shape[1]
        for f, t, v in zip(self.feature, self.threshold, self.value, strict=True):
            node = np.zeros(len(x), np.int64)
            while len(x) and node[0] < inner:
                node = 2 * node + 1 + (x[rows, f[node]] > t[node])
            out += v[node - inner]
        return out

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.raw(x), -40, 40)))


def train(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 64, least_weight: float = 4.0, ridge: float = 1.0, weight: np.ndarray | None = None) -> Forest:
    """Second-order boosting on the logistic loss; splits from histograms of at most `bins` quantile bins a feature."""
    n, d = x.shape
    weight = np.ones(n) if weight is None else weight
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(d)]
    binned = np.stack([np.searchsorted(c, x[:, j], "left") for j, c in enumerate(cuts)], axis=1)  # bin b: cuts[b-1] < x <= cuts[b]
    p0 = np.clip((weight * y).sum() / weight.sum(), 1e-4, 1 - 1e-4)
    base = float(np.log(p0 / (1 - p0)))
    inner, leaves = 2**depth - 1, 2**depth
    feature, threshold, value = np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf), np.zeros((trees, leaves))
    score = np.full(n, base)
    cells = binned + np.arange(d) * bins
    for k in range(trees):
        p = 1 / (1 + np.exp(-score))
        g, h = weight * (p - y), weight * p * (1 - p)
        node = np.zeros(n, np.int64)
        for level in range(depth):
            first, width = 2**level - 1, 2**level
            at = ((node - first)[:, None] * (d * bins) + cells).ravel()
            size = width * d * bins
            hist_g = np.bincount(at, np.repeat(g, d), size).reshape(width, d, bins).cumsum(axis=2)
            hist_h = np.bincount(at, np.repeat(h, d), size).reshape(width, d, bins).cumsum(axis=2)
            all_g, all_h = hist_g[:, :1, -1:], hist_h[:, :1, -1:]
            right_g, right_h = all_g - hist_g, all_h - hist_h
            gain = hist_g**2 / (hist_h + ridge) + right_g**2 / (right_h + ridge) - all_g**2 / (all_h + ridge)
            gain[(hist_h < least_weight * 0.1) | (right_h < least_weight * 0.1)] = -1
            best = gain.reshape(width, -1).argmax(axis=1)
            worth = gain.reshape(width, -1).max(axis=1) > 1e-6
            f, b = best // bins, best % bins
            for i in np.flatnonzero(worth):
                if b[i] < len(cuts[f[i]]):
                    feature[k, first + i], threshold[k, first + i] = f[i], cuts[f[i]][b[i]]
            node = 2 * node + 1 + (x[np.arange(n), feature[k][node]] > threshold[k][node])
        leaf = node - inner
        sum_g, sum_h = np.bincount(leaf, g, leaves), np.bincount(leaf, h, leaves)
        value[k] = -rate * sum_g / (sum_h + ridge)
        score += value[k][leaf]
    return Forest(feature, threshold, value, base)
