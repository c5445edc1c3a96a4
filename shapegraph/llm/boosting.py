"""Histogram gradient-boosted trees for a binary label, flattened into arrays.

Training bins each feature by its quantiles, then grows every tree level by level from histograms of
gradients. A tree is a complete binary tree kept as arrays (feature, threshold, leaf value), so
scoring walks all rows down all trees with numpy gathers and no branching.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class TreeParams:
    trees: int = 120
    depth: int = 4
    bins: int = 64
    rate: float = 0.1
    ridge: float = 5.0
    min_child: float = 4.0


@dataclass(frozen=True)
class Forest:
    """``feature`` and ``threshold`` are (trees, 2**depth - 1), ``leaf`` is (trees, 2**depth); children of node k are 2k+1 and 2k+2."""

    feature: np.ndarray
    threshold: np.ndarray
    leaf: np.ndarray
    start: float

    def score(self, x: np.ndarray) -> np.ndarray:
        """The chance of label 1 for each row of ``x``."""
        depth = int(np.log2(self.leaf.shape[1]))
        total = np.full(len(x), self.start)
        rows = np.arange(len(x))
        for feature, threshold, leaf in zip(self.feature, self.threshold, self.leaf, strict=True):
            node = np.zeros(len(x), np.int64)
            for _ in range(depth):
                node = 2 * node + 1 + (x[rows, feature[node]] > threshold[node])
            total += leaf[node - (len(leaf) - 1)]
        return 1 / (1 + np.exp(-np.clip(total, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, params: TreeParams = TreeParams()) -> Forest:
    """Logistic loss, Newton leaves. With one class or no rows the forest returns the smoothed share of label 1."""
    n, width = x.shape
    share = (float(y.sum()) + 1) / (n + 2)
    start = float(np.log(share / (1 - share)))
    nodes, leaves = 2**params.depth - 1, 2**params.depth
    if n == 0 or y.min() == y.max():
        return Forest(np.zeros((0, nodes), np.int64), np.zeros((0, nodes)), np.zeros((0, leaves)), start)
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, params.bins + 1)[1:-1])) for j in range(width)]
    binned = np.stack([np.searchsorted(cuts[j], x[:, j], "left") for j in range(width)], 1)
    bins = params.bins
    flat = binned + np.arange(width) * bins
    features, thresholds, values = [], [], []
    total = np.full(n, start)
    for _ in range(params.trees):
        p = 1 / (1 + np.exp(-total))
        grad, hess = p - y, p * (1 - p)
        node = np.zeros(n, np.int64)
        feature, threshold = np.zeros(nodes, np.int64), np.full(nodes, np.inf)
        for level in range(params.depth):
            first, count = 2**level - 1, 2**level
            at = ((node - first)[:, None] * (width * bins) + flat).ravel()
            size = count * width * bins
            g = np.bincount(at, np.repeat(grad, width), size).reshape(count, width, bins).cumsum(2)
            h = np.bincount(at, np.repeat(hess, width), size).reshape(count, width, bins).cumsum(2)
            all_g, all_h = g[:, :1, -1:], h[:, :1, -1:]
            gain = g**2 / (h + params.ridge) + (all_g - g) ** 2 / (all_h - h + params.ridge) - all_g**2 / (all_h + params.ridge)
            gain[(h < params.min_child) | (all_h - h < params.min_child)] = 0
            best = gain.reshape(count, -1).argmax(1)
            for k in range(count):
                j, b = divmod(int(best[k]), bins)
                if gain[k, j, b] > 1e-6 and b < len(cuts[j]):
                    feature[first + k], threshold[first + k] = j, cuts[j][b]
            node = 2 * node + 1 + (x[np.arange(n), feature[node]] > threshold[node])
        leaf = node - nodes
        value = -params.rate * np.bincount(leaf, grad, leaves) / (np.bincount(leaf, hess, leaves) + params.ridge)
        total += value[leaf]
        features.append(feature)
        thresholds.append(threshold)
        values.append(value)
    return Forest(np.array(features), np.array(thresholds), np.array(values), start)
