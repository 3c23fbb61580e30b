"""Gradient-boosted trees for binary labels (logistic loss, second-order gains, histogram splits)."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Trees:
    """Complete trees of one depth as arrays: (tree, inner node) and (tree, leaf)."""

    feature: np.ndarray
    threshold: np.ndarray
    leaf: np.ndarray
    bias: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        out, flat, row = np.full(len(x), self.bias), x.ravel(), np.arange(len(x)) * x.shape[1]
        inner = self.feature.shape[1]
        for f, t, leaf in zip(self.feature, self.threshold, self.leaf):
            at = np.zeros(len(x), np.int64)
            while len(at) and at[0] < inner:  # all rows are on the same level
                at = 2 * at + 1 + (flat[row + f[at]] > t[at])
            out += leaf[at - inner]
        return out

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.raw(x)))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 4, rate: float = 0.25, bins: int = 32, ridge: float = 2.0, least: float = 1.0) -> Trees:
    """x: rows by features; y: 0 or 1."""
    n, m = x.shape
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(m)]
    binned = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)], axis=1)
    share = min(max(y.mean(), 1e-3), 1 - 1e-3)
    bias = float(np.log(share / (1 - share)))
    raw, inner = np.full(n, bias), (1 << depth) - 1
    features, thresholds, leaves = np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf), np.zeros((trees, 1 << depth))
    offsets = np.arange(m)[None, :] * bins
    for k in range(trees):
        p = 1 / (1 + np.exp(-raw))
        g, h = p - y, p * (1 - p)
        at = np.zeros(n, np.int64)
        for level in range(depth):
            first = (1 << level) - 1
            for node in range(first, 2 * first + 1):
                rows = np.flatnonzero(at == node)
                if not len(rows):
                    continue
                cell = (binned[rows] + offsets).ravel()
                sg = np.bincount(cell, np.repeat(g[rows], m), m * bins).reshape(m, bins).cumsum(1)
                sh = np.bincount(cell, np.repeat(h[rows], m), m * bins).reshape(m, bins).cumsum(1)
                tg, th = sg[:, -1:], sh[:, -1:]
                gain = sg**2 / (sh + ridge) + (tg - sg) ** 2 / (th - sh + ridge) - tg**2 / (th + ridge)
                gain[(sh < least) | (th - sh < least)] = -1
                j, b = divmod(int(gain.argmax()), bins)
                if gain[j, b] > 1e-6 and b < len(cuts[j]):
                    features[k, node], thresholds[k, node] = j, cuts[j][b]
            at = 2 * at + 1 + (x[np.arange(n), features[k, at]] > thresholds[k, at])
        leaf = at - inner
        sums = np.bincount(leaf, g, 1 << depth) / (np.bincount(leaf, h, 1 << depth) + ridge)
        leaves[k] = -rate * sums
        raw += leaves[k][leaf]
    return Trees(features, thresholds, leaves, bias)
