"""Gradient-boosted trees for two classes on numpy histograms: small, deterministic, without other libraries."""

from __future__ import annotations

import numpy as np


class Boosted:
    """Log-odds as a sum of complete trees of `depth` tests on binned features."""

    def __init__(self, trees: int = 40, depth: int = 4, rate: float = 0.25, bins: int = 32, ridge: float = 1.0):
        self.trees, self.depth, self.rate, self.bins, self.ridge = trees, depth, rate, bins, ridge
        self.base, self.feature, self.limit, self.value = 0.0, np.zeros((0, 0), int), np.zeros((0, 0)), np.zeros((0, 0))

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        n, d = x.shape
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins + 1)[1:-1])) for j in range(d)]
        code = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], axis=1)  # code <= k iff x <= edges[k]
        self.base = float(np.log((y.sum() + 1) / (n - y.sum() + 1)))
        score, inner = np.full(n, self.base), 2**self.depth - 1
        features, limits, values = [], [], []
        for _ in range(self.trees):
            p = 1 / (1 + np.exp(-score))
            g, h = y - p, p * (1 - p)
            feature, limit, node = np.zeros(inner, int), np.full(inner, np.inf), np.zeros(n, int)
            for level in range(self.depth):
                first, many = 2**level - 1, 2**level
                best = np.full(many, 1e-6)
                total_g, total_h = (np.bincount(node - first, w, many) for w in (g, h))
                for j in range(d):
                    if not len(edges[j]):
                        continue
                    m = len(edges[j]) + 1
                    at = (node - first) * m + code[:, j]
                    left_g, left_h = (np.cumsum(np.bincount(at, w, many * m).reshape(many, m), axis=1)[:, :-1] for w in (g, h))
                    right_g, right_h = total_g[:, None] - left_g, total_h[:, None] - left_h
                    gain = left_g**2 / (left_h + self.ridge) + right_g**2 / (right_h + self.ridge) - (total_g**2 / (total_h + self.ridge))[:, None]
                    k = gain.argmax(axis=1)
                    better = gain[np.arange(many), k] > best
                    best = np.where(better, gain[np.arange(many), k], best)
                    feature[first : first + many][better] = j
                    limit[first : first + many][better] = edges[j][k[better]]
                node = 2 * node + 1 + (x[np.arange(n), feature[node]] > limit[node])
            leaf = node - inner
            value = self.rate * np.bincount(leaf, g, inner + 1) / (np.bincount(leaf, h, inner + 1) + self.ridge)
            score = score + value[leaf]
            features.append(feature), limits.append(limit), values.append(value)
        self.feature, self.limit, self.value = np.array(features), np.array(limits), np.array(values)
        return self

    def log_odds(self, x: np.ndarray) -> np.ndarray:
        out, row = np.full(len(x), self.base), np.arange(len(x))
        for feature, limit, value in zip(self.feature, self.limit, self.value, strict=True):
            node = np.zeros(len(x), int)
            for _ in range(self.depth):
                node = 2 * node + 1 + (x[row, feature[node]] > limit[node])
            out += value[node - len(feature)]
        return out
