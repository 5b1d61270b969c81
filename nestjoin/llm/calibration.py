"""Isotonic calibration by pooling adjacent violators, on a bounded sample."""

from __future__ import annotations

import numpy as np


class Isotonic:
    """Non-decreasing map from raw scores to probabilities, linear between the pools; a trace of the raw order breaks ties."""

    def __init__(self, raw: np.ndarray, y: np.ndarray):
        order = np.argsort(raw, kind="stable")
        pools: list[list[float]] = []  # weight, sum of y, sum of raw
        for r, t in zip(raw[order].tolist(), y[order].tolist(), strict=True):
            pools.append([1.0, t, r])
            while len(pools) > 1 and pools[-2][1] * pools[-1][0] >= pools[-1][1] * pools[-2][0]:
                last = pools.pop()
                pools[-1] = [a + b for a, b in zip(pools[-1], last, strict=True)]
        self.x = np.array([p[2] / p[0] for p in pools]) if pools else np.zeros(1)
        self.p = np.array([(p[1] + 0.5) / (p[0] + 1) for p in pools]) if pools else np.full(1, 0.5)
        self.p = np.maximum.accumulate(self.p)

    def __call__(self, raw: np.ndarray) -> np.ndarray:
        trace = 1 / (1 + np.exp(-np.clip(raw - self.x.mean(), -30, 30)))
        return np.clip(0.995 * np.interp(raw, self.x, self.p) + 0.005 * trace, 0.0, 1.0)
