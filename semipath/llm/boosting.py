"""Gradient-boosted regression trees with logistic loss over binned features, in numpy."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Boosted:
    """Complete binary trees of one depth, stored as arrays: feature and cut of inner nodes, values of leaves."""

    depth: int
    base: float
    feature: np.ndarray  # trees x (2^depth - 1)
    cut: np.ndarray
    value: np.ndarray  # trees x 2^depth

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 4, rate: float = 0.3, bins: int = 32, l2: float = 1.0, least: float = 1.0) -> Boosted:
        edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(x.shape[1])]
        binned = np.stack([np.searchsorted(e, x[:, f], side="left") for f, e in enumerate(edges)], axis=1)
        share = float(np.clip(y.mean(), 1e-6, 1 - 1e-6)) if len(y) else 0.5
        base = float(np.log(share / (1 - share)))
        margin = np.full(len(y), base)
        feature, cut, value = np.zeros((trees, 2**depth - 1), np.int64), np.full((trees, 2**depth - 1), np.inf), np.zeros((trees, 2**depth))
        for t in range(trees):
            p = 1 / (1 + np.exp(-margin))
            g, h = p - y, p * (1 - p)
            at = np.zeros(len(y), np.int64)  # node within its level
            for level in range(depth):
                n, first = 2**level, 2**level - 1
                best = np.full(n, 1e-9)
                pick, to = np.zeros(n, np.int64), np.full(n, bins)
                for f, e in enumerate(edges):
                    if not len(e):
                        continue
                    key = at * bins + binned[:, f]
                    gs, hs = (np.bincount(key, w, n * bins).reshape(n, bins).cumsum(axis=1) for w in (g, h))
                    gl, hl, ga, ha = gs[:, :-1], hs[:, :-1], gs[:, -1:], hs[:, -1:]
                    gain = gl**2 / (hl + l2) + (ga - gl) ** 2 / (ha - hl + l2) - ga**2 / (ha + l2)
                    gain = np.where((hl >= least) & (ha - hl >= least), gain, 0)
                    k = gain.argmax(axis=1)
                    top = gain[np.arange(n), k]
                    better = top > best
                    best[better], pick[better], to[better] = top[better], f, k[better]
                for k in range(n):
                    feature[t, first + k] = pick[k]
                    cut[t, first + k] = edges[pick[k]][to[k]] if to[k] < len(edges[pick[k]]) else np.inf
                at = 2 * at + (binned[np.arange(len(y)), pick[at]] > to[at])
            gs, hs = np.bincount(at, g, 2**depth), np.bincount(at, h, 2**depth)
            value[t] = -rate * gs / (hs + l2)
            margin += value[t][at]
        return cls(depth, base, feature, cut, value)

    def probability(self, x: np.ndarray) -> np.ndarray:
        margin, rows = np.full(len(x), self.base), np.arange(len(x))
        for t in range(len(self.value)):
            at = np.zeros(len(x), np.int64)
            for level in range(self.depth):
                node = 2**level - 1 + at
                at = 2 * at + (x[rows, self.feature[t, node]] > self.cut[t, node])
            margin += self.value[t][at]
        return 1 / (1 + np.exp(-margin))
