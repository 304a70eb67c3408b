"""Small gradient-boosted trees over binned features, and isotonic calibration, in numpy."""

from __future__ import annotations

import numpy as np


class Trees:
    """Logistic loss, trees of fixed depth grown level by level on histograms."""

    def __init__(self, rounds: int = 80, depth: int = 3, rate: float = 0.15, bins: int = 32, least: int = 8, ridge: float = 1.0):
        self.rounds, self.depth, self.rate, self.bins, self.least, self.ridge = rounds, depth, rate, bins, least, ridge
        self.trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        self.base = 0.0
        self.edges: list[np.ndarray] = []

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, k], side="left") for k, e in enumerate(self.edges)], axis=1)

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        self.edges = [np.unique(np.quantile(x[:, k], np.linspace(0, 1, self.bins + 1)[1:-1])) if len(x) else np.zeros(0) for k in range(x.shape[1])]
        share = np.clip(y.mean() if len(y) else 0.0, 1e-3, 1 - 1e-3)
        self.base = float(np.log(share / (1 - share)))
        if len(np.unique(y)) < 2:
            return self
        b = self._binned(x)
        margin = np.full(len(y), self.base)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-margin))
            tree = self._grow(b, p - y, p * (1 - p))
            self.trees.append(tree)
            margin += self._leaf_values(tree, b)
        return self

    def _grow(self, b: np.ndarray, g: np.ndarray, h: np.ndarray):
        inner = (1 << self.depth) - 1
        feature, cut = np.zeros(inner, np.int64), np.full(inner, self.bins, np.int64)
        node = np.zeros(len(g), np.int64)
        for level in range(self.depth):
            first, width = (1 << level) - 1, 1 << level
            local = node - first
            best = np.full(width, 1e-6)
            size = self.bins + 1
            for k in range(b.shape[1]):
                key = local * size + b[:, k]
                fold = lambda w: np.cumsum(np.bincount(key, w, width * size).reshape(width, size), axis=1)
                G, H, N = fold(g), fold(h), fold(np.ones(len(g)))
                gain = G**2 / (H + self.ridge) + (G[:, -1:] - G) ** 2 / (H[:, -1:] - H + self.ridge) - G[:, -1:] ** 2 / (H[:, -1:] + self.ridge)
                gain[(N < self.least) | (N[:, -1:] - N < self.least)] = 0
                at = gain.argmax(axis=1)
                top = gain[np.arange(width), at]
                better = top > best
                best[better] = top[better]
                feature[first : first + width][better], cut[first : first + width][better] = k, at[better]
            node = 2 * node + 1 + (b[np.arange(len(g)), feature[node]] > cut[node])
        leaf = node - inner
        leaves = 1 << self.depth
        value = -np.bincount(leaf, g, leaves) / (np.bincount(leaf, h, leaves) + self.ridge)
        return feature, cut, self.rate * value

    def _leaf_values(self, tree, b: np.ndarray) -> np.ndarray:
        feature, cut, value = tree
        node = np.zeros(len(b), np.int64)
        rows = np.arange(len(b))
        for _ in range(self.depth):
            node = 2 * node + 1 + (b[rows, feature[node]] > cut[node])
        return value[node - ((1 << self.depth) - 1)]

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        if self.trees and len(x):
            b = self._binned(x)
            for tree in self.trees:
                out += self._leaf_values(tree, b)
        return out


class Isotonic:
    """Non-decreasing map from margins to shares, by pooling neighbours that go down; linear between the pools' centres."""

    def fit(self, margin: np.ndarray, y: np.ndarray) -> Isotonic:
        pools: list[list[float]] = []
        for m, v in sorted(zip(margin.tolist(), y.tolist())):
            pools.append([v, 1.0, m])
            while len(pools) > 1 and pools[-2][0] / pools[-2][1] >= pools[-1][0] / pools[-1][1]:
                v2, n2, m2 = pools.pop()
                pools[-1] = [pools[-1][0] + v2, pools[-1][1] + n2, pools[-1][2] + m2]
        self.at = np.array([p[2] / p[1] for p in pools])
        self.share = np.array([p[0] / p[1] for p in pools])
        return self

    def __call__(self, margin: np.ndarray) -> np.ndarray:
        return np.interp(margin, self.at, self.share) if len(self.at) else 1 / (1 + np.exp(-margin))
