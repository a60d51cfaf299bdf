"""Gradient-boosted trees on binned dense features, and isotonic calibration; numpy, for bounded samples."""

from __future__ import annotations

import numpy as np


class BoostedTrees:
    """Logistic loss, Newton leaves, trees grown level by level on quantile bins."""

    def __init__(self, rounds: int = 80, depth: int = 3, rate: float = 0.15, bins: int = 48, l2: float = 2.0, least: float = 2.0):
        self.rounds, self.depth, self.rate, self.bins, self.l2, self.least = rounds, depth, rate, bins, l2, least
        self.edges: list[np.ndarray] = []
        self.trees: list[tuple] = []
        self.base = 0.0

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], "left") for j, e in enumerate(self.edges)], 1)

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        shares = np.linspace(0, 1, self.bins + 1)[1:-1]
        self.edges = [np.unique(np.concatenate([np.quantile(c, shares), np.quantile(c[c > 0], shares) if (c > 0).any() else c[:0]])) for c in x.T]
        b = self._binned(x)
        width = max(len(e) for e in self.edges) + 1
        p = min(max(y.mean(), 1e-6), 1 - 1e-6)
        self.base = float(np.log(p / (1 - p)))
        raw = np.full(len(y), self.base)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-raw))
            tree = self._grow(b, y - p, p * (1 - p), width)
            self.trees.append(tree)
            raw += self._leaf_values(tree, b)
        return self

    def _grow(self, b: np.ndarray, g: np.ndarray, h: np.ndarray, width: int) -> tuple:
        n, features = b.shape
        size = (1 << self.depth) - 1
        feature, cut = np.zeros(size, np.int64), np.full(size, width, np.int64)
        node = np.zeros(n, np.int64)
        for level in range(self.depth):
            first, count = (1 << level) - 1, 1 << level
            best = np.full(count, 1e-9)
            local = node - first
            for j in range(features):
                at = local * width + b[:, j]
                gs = np.bincount(at, g, count * width).reshape(count, width).cumsum(1)
                hs = np.bincount(at, h, count * width).reshape(count, width).cumsum(1)
                gl, hl, gt, ht = gs[:, :-1], hs[:, :-1], gs[:, -1:], hs[:, -1:]
                gain = gl**2 / (hl + self.l2) + (gt - gl) ** 2 / (ht - hl + self.l2) - gt**2 / (ht + self.l2)
                gain[(hl < self.least) | (ht - hl < self.least)] = -1
                top = gain.argmax(1)
                value = gain[np.arange(count), top]
                better = value > best
                best[better] = value[better]
                feature[first : first + count][better] = j
                cut[first : first + count][better] = top[better]
            node = 2 * node + 1 + (b[np.arange(n), feature[node]] > cut[node])
        leaf = node - size
        gs, hs = np.bincount(leaf, g, size + 1), np.bincount(leaf, h, size + 1)
        return feature, cut, self.rate * gs / (hs + self.l2)

    def _leaf_values(self, tree: tuple, b: np.ndarray) -> np.ndarray:
        feature, cut, value = tree
        node, rows = np.zeros(len(b), np.int64), np.arange(len(b))
        for _ in range(self.depth):
            node = 2 * node + 1 + (b[rows, feature[node]] > cut[node])
        return value[node - len(feature)]

    def raw(self, x: np.ndarray) -> np.ndarray:
        b = self._binned(x)
        out = np.full(len(x), self.base)
        for tree in self.trees:
            out += self._leaf_values(tree, b)
        return out


class Isotonic:
    """Pool adjacent violators, then straight lines between the middles of the pools."""

    def fit(self, score: np.ndarray, y: np.ndarray) -> Isotonic:
        at, inverse = np.unique(score, return_inverse=True)
        weight = np.bincount(inverse).astype(float)
        mean = np.bincount(inverse, y) / weight
        pools: list[list[float]] = []  # mean, weight, sum of score * weight
        for s, w, m in zip(at, weight, mean, strict=True):
            pools.append([m, w, s * w])
            while len(pools) > 1 and pools[-2][0] >= pools[-1][0]:
                m2, w2, s2 = pools.pop()
                m1, w1, s1 = pools.pop()
                pools.append([(m1 * w1 + m2 * w2) / (w1 + w2), w1 + w2, s1 + s2])
        self.x = np.array([p[2] / p[1] for p in pools])
        self.y = np.clip(np.array([p[0] for p in pools]), 0, 1)
        return self

    def of(self, score: np.ndarray) -> np.ndarray:
        return np.interp(score, self.x, self.y)
