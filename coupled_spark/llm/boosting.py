"""Gradient-boosted trees over dense features and isotonic calibration, in numpy."""

from __future__ import annotations

import numpy as np


def isotonic(score: np.ndarray, label: np.ndarray, weight: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the rising step fit of labels on scores: pool neighbours until means rise."""
    weight = np.ones(len(score)) if weight is None else weight
    order = np.argsort(score, kind="stable")
    values, first = np.unique(score[order], return_index=True)
    total = np.add.reduceat((label * weight)[order], first)
    count = np.add.reduceat(weight[order], first)
    blocks: list[list[float]] = []  # sum, rows, lowest score, highest score
    for v, t, c in zip(values, total, count, strict=True):
        blocks.append([t, c, v, v])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            t2, c2, _, high = blocks.pop()
            blocks[-1][0] += t2
            blocks[-1][1] += c2
            blocks[-1][3] = high
    x = np.array([e for b in blocks for e in (b[2], b[3])])
    y = np.array([b[0] / b[1] for b in blocks for _ in (0, 1)])
    return x, y


class BoostedTrees:
    """Logistic boosting with histogram splits; every tree has ``2**depth`` leaves."""

    def __init__(self, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 48, ridge: float = 5.0):
        self.trees, self.depth, self.rate, self.bins, self.ridge = trees, depth, rate, bins, ridge
        self.edges: list[np.ndarray] = []
        self.grown: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        self.start = 0.0
        self.knots: tuple[np.ndarray, np.ndarray] = (np.array([0.0]), np.array([0.0]))

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)], axis=1)

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        self.edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.bins + 1)[1:-1])) for j in range(x.shape[1])]
        b, n_bins = self._binned(x), self.bins + 1
        rate = np.clip(y.mean(), 1e-4, 1 - 1e-4)
        self.start = float(np.log(rate / (1 - rate)))
        margin = np.full(len(y), self.start)
        for _ in range(self.trees):
            p = 1 / (1 + np.exp(-margin))
            g, h = y - p, p * (1 - p)
            feature, cut, leaf = [], [], np.zeros(len(y), dtype=np.int64)
            for level in range(self.depth):
                width = 1 << level
                best_gain, best_f, best_c = np.zeros(width), np.zeros(width, dtype=np.int64), np.full(width, n_bins)
                for j in range(x.shape[1]):
                    cell = leaf * n_bins + b[:, j]
                    left_g = np.bincount(cell, g, width * n_bins).reshape(width, n_bins).cumsum(axis=1)
                    left_h = np.bincount(cell, h, width * n_bins).reshape(width, n_bins).cumsum(axis=1)
                    all_g, all_h = left_g[:, -1:], left_h[:, -1:]
                    gain = left_g**2 / (left_h + self.ridge) + (all_g - left_g) ** 2 / (all_h - left_h + self.ridge) - all_g**2 / (all_h + self.ridge)
                    at = gain.argmax(axis=1)
                    top = gain[np.arange(width), at]
                    better = top > best_gain + 1e-9
                    best_gain[better], best_f[better], best_c[better] = top[better], j, at[better]
                feature.append(best_f)
                cut.append(best_c)
                leaf = 2 * leaf + (b[np.arange(len(y)), best_f[leaf]] > best_c[leaf])
            size = 1 << self.depth
            value = self.rate * np.bincount(leaf, g, size) / (np.bincount(leaf, h, size) + self.ridge)
            self.grown.append((np.concatenate(feature), np.concatenate(cut), value))
            margin += value[leaf]
        return self

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.start)
        if not self.grown or not len(x):
            return out
        b, rows = self._binned(x), np.arange(len(x))
        for feature, cut, value in self.grown:
            leaf = np.zeros(len(x), dtype=np.int64)
            for level in range(self.depth):
                node = (1 << level) - 1 + leaf
                leaf = 2 * leaf + (b[rows, feature[node]] > cut[node])
            out += value[leaf]
        return out

    def calibrate(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        self.knots = isotonic(self.margin(x), y)
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.interp(self.margin(x), *self.knots) if len(x) else np.zeros(0)
