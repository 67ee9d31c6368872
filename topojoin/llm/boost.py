"""Small gradient-boosted trees for logistic loss, trained on bounded samples on the driver."""

from __future__ import annotations

import numpy as np

from .common import sigmoid

BINS = 24


class BoostedTrees:
    """Depth-limited trees over binned features with Newton leaves and Platt calibration."""

    def __init__(self, rounds: int = 60, depth: int = 3, rate: float = 0.25, l2: float = 1.0):
        self.rounds, self.depth, self.rate, self.l2 = rounds, depth, rate, l2
        self.trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        self.base, self.platt = 0.0, (1.0, 0.0)

    def fit(self, x: np.ndarray, y: np.ndarray) -> "BoostedTrees":
        p = min(max(y.mean(), 1e-3), 1 - 1e-3)
        self.base = float(np.log(p / (1 - p)))
        self.cuts = [np.unique(np.quantile(c, np.linspace(0, 1, BINS + 1)[1:-1])) for c in x.T]
        binned = np.stack([np.searchsorted(c, v, side="left") for c, v in zip(self.cuts, x.T)], 1)
        margin = np.full(len(y), self.base)
        for _ in range(self.rounds):
            q = sigmoid(margin)
            tree = self._grow(binned, q - y, np.maximum(q * (1 - q), 1e-6))
            self.trees.append(tree)
            margin += self.rate * self._walk(tree, x)
        return self

    def _grow(self, binned: np.ndarray, g: np.ndarray, h: np.ndarray):
        size = 2 ** (self.depth + 1) - 1
        feature, cut, value = np.full(size, -1), np.zeros(size), np.zeros(size)
        node = np.zeros(len(g), dtype=int)
        for at in range(size):
            rows = np.flatnonzero(node == at)
            if not len(rows):
                continue
            gs, hs = g[rows].sum(), h[rows].sum()
            value[at] = -gs / (hs + self.l2)
            if at >= size // 2 or len(rows) < 8:
                continue
            best = (1e-6, -1, 0)
            for f, cuts in enumerate(self.cuts):
                if not len(cuts):
                    continue
                gl = np.cumsum(np.bincount(binned[rows, f], g[rows], len(cuts) + 1))[:-1]
                hl = np.cumsum(np.bincount(binned[rows, f], h[rows], len(cuts) + 1))[:-1]
                gain = gl**2 / (hl + self.l2) + (gs - gl) ** 2 / (hs - hl + self.l2) - gs**2 / (hs + self.l2)
                k = int(gain.argmax())
                if gain[k] > best[0]:
                    best = (gain[k], f, k)
            if best[1] >= 0:
                feature[at], cut[at] = best[1], self.cuts[best[1]][best[2]]
                node[rows] = 2 * at + 1 + (binned[rows, best[1]] > best[2])
        return feature, cut, value

    def _walk(self, tree, x: np.ndarray) -> np.ndarray:
        feature, cut, value = tree
        node = np.zeros(len(x), dtype=int)
        for _ in range(self.depth):
            f = feature[node]
            go = f >= 0
            right = x[np.arange(len(x)), np.maximum(f, 0)] > cut[node]
            node = np.where(go, 2 * node + 1 + right, node)
        return value[node]

    def margin(self, x: np.ndarray) -> np.ndarray:
        return self.base + self.rate * sum((self._walk(t, x) for t in self.trees), np.zeros(len(x)))

    def calibrate(self, x: np.ndarray, y: np.ndarray) -> "BoostedTrees":
        """Fit slope and offset of the margin on rows that the trees have not seen."""
        m, a, b = self.margin(x), 1.0, 0.0
        for _ in range(30):
            p = sigmoid(a * m + b)
            w = np.maximum(p * (1 - p), 1e-6)
            grad = np.array([((p - y) * m).sum() + 0.1 * (a - 1), (p - y).sum()])
            hess = np.array([[(w * m * m).sum() + 0.1, (w * m).sum()], [(w * m).sum(), w.sum() + 1e-6]])
            step = np.linalg.solve(hess, grad)
            a, b = a - step[0], b - step[1]
            if np.abs(step).max() < 1e-8:
                break
        self.platt = (float(a), float(b))
        return self

    def probability(self, x: np.ndarray) -> np.ndarray:
        return sigmoid(self.platt[0] * self.margin(x) + self.platt[1])
