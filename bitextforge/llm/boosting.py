"""Gradient-boosted trees for a few hundred integer features' worth of driver-side work: binned inputs, logistic loss."""

from __future__ import annotations

import numpy as np


class Boosted:
    """Depth-two trees on features binned to 0..``bins``-1; scores are calibrated on rows held out of the fit."""

    def __init__(self, rounds: int = 40, rate: float = 0.3, bins: int = 32, ridge: float = 1.0):
        self.rounds, self.rate, self.bins, self.ridge = rounds, rate, bins, ridge
        self.trees: list[tuple] = []
        self.base, self.platt = 0.0, (1.0, 0.0)

    def _best(self, x: np.ndarray, g: np.ndarray, h: np.ndarray) -> tuple[int, int]:
        best, at = -1.0, (0, self.bins)
        total_g, total_h = g.sum(), h.sum()
        for f in range(x.shape[1]):
            left_g = np.cumsum(np.bincount(x[:, f], g, self.bins))[:-1]
            left_h = np.cumsum(np.bincount(x[:, f], h, self.bins))[:-1]
            gain = left_g**2 / (left_h + self.ridge) + (total_g - left_g) ** 2 / (total_h - left_h + self.ridge)
            k = int(np.argmax(gain))
            if gain[k] > best + 1e-12:
                best, at = float(gain[k]), (f, k)
        return at

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        x = np.clip(x, 0, self.bins - 1).astype(np.int64)
        y = y.astype(float)
        p = min(max(y.mean() if len(y) else 0.0, 1e-3), 1 - 1e-3)
        self.base = float(np.log(p / (1 - p)))
        if not len(y) or y.min() == y.max():
            return self
        f = np.full(len(y), self.base)
        for _ in range(self.rounds):
            q = 1 / (1 + np.exp(-f))
            g, h = y - q, q * (1 - q)
            root = self._best(x, g, h)
            low = x[:, root[0]] <= root[1]
            tree = [root]
            for side in (low, ~low):
                s = self._best(x[side], g[side], h[side]) if side.any() else (0, self.bins)
                deep = side & (x[:, s[0]] <= s[1]), side & (x[:, s[0]] > s[1])
                tree.append((s, *(self.rate * g[m].sum() / (h[m].sum() + self.ridge) for m in deep)))
            self.trees.append(tuple(tree))
            f += self._tree(tree, x)
        return self

    @staticmethod
    def _tree(tree, x: np.ndarray) -> np.ndarray:
        (f, k), *sides = tree
        out = [np.where(x[:, s[0]] <= s[1], a, b) for s, a, b in sides]
        return np.where(x[:, f] <= k, out[0], out[1])

    def margin(self, x: np.ndarray) -> np.ndarray:
        x = np.clip(x, 0, self.bins - 1).astype(np.int64)
        f = np.full(len(x), self.base)
        for t in self.trees:
            f += self._tree(t, x)
        return f

    def calibrate(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        """Platt's two numbers by Newton steps on held-out rows."""
        if len(y) and 0 < y.mean() < 1:
            a, b, m = 1.0, 0.0, self.margin(x)
            d = np.stack([m, np.ones_like(m)], 1)
            for _ in range(25):
                q = 1 / (1 + np.exp(-np.clip(a * m + b, -30, 30)))
                grad = d.T @ (q - y) + np.array([1e-3 * (a - 1), 1e-3 * b])
                step = np.linalg.solve((d * (q * (1 - q))[:, None]).T @ d + 1e-3 * np.eye(2), grad)
                a, b = a - step[0], b - step[1]
            self.platt = (float(a), float(b))
        return self

    def score(self, x: np.ndarray) -> np.ndarray:
        a, b = self.platt
        return 1 / (1 + np.exp(-np.clip(a * self.margin(x) + b, -30, 30)))
