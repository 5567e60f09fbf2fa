"""Gradient-boosted regression trees for two classes on small dense feature tables, in numpy."""

from __future__ import annotations

import numpy as np


class Boosted:
    """Additive trees on the log-odds of a positive, fitted by Newton steps on quantile-binned features, then calibrated by a
    one-dimensional logistic fit on rows held back from the trees."""

    def __init__(self, rounds: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 24, ridge: float = 1.0):
        self.rounds, self.depth, self.rate, self.bins, self.ridge = rounds, depth, rate, bins, ridge
        self.trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        self.bias, self.scale, self.shift = 0.0, 1.0, 0.0

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        held = np.arange(len(y)) % 4 == 3
        a, b = x[~held], y[~held].astype(float)
        edges = [np.unique(np.quantile(a[:, f], np.linspace(0, 1, self.bins + 1)[1:-1])) for f in range(a.shape[1])]
        binned = np.stack([np.searchsorted(e, a[:, f], side="left") for f, e in enumerate(edges)], 1)
        rate = min(max(b.mean(), 1e-3), 1 - 1e-3)
        self.bias = float(np.log(rate / (1 - rate)))
        margin = np.full(len(b), self.bias)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-margin))
            margin += self.rate * self._tree(a, binned, edges, p - b, p * (1 - p))
        self._calibrate(self.margin(x[held]), y[held].astype(float))
        return self

    def _tree(self, a, binned, edges, grad, hess) -> np.ndarray:
        """One tree of full depth in heap order: split feature and value for inner nodes, a step for each leaf."""
        inner = 2**self.depth - 1
        feature, value = np.zeros(inner, np.int64), np.full(inner, np.inf)
        at = np.zeros(len(a), np.int64)
        for node in range(inner):
            rows = np.flatnonzero(at == node)
            if len(rows) >= 8:
                best = self._split(binned[rows], edges, grad[rows], hess[rows])
                if best:
                    feature[node], value[node] = best
            right = a[rows, feature[node]] > value[node]
            at[rows] = 2 * node + 1 + right
        leaf = at - inner
        g, h = np.bincount(leaf, grad, inner + 1), np.bincount(leaf, hess, inner + 1)
        step = -g / (h + self.ridge)
        self.trees.append((feature, value, step))
        return step[leaf]

    def _split(self, binned, edges, grad, hess):
        base, best = grad.sum() ** 2 / (hess.sum() + self.ridge), (1e-6, None)
        for f, e in enumerate(edges):
            if not len(e):
                continue
            g = np.cumsum(np.bincount(binned[:, f], grad, len(e) + 1))
            h = np.cumsum(np.bincount(binned[:, f], hess, len(e) + 1))
            gain = g[:-1] ** 2 / (h[:-1] + self.ridge) + (g[-1] - g[:-1]) ** 2 / (h[-1] - h[:-1] + self.ridge) - base
            k = int(np.argmax(gain))
            if gain[k] > best[0]:
                best = (float(gain[k]), (f, float(e[k])))
        return best[1]

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.bias)
        rows = np.arange(len(x))
        for feature, value, step in self.trees:
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                at = 2 * at + 1 + (x[rows, feature[at]] > value[at])
            out += self.rate * step[at - len(feature)]
        return out

    def _calibrate(self, margin: np.ndarray, y: np.ndarray) -> None:
        for _ in range(50):
            p = 1 / (1 + np.exp(-(self.scale * margin + self.shift)))
            g = np.array([((p - y) * margin).sum() + 0.1 * (self.scale - 1), (p - y).sum() + 0.1 * self.shift])
            w = p * (1 - p)
            hess = np.array([[(w * margin * margin).sum() + 0.1, (w * margin).sum()], [(w * margin).sum(), w.sum() + 0.1]])
            step = np.linalg.solve(hess, g)
            self.scale, self.shift = self.scale - step[0], self.shift - step[1]

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-(self.scale * self.margin(x) + self.shift)))
