"""Gradient-boosted trees for a binary target, in numpy: logistic loss, binned features, Newton leaves."""

from __future__ import annotations

import numpy as np

BINS = 32


class Trees:
    """Complete binary trees of one depth, as arrays; a split sends values above its threshold right."""

    def __init__(self, trees: int = 60, depth: int = 4, rate: float = 0.2, least: int = 5):
        self.n, self.depth, self.rate, self.least = trees, depth, rate, least

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        rows, columns = x.shape
        edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS + 1)[1:-1])) for j in range(columns)]
        binned = np.stack([np.searchsorted(e, x[:, j], side="left") for j, e in enumerate(edges)], 1)
        inner, leaves = 2**self.depth - 1, 2**self.depth
        self.feature, self.limit = np.zeros((self.n, inner), dtype=np.int64), np.full((self.n, inner), np.inf)
        self.leaf, self.base = np.zeros((self.n, leaves)), float(np.log((y.sum() + 1) / (rows - y.sum() + 1)))
        score = np.full(rows, self.base)
        for t in range(self.n):
            p = 1 / (1 + np.exp(-score))
            grad, hess, at = y - p, p * (1 - p), np.zeros(rows, dtype=np.int64)
            for level in range(self.depth):
                for node in range(2**level - 1, 2 ** (level + 1) - 1):
                    own = np.flatnonzero(at == node)
                    if len(own) >= 2 * self.least:
                        self._split(t, node, own, binned, edges, grad, hess)
                right = x[np.arange(rows), self.feature[t, at]] > self.limit[t, at]
                at = 2 * at + 1 + right
            at -= inner
            g, h = np.bincount(at, grad, leaves), np.bincount(at, hess, leaves)
            self.leaf[t] = self.rate * g / (h + 1.0)
            score += self.leaf[t][at]
        return self

    def _split(self, t, node, own, binned, edges, grad, hess) -> None:
        best, g_all, h_all = 1e-6, grad[own].sum(), hess[own].sum()
        for j, e in enumerate(edges):
            if not len(e):
                continue
            b = binned[own, j]
            g, h, n = (np.cumsum(np.bincount(b, w, len(e) + 1))[:-1] for w in (grad[own], hess[own], None))
            gain = g**2 / (h + 1) + (g_all - g) ** 2 / (h_all - h + 1) - g_all**2 / (h_all + 1)
            gain[(n < self.least) | (len(own) - n < self.least)] = -1
            if gain.max() > best:
                best, k = gain.max(), int(gain.argmax())
                self.feature[t, node], self.limit[t, node] = j, e[k]

    def logit(self, x: np.ndarray) -> np.ndarray:
        """Log-odds; all trees go down a level at once."""
        rows, trees, inner = np.arange(len(x))[:, None], np.arange(self.n)[None, :], 2**self.depth - 1
        at = np.zeros((len(x), self.n), dtype=np.int64)
        for _ in range(self.depth):
            at = 2 * at + 1 + (x[rows, self.feature[trees, at]] > self.limit[trees, at])
        return self.base + self.leaf[trees, at - inner].sum(1)
