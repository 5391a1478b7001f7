"""Gradient-boosted trees with logistic loss, in NumPy: small models that are fitted on a bounded sample."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class Tree:
    feature: list[int] = field(default_factory=list)
    cut: list[float] = field(default_factory=list)
    left: list[int] = field(default_factory=list)
    right: list[int] = field(default_factory=list)
    value: list[float] = field(default_factory=list)

    def add(self, value: float) -> int:
        for column, x in ((self.feature, -1), (self.cut, 0.0), (self.left, -1), (self.right, -1), (self.value, value)):
            column.append(x)
        return len(self.value) - 1

    def predict(self, x: np.ndarray) -> np.ndarray:
        node = np.zeros(len(x), np.int64)
        feature, cut = np.array(self.feature), np.array(self.cut)
        left, right, value = np.array(self.left), np.array(self.right), np.array(self.value)
        while (inner := feature[node] >= 0).any():
            at = np.flatnonzero(inner)
            n = node[at]
            node[at] = np.where(x[at, feature[n]] <= cut[n], left[n], right[n])
        return value[node]


class Boosted:
    """Log-odds of class 1 as a base value plus a sum of trees."""

    def __init__(self, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, ridge: float = 1.0, least: float = 1.0) -> None:
        self.n, self.depth, self.rate, self.bins, self.ridge, self.least = trees, depth, rate, bins, ridge, least
        self.base, self.trees = 0.0, []

    def fit(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None) -> Boosted:
        w = np.ones(len(y)) if weight is None else weight
        share = np.clip((w * y).sum() / max(w.sum(), 1e-9), 1e-4, 1 - 1e-4)
        self.base = float(np.log(share / (1 - share)))
        cuts = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1])) for c in x.T]
        binned = np.stack([np.searchsorted(c, v) for c, v in zip(cuts, x.T, strict=True)], axis=1)
        score = np.full(len(y), self.base)
        for _ in range(self.n):
            p = 1 / (1 + np.exp(-score))
            grad, hess = w * (y - p), w * p * (1 - p)
            tree = Tree()
            self.grow(tree, tree.add(0.0), np.arange(len(y)), binned, cuts, grad, hess, self.depth)
            self.trees.append(tree)
            score += tree.predict(x)
        return self

    def grow(self, tree: Tree, node: int, rows: np.ndarray, binned, cuts, grad, hess, depth: int) -> None:
        g, h = grad[rows].sum(), hess[rows].sum()
        tree.value[node] = self.rate * float(g / (h + self.ridge))
        best = (1e-6, -1, -1)
        for f, c in enumerate(cuts if depth else []):
            if not len(c):
                continue
            gs = np.cumsum(np.bincount(binned[rows, f], grad[rows], len(c) + 1))[:-1]
            hs = np.cumsum(np.bincount(binned[rows, f], hess[rows], len(c) + 1))[:-1]
            gain = gs**2 / (hs + self.ridge) + (g - gs) ** 2 / (h - hs + self.ridge) - g**2 / (h + self.ridge)
            gain[(hs < self.least) | (h - hs < self.least)] = 0
            k = int(gain.argmax())
            best = max(best, (float(gain[k]), f, k))
        if best[1] >= 0:
            _, f, k = best
            goes = binned[rows, f] <= k
            tree.feature[node], tree.cut[node] = f, float(cuts[f][k])
            tree.left[node], tree.right[node] = tree.add(0.0), tree.add(0.0)
            self.grow(tree, tree.left[node], rows[goes], binned, cuts, grad, hess, depth - 1)
            self.grow(tree, tree.right[node], rows[~goes], binned, cuts, grad, hess, depth - 1)

    def log_odds(self, x: np.ndarray) -> np.ndarray:
        return self.base + sum((t.predict(x) for t in self.trees), np.zeros(len(x)))


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 30) -> np.ndarray:
    """Weights (the last is the constant) of a ridge logistic regression, by Newton steps."""
    x = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(x.shape[1])
    penalty = np.diag([ridge] * (x.shape[1] - 1) + [1e-6])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p))[:, None]) + penalty, x.T @ (y - p) - penalty @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w
