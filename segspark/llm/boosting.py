"""Gradient-boosted trees over a bounded sample of rows, applied as plain column expressions."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Rows that may be used for fitting.
MOST_ROWS = 20_000


@dataclass
class Node:
    value: float = 0.0
    feature: int = -1
    cut: float = 0.0
    low: Node | None = None
    high: Node | None = None


class Trees:
    """Logistic boosting with second-order leaf values; missing values never occur in the features."""

    def __init__(self, names: list[str], rounds: int = 40, depth: int = 3, rate: float = 0.3, penalty: float = 1.0):
        self.names, self.rounds, self.depth, self.rate, self.penalty = names, rounds, depth, rate, penalty
        self.trees: list[Node] = []
        self.slope, self.shift = 1.0, 0.0

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        if len(x) > MOST_ROWS:
            raise ValueError(f"at most {MOST_ROWS} rows")
        margin = np.zeros(len(x))
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-margin))
            tree = self._grow(x, p - y, p * (1 - p), np.arange(len(x)), self.depth)
            self.trees.append(tree)
            margin += self._apply(tree, x)
        return self

    def _grow(self, x, g, h, rows, depth) -> Node:
        total_g, total_h = g[rows].sum(), h[rows].sum()
        node = Node(-self.rate * total_g / (total_h + self.penalty))
        if not depth or len(rows) < 10:
            return node
        best = 1e-6
        for j in range(x.shape[1]):
            v = x[rows, j]
            order = np.argsort(v, kind="stable")
            left_g, left_h, v = np.cumsum(g[rows][order]), np.cumsum(h[rows][order]), v[order]
            at = np.flatnonzero(v[1:] > v[:-1])
            if not len(at):
                continue
            a, b = left_g[at], left_h[at]
            gain = a**2 / (b + self.penalty) + (total_g - a) ** 2 / (total_h - b + self.penalty) - total_g**2 / (total_h + self.penalty)
            i = int(gain.argmax())
            if gain[i] > best:
                best, node.feature, node.cut = gain[i], j, float((v[at[i]] + v[at[i] + 1]) / 2)
        if node.feature >= 0:
            under = x[rows, node.feature] <= node.cut
            node.low, node.high = (self._grow(x, g, h, rows[m], depth - 1) for m in (under, ~under))
        return node

    def _apply(self, node: Node, x: np.ndarray) -> np.ndarray:
        if node.feature < 0:
            return np.full(len(x), node.value)
        return np.where(x[:, node.feature] <= node.cut, self._apply(node.low, x), self._apply(node.high, x))

    def margin(self, x: np.ndarray) -> np.ndarray:
        return sum((self._apply(t, x) for t in self.trees), np.zeros(len(x)))

    def calibrate(self, x: np.ndarray, y: np.ndarray) -> Trees:
        """Fit probability = sigmoid(slope * margin + shift) on rows apart from those of fit()."""
        m = self.margin(x)
        for _ in range(50):
            p = 1 / (1 + np.exp(-(self.slope * m + self.shift)))
            w = p * (1 - p)
            grad = np.array([((p - y) * m).sum() + 1e-2 * (self.slope - 1), (p - y).sum() + 1e-2 * self.shift])
            hess = np.array([[(w * m * m).sum() + 1e-2, (w * m).sum()], [(w * m).sum(), w.sum() + 1e-2]])
            step = np.clip(np.linalg.solve(hess, grad), -1, 1)
            self.slope, self.shift = self.slope - step[0], self.shift - step[1]
        return self

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-(self.slope * self.margin(x) + self.shift)))

    def column(self, features: dict[str, Column]) -> Column:
        """The same probability as a column expression."""
        columns = [features[n].cast("double") for n in self.names]

        def of(node: Node) -> Column:
            if node.feature < 0:
                return F.lit(node.value)
            return F.when(columns[node.feature] <= node.cut, of(node.low)).otherwise(of(node.high))

        total = F.lit(0.0)
        for tree in self.trees:
            total = total + of(tree)
        return 1 / (1 + F.exp(-(self.slope * total + self.shift)))


def least_threshold(p: np.ndarray, y: np.ndarray, precision: float) -> float:
    """The least probability from which on at least `precision` of the rows are true."""
    order = np.argsort(-p, kind="stable")
    share = np.cumsum(y[order]) / np.arange(1, len(y) + 1)
    last = np.r_[p[order][1:] < p[order][:-1], True]
    good = np.flatnonzero((share >= precision) & last)
    return float(p[order][good[-1]]) if len(good) else math.inf
