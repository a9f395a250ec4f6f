"""Gradient boosting of small trees on weighted cells of small integers.

The caller groups its examples by feature values, so the trees are fitted on the distinct combinations with their counts of
positive and negative examples: a table whose size is bounded by the features' ranges, not by the rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Node:
    """A test ``feature <= at`` with two branches, or a leaf value."""

    value: float = 0.0
    feature: int = -1
    at: int = 0
    low: Node | None = None
    high: Node | None = None


@dataclass(frozen=True)
class Boosted:
    start: float
    trees: tuple[Node, ...]

    def margin(self, x: np.ndarray) -> np.ndarray:
        return self.start + sum((_apply(t, x) for t in self.trees), np.zeros(len(x)))


def _apply(node: Node, x: np.ndarray) -> np.ndarray:
    if node.feature < 0:
        return np.full(len(x), node.value)
    return np.where(x[:, node.feature] <= node.at, _apply(node.low, x), _apply(node.high, x))


def fit(x: np.ndarray, positive: np.ndarray, negative: np.ndarray, trees: int = 24, depth: int = 3, rate: float = 0.3, ridge: float = 1.0) -> Boosted:
    """Second-order boosting of the logistic loss; x holds one row of small integers per cell."""
    weight = positive + negative
    if not len(x) or not weight.sum():
        return Boosted(0.0, ())
    rate0 = (positive.sum() + 0.5) / (weight.sum() + 1.0)
    start = float(np.log(rate0 / (1 - rate0)))
    margin, out = np.full(len(x), start), []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        tree = _grow(x, positive - weight * p, np.maximum(weight * p * (1 - p), 1e-12), depth, rate, ridge)
        out.append(tree)
        margin = margin + _apply(tree, x)
    return Boosted(start, tuple(out))


def _grow(x: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int, rate: float, ridge: float) -> Node:
    leaf = Node(value=float(rate * g.sum() / (h.sum() + ridge)))
    if not depth or len(x) < 2:
        return leaf
    whole, best, split = g.sum() ** 2 / (h.sum() + ridge), 1e-9, None
    for f in range(x.shape[1]):
        values, where = np.unique(x[:, f], return_inverse=True)
        a, b = np.cumsum(np.bincount(where, g))[:-1], np.cumsum(np.bincount(where, h))[:-1]
        if not len(a):
            continue
        gain = a**2 / (b + ridge) + (g.sum() - a) ** 2 / (h.sum() - b + ridge) - whole
        k = int(gain.argmax())
        if gain[k] > best:
            best, split = gain[k], (f, int(values[k]))
    if split is None:
        return leaf
    low = x[:, split[0]] <= split[1]
    return Node(0.0, *split, _grow(x[low], g[low], h[low], depth - 1, rate, ridge), _grow(x[~low], g[~low], h[~low], depth - 1, rate, ridge))


def threshold(score: np.ndarray, positive: np.ndarray, negative: np.ndarray, precision: float) -> float:
    """The least score above which the share of positives is at least ``precision`` at every higher cut; infinite if none."""
    order = np.argsort(-score, kind="stable")
    values, up, down = score[order], np.cumsum(positive[order]), np.cumsum(negative[order])
    last = np.append(values[1:] != values[:-1], True) if len(values) else np.array([], bool)
    good = np.flatnonzero(last & (up >= precision * (up + down)))
    return float(values[good[-1]]) if len(good) else float("inf")
