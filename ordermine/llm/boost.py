"""Gradient-boosted trees for two classes, with calibrated probabilities, in numpy."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class Tree:
    """A complete binary tree: node k has children 2k+1 and 2k+2."""

    feature: np.ndarray
    bound: np.ndarray
    value: np.ndarray
    depth: int

    def leaf(self, x: np.ndarray) -> np.ndarray:
        at = np.zeros(len(x), np.int64)
        for _ in range(self.depth):
            right = x[np.arange(len(x)), self.feature[at]] > self.bound[at]
            at = 2 * at + 1 + right
        return self.value[at]


def _grow(x: np.ndarray, codes: np.ndarray, edges: list[np.ndarray], slope: np.ndarray, curve: np.ndarray, depth: int, rate: float) -> Tree:
    size = 2 ** (depth + 1) - 1
    tree = Tree(np.zeros(size, np.int64), np.full(size, np.inf), np.zeros(size), depth)
    at = np.zeros(len(x), np.int64)
    for node in range(2**depth - 1):
        own = np.flatnonzero(at == node)
        best = (1e-6, 0, np.inf)
        g, h = slope[own].sum(), curve[own].sum()
        for f, cuts in enumerate(edges):
            if not len(cuts) or len(own) < 8:
                continue
            gl = np.cumsum(np.bincount(codes[own, f], slope[own], len(cuts) + 1))[:-1]
            hl = np.cumsum(np.bincount(codes[own, f], curve[own], len(cuts) + 1))[:-1]
            gain = gl**2 / (hl + 1) + (g - gl) ** 2 / (h - hl + 1) - g**2 / (h + 1)
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (gain[k], f, cuts[k])
        _, tree.feature[node], tree.bound[node] = best
        right = x[own, tree.feature[node]] > tree.bound[node]
        at[own] = 2 * node + 1 + right
    for node in range(2**depth - 1, size):
        own = at == node
        tree.value[node] = -rate * slope[own].sum() / (curve[own].sum() + 1)
    return tree


@dataclass
class Boosted:
    """Sum of trees on the log-odds scale and a monotone map of its scores to probabilities."""

    base: float = 0.0
    trees: list[Tree] = field(default_factory=list)
    steps: np.ndarray = field(default_factory=lambda: np.array([0.0]))
    levels: np.ndarray = field(default_factory=lambda: np.array([0.5]))

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.base + sum((t.leaf(x) for t in self.trees), np.zeros(len(x)))

    def probability(self, x: np.ndarray) -> np.ndarray:
        return np.interp(self.raw(x), self.steps, self.levels)


def fit(x: np.ndarray, y: np.ndarray, rounds: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32) -> Boosted:
    """Logistic loss, second-order leaves, splits at quantiles."""
    p = np.clip(y.mean(), 1e-3, 1 - 1e-3)
    model = Boosted(base=float(np.log(p / (1 - p))))
    edges = []
    for c in x.T:
        values = np.unique(c)
        middle = (values[1:] + values[:-1]) / 2
        edges.append(middle if len(middle) < bins else np.unique(np.quantile(middle, np.linspace(0, 1, bins))))
    codes = np.stack([np.searchsorted(e, c, side="left") for e, c in zip(edges, x.T, strict=True)], axis=1)
    score = np.full(len(x), model.base)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-score))
        tree = _grow(x, codes, edges, p - y, p * (1 - p), depth, rate)
        score += tree.leaf(x)
        model.trees.append(tree)
    return model


def calibrate(model: Boosted, x: np.ndarray, y: np.ndarray) -> Boosted:
    """Isotonic regression of the labels on the scores of rows that were not fitted."""
    raw = model.raw(x)
    values, inverse = np.unique(raw, return_inverse=True)
    blocks: list[list[float]] = []  # mean, weight, last score
    for value, total, n in zip(values, np.bincount(inverse, y), np.bincount(inverse), strict=True):
        blocks.append([total / n, n, value])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            m, w, s = blocks.pop()
            blocks[-1] = [(blocks[-1][0] * blocks[-1][1] + m * w) / (blocks[-1][1] + w), blocks[-1][1] + w, s]
    # Laplace's correction keeps small blocks off zero and one.
    model.steps = np.array([b[2] for b in blocks])
    model.levels = np.array([(b[0] * b[1] + 0.5) / (b[1] + 1) for b in blocks])
    return model


def threshold(p: np.ndarray, y: np.ndarray, precision: float) -> float:
    """The least probability above which the held-out precision is reached; above one if none."""
    order = np.argsort(-p, kind="stable")
    right = np.cumsum(y[order]) / np.arange(1, len(y) + 1)
    last = np.r_[p[order][1:] != p[order][:-1], True] if len(y) else np.array([], bool)
    good = np.flatnonzero((right >= precision) & last)
    return float(p[order][good[-1]]) if len(good) else 1.1
