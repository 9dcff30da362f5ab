"""Gradient-boosted trees on binned features, from rows in memory or from sums over rows that lie elsewhere."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np


@dataclass
class Tree:
    feature: np.ndarray  # of each inner node of a complete tree, -1: all go left
    cut: np.ndarray
    value: np.ndarray  # of each leaf

    def leaves(self, x: np.ndarray) -> np.ndarray:
        return self.reached(x, int(np.log2(len(self.value)))) - (len(self.value) - 1)

    def reached(self, x: np.ndarray, level: int) -> np.ndarray:
        """The node of this level, of all counted from the root, that each row comes to."""
        at = np.zeros(len(x), dtype=np.int64)
        for _ in range(level):
            f = self.feature[at]
            right = (f >= 0) & (x[np.arange(len(x)), np.maximum(f, 0)] > self.cut[at])
            at = 2 * at + 1 + right
        return at


@dataclass
class Trees:
    base: float
    rate: float
    trees: list[Tree]

    def probability(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.base)
        for t in self.trees:
            z += self.rate * t.value[t.leaves(x)]
        return 1 / (1 + np.exp(-z))


def quantiles(c: np.ndarray, w: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The values below or at which these shares of the weight lie."""
    order = np.argsort(c, kind="stable")
    upto = np.cumsum(w[order])
    return c[order][np.minimum(np.searchsorted(upto, at * upto[-1]), len(c) - 1)]


#: Gradients are summed in steps of this size: sums are then exact, and the same in any order.
STEP = 2.0**-20


def cut_points(x: np.ndarray, bins: int = 16, weight: np.ndarray | None = None) -> list[np.ndarray]:
    """The values at which each feature may be split, the upper ends of its bins."""
    at = shares(bins)
    return [np.unique(np.quantile(c, at) if weight is None else quantiles(c, weight, at)) for c in x.T]


def shares(bins: int = 16) -> np.ndarray:
    return np.linspace(0, 1, bins + 1)[1:-1]


class Rows:
    """Some of the examples: what they add to the sums that trees are grown from."""

    def __init__(self, x: np.ndarray, cuts: list[np.ndarray], y: np.ndarray, weight: np.ndarray, bins: int = 16):
        self.x, self.y, self.weight, self.bins = x, y, weight, bins
        self.binned = [np.searchsorted(c, v, side="left").astype(np.uint8) for c, v in zip(cuts, x.T)]
        self.z, self.seen = np.zeros(len(y)), 0

    def sums(self, model: Trees, tree: Tree, level: int) -> np.ndarray:
        """Gradients and curvatures (2, feature, node of the level, bin) under the model's trees."""
        for t in model.trees[self.seen :]:
            self.z += model.rate * t.value[t.leaves(self.x)]
        self.seen = len(model.trees)
        p = 1 / (1 + np.exp(-(model.base + self.z)))
        g, h = (self.weight * (np.rint(v / STEP) * STEP) for v in (self.y - p, p * (1 - p)))
        node = tree.reached(self.x, level) - (2**level - 1)
        out = np.empty((2, len(self.binned), 2**level, self.bins))
        for j, b in enumerate(self.binned):
            cell = node * self.bins + b
            for i, v in enumerate((g, h)):
                out[i, j] = np.bincount(cell, v, out[i, j].size).reshape(2**level, self.bins)
        return out


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 40, depth: int = 3, rate: float = 0.3, bins: int = 16, penalty: float = 1.0, weight: np.ndarray | None = None) -> Trees:
    """Second-order boosting of the logistic loss; each level of a tree is grown over all its nodes at once. A row of ``weight`` n counts as n equal rows."""
    cuts, w = cut_points(x, bins, weight), np.ones(len(y)) if weight is None else weight
    return grown(Rows(x, cuts, y, w, bins).sums, cuts, float(np.average(y, weights=w)), rounds, depth, rate, penalty)


def grown(sums: Callable[[Trees, Tree, int], np.ndarray], cuts: list[np.ndarray], share: float, rounds: int = 40, depth: int = 3, rate: float = 0.3, penalty: float = 1.0) -> Trees:
    """Trees from the sums over all examples, wherever these lie; ``share`` of their weight is for.

    Of features that part the examples equally well the one least used so far is taken: no chance decides, and no single one speaks for all."""
    share = min(max(share, 1e-4), 1 - 1e-4)
    model = Trees(float(np.log(share / (1 - share))), rate, [])
    for _ in range(rounds):
        tree = Tree(np.full(2**depth - 1, -1), np.zeros(2**depth - 1), np.zeros(2**depth))
        for level in range(depth):
            used = np.concatenate([t.feature for t in [*model.trees, tree]])
            order = np.argsort(np.bincount(used[used >= 0], minlength=len(cuts)), kind="stable")
            below = _split(tree, cuts, order, *sums(model, tree, level).cumsum(axis=3), 2**level - 1, penalty)
        tree.value = below[0] / (below[1] + penalty)
        model.trees.append(tree)
    return model


def _split(tree: Tree, cuts: list[np.ndarray], order: np.ndarray, gs: np.ndarray, hs: np.ndarray, first: int, penalty: float) -> np.ndarray:
    """Choose the splits of one level, of equal ones that of the first feature in ``order``; returns the sums (2, node) of the level below."""
    nodes = first + 1
    best = np.full(nodes, 1e-6)
    every = np.array([gs[0, :, -1], hs[0, :, -1]])
    left = every.copy()
    for j in order:
        own = cuts[j]
        if not len(own):
            continue
        g, h, total_g, total_h = gs[j], hs[j], gs[j][:, -1:], hs[j][:, -1:]
        gain = g**2 / (h + penalty) + (total_g - g) ** 2 / (total_h - h + penalty) - total_g**2 / (total_h + penalty)
        gain = gain[:, : len(own)]
        k = gain.argmax(axis=1)
        top = gain[np.arange(nodes), k]
        better = np.flatnonzero(top > best)
        best[better] = top[better]
        tree.feature[first + better] = j
        tree.cut[first + better] = own[k[better]]
        left[:, better] = g[better, k[better]], h[better, k[better]]
    return np.stack([left, every - left], axis=2).reshape(2, -1)
