"""Histogram gradient-boosted trees for a binary label, in numpy.

Features are cut into quantile bins once; a tree grows level by level to a fixed depth from
histograms of gradients and curvatures. All trees are complete and live in flat arrays (feature and
threshold by node, value by leaf), so that a batch of rows descends all trees at once.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Forest:
    feature: np.ndarray  # (trees, 2**depth - 1)
    threshold: np.ndarray  # the same; rows above go right
    value: np.ndarray  # (trees, 2**depth)
    base: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        if not len(self.value):
            return np.full(len(x), self.base)
        trees, leaves = self.value.shape
        t = np.arange(trees)
        node = np.zeros((len(x), trees), np.int64)
        rows = np.arange(len(x))[:, None]
        for _ in range(leaves.bit_length() - 1):
            node = 2 * node + 1 + (x[rows, self.feature[t, node]] > self.threshold[t, node])
        return self.base + self.value[t, node - (leaves - 1)].sum(axis=1)

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 0.5 * (1 + np.tanh(0.5 * self.margin(x)))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 4, rate: float = 0.15, bins: int = 64, l2: float = 1.0, least: int = 8) -> Forest:
    """Boost ``trees`` complete trees on rows ``x`` with labels 0 or 1; one class only, or no row,
    gives the constant prior."""
    n, d = x.shape
    prior = (y.sum() + 0.5) / (n + 1)
    base = float(np.log(prior / (1 - prior)))
    nodes = 2**depth - 1
    if n == 0 or y.min() == y.max():
        return Forest(np.zeros((0, nodes), np.int64), np.zeros((0, nodes)), np.zeros((0, nodes + 1)), base)
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(d)]
    code = np.stack([np.searchsorted(c, x[:, j], "left") for j, c in enumerate(cuts)], axis=1)  # > cuts[b - 1]
    feature, threshold, value = np.zeros((trees, nodes), np.int64), np.full((trees, nodes), np.inf), np.zeros((trees, nodes + 1))
    f = np.full(n, base)
    flat = code + bins * np.arange(d)
    for t in range(trees):
        p = 0.5 * (1 + np.tanh(0.5 * f))
        g, h = y - p, np.maximum(p * (1 - p), 1e-6)
        node = np.zeros(n, np.int64)
        for level in range(depth):
            width, first = 2**level, 2**level - 1
            at = ((node - first)[:, None] * (d * bins) + flat).ravel()
            size = width * d * bins
            sums = [np.bincount(at, np.repeat(w, d), size).reshape(width, d, bins).cumsum(axis=2) for w in (g, h, np.ones(n))]
            gl, hl, cl = sums
            gt, ht, ct = gl[:, :, -1:], hl[:, :, -1:], cl[:, :, -1:]
            gain = gl**2 / (hl + l2) + (gt - gl) ** 2 / (ht - hl + l2) - gt**2 / (ht + l2)
            gain[(cl < least) | (ct - cl < least)] = -np.inf
            for k in range(width):
                best = int(gain[k].argmax())
                j, b = divmod(best, bins)
                if gain[k, j, b] > 1e-9 and b < len(cuts[j]):
                    feature[t, first + k], threshold[t, first + k] = j, cuts[j][b]
            node = 2 * node + 1 + (x[np.arange(n), feature[t, node]] > threshold[t, node])
        leaf = node - nodes
        gs, hs = np.bincount(leaf, g, nodes + 1), np.bincount(leaf, h, nodes + 1)
        value[t] = rate * gs / (hs + l2)
        f += value[t, leaf]
    return Forest(feature, threshold, value, base)
