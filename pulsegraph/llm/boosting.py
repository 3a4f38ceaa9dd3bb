"""Histogram gradient-boosted trees for two classes, and isotonic calibration; plain numpy on small matrices."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class Tree:
    """A complete binary tree by levels; a split of feature -1 sends everything left."""

    feature: np.ndarray
    cut: np.ndarray
    leaf: np.ndarray

    def values(self, bins: np.ndarray) -> np.ndarray:
        node = np.zeros(len(bins), np.int64)
        rows = np.arange(len(bins))
        for _ in range(int(np.log2(len(self.leaf)))):
            f = self.feature[node]
            right = (f >= 0) & (bins[rows, np.maximum(f, 0)] > self.cut[node])
            node = 2 * node + 1 + right
        return self.leaf[node - len(self.feature)]


@dataclass
class BoostedTrees:
    rounds: int = 60
    depth: int = 4
    rate: float = 0.15
    penalty: float = 1.0
    least_weight: float = 1.0
    max_bins: int = 48
    base: float = 0.0
    edges: list[np.ndarray] = field(default_factory=list)
    trees: list[Tree] = field(default_factory=list)

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, k], "left") for k, e in enumerate(self.edges)], axis=1)

    def fit(self, x: np.ndarray, y: np.ndarray) -> BoostedTrees:
        rate = (y.sum() + 0.5) / (len(y) + 1.0)
        self.base = float(np.log(rate / (1 - rate)))
        grid = np.linspace(0, 1, self.max_bins + 1)[1:-1]
        self.edges = [np.unique(np.concatenate([np.quantile(c, grid), np.quantile(c[c > 0], grid) if (c > 0).any() else []])) for c in x.T]
        bins = self.binned(x)
        raw = np.full(len(y), self.base)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-raw))
            tree = self._grow(bins, p - y, np.maximum(p * (1 - p), 1e-9))
            self.trees.append(tree)
            raw += tree.values(bins)
        return self

    def _grow(self, bins: np.ndarray, slope: np.ndarray, weight: np.ndarray) -> Tree:
        n, width = bins.shape
        wide = max(len(e) for e in self.edges) + 1
        flat = bins + np.arange(width) * wide
        inner = 2**self.depth - 1
        feature, cut = np.full(inner, -1), np.zeros(inner, np.int64)
        node = np.zeros(n, np.int64)
        for level in range(self.depth):
            first, many = 2**level - 1, 2**level
            where = ((node - first)[:, None] * (width * wide) + flat).ravel()
            sums = [np.bincount(where, np.repeat(v, width), many * width * wide).reshape(many, width, wide) for v in (slope, weight)]
            g, h = (s.cumsum(axis=2) for s in sums)
            total_g, total_h = g[:, :, -1:], h[:, :, -1:]
            score = lambda a, b: a * a / (b + self.penalty)
            gain = score(g, h) + score(total_g - g, total_h - h) - score(total_g, total_h)
            gain[(h < self.least_weight) | (total_h - h < self.least_weight)] = 0
            best = gain.reshape(many, -1)
            at = best.argmax(axis=1)
            good = best[np.arange(many), at] > 1e-6
            feature[first : first + many] = np.where(good, at // wide, -1)
            cut[first : first + many] = at % wide
            f = feature[node]
            right = (f >= 0) & (bins[np.arange(n), np.maximum(f, 0)] > cut[node])
            node = 2 * node + 1 + right
        leaves = 2**self.depth
        g, h = (np.bincount(node - inner, v, leaves) for v in (slope, weight))
        return Tree(feature, cut, -self.rate * g / (h + self.penalty))

    def raw(self, x: np.ndarray) -> np.ndarray:
        bins = self.binned(x)
        return self.base + sum((t.values(bins) for t in self.trees), np.zeros(len(x)))


def isotonic(scores: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool-adjacent-violators fit: knots and their non-decreasing values."""
    order = np.argsort(scores, kind="stable")
    xs, first = np.unique(scores[order], return_index=True)
    sums = np.add.reduceat(y[order].astype(float), first)
    counts = np.diff(np.append(first, len(order))).astype(float)
    blocks: list[list[float]] = []
    for x, s, c in zip(xs, sums, counts, strict=True):
        blocks.append([x, x, s, c])
        while len(blocks) > 1 and blocks[-2][2] * blocks[-1][3] >= blocks[-1][2] * blocks[-2][3]:
            _, high, s2, c2 = blocks.pop()
            blocks[-1] = [blocks[-1][0], high, blocks[-1][2] + s2, blocks[-1][3] + c2]
    knots = np.array([v for b in blocks for v in b[:2]])
    values = np.array([(b[2] + 0.02) / (b[3] + 0.04) for b in blocks for _ in range(2)])
    return knots, np.maximum.accumulate(values)
