"""Histogram decision trees on a bounded sample, flattened into arrays."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Forest:
    """Complete binary trees: node n of a tree has the children 2n+1 and 2n+2; a row goes right above the threshold."""

    feature: np.ndarray
    threshold: np.ndarray
    leaf: np.ndarray
    base: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        """Base plus the sum of the leaves that each row reaches, all trees at once."""
        if not len(self.leaf):
            return np.full(len(x), self.base)
        n_trees, inner = self.feature.shape
        node = np.zeros((len(x), n_trees), np.int64)
        trees, rows = np.arange(n_trees)[None, :], np.arange(len(x))[:, None]
        for _ in range((inner + 1).bit_length() - 1):
            node = 2 * node + 1 + (x[rows, self.feature[trees, node]] > self.threshold[trees, node])
        return self.base + self.leaf[trees, node - inner].sum(1)

    def probability(self, x: np.ndarray, chunk: int = 4096) -> np.ndarray:
        parts = [1 / (1 + np.exp(-self.raw(x[i : i + chunk]))) for i in range(0, len(x), chunk)]
        return np.concatenate(parts) if parts else np.zeros(0)


def bin_edges(x: np.ndarray, bins: int) -> list[np.ndarray]:
    """Quantile cut points of each feature, at most ``bins - 1``."""
    return [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1], method="lower")) for c in x.T]


def grow(codes: np.ndarray, edges: list[np.ndarray], g: np.ndarray, h: np.ndarray, depth: int, bins: int, least: float, ridge: float, allowed: np.ndarray | None = None, rng: np.random.Generator | None = None):
    """One tree, level by level, from gradient and weight histograms; leaves are -G / (H + ridge)."""
    n, n_features = codes.shape
    inner = (1 << depth) - 1
    feature, threshold = np.zeros(inner, np.int64), np.full(inner, np.inf)
    node = np.zeros(n, np.int64)
    for level in range(depth):
        first, width = (1 << level) - 1, 1 << level
        best = np.full(width, 1e-9)
        at = node - first
        tried = range(n_features) if rng is None else rng.permutation(n_features)[: allowed]
        for f in tried:
            if not len(edges[f]):
                continue
            cell = at * bins + codes[:, f]
            gs = np.bincount(cell, g, width * bins).reshape(width, bins).cumsum(1)
            hs = np.bincount(cell, h, width * bins).reshape(width, bins).cumsum(1)
            gt, ht = gs[:, -1:], hs[:, -1:]
            gain = gs**2 / (hs + ridge) + (gt - gs) ** 2 / (ht - hs + ridge) - gt**2 / (ht + ridge)
            gain[(hs < least) | (ht - hs < least)] = -1
            gain = gain[:, : len(edges[f])]
            cut = gain.argmax(1)
            top = gain[np.arange(width), cut]
            better = top > best
            best[better] = top[better]
            feature[first : first + width][better] = f
            threshold[first : first + width][better] = edges[f][cut[better]]
        cut_code = np.full(inner, bins)
        for i in range(first, first + width):
            if np.isfinite(threshold[i]):
                cut_code[i] = np.searchsorted(edges[feature[i]], threshold[i])
        node = 2 * node + 1 + (codes[np.arange(n), feature[node]] > cut_code[node])
    leaves = np.bincount(node - inner, g, inner + 1), np.bincount(node - inner, h, inner + 1)
    return feature, threshold, -leaves[0] / (leaves[1] + ridge), node - inner


def encode(x: np.ndarray, edges: list[np.ndarray]) -> np.ndarray:
    return np.stack([np.searchsorted(e, c, side="left") for e, c in zip(edges, x.T)], axis=1)


def boost(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 5, rate: float = 0.15, bins: int = 64, least: float = 2.0, ridge: float = 1.0) -> Forest:
    """Gradient boosting of the logistic loss. No rows: probability 0.5 for all; one class: almost that class."""
    if not len(x):
        return Forest(np.zeros((0, 1), np.int64), np.zeros((0, 1)), np.zeros((0, 2)), 0.0)
    p = (y.sum() + 0.5) / (len(y) + 1)
    base = float(np.log(p / (1 - p)))
    edges = bin_edges(x, bins)
    codes, score, grown = encode(x, edges), np.full(len(x), base), []
    for _ in range(trees):
        q = 1 / (1 + np.exp(-score))
        feature, threshold, leaf, at = grow(codes, edges, q - y, np.maximum(q * (1 - q), 1e-6), depth, bins, least * 1e-2, ridge)
        score += rate * leaf[at]
        grown.append((feature, threshold, rate * leaf))
    return Forest(*(np.stack(c) for c in zip(*grown)), base)


def bag(x: np.ndarray, y: np.ndarray, trees: int = 25, depth: int = 5, bins: int = 32, seed: int = 7) -> Forest:
    """Random forest: bootstrap weights, some features per level; leaves are shares of class 1, divided by the number of trees."""
    rng = np.random.default_rng(seed)
    edges = bin_edges(x, bins)
    codes, grown = encode(x, edges), []
    some = max(2, int(np.ceil(np.sqrt(x.shape[1]))) + 1)
    for _ in range(trees):
        weight = np.bincount(rng.integers(0, len(x), len(x)), minlength=len(x)).astype(float)
        feature, threshold, leaf, _ = grow(codes, edges, -weight * y, weight, depth, bins, 2.0, 1e-3, some, rng)
        grown.append((feature, threshold, leaf / trees))
    return Forest(*(np.stack(c) for c in zip(*grown)), 0.0)
