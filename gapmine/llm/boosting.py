"""Gradient-boosted regression trees on logistic loss, with binned features."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Boosted:
    """Complete trees of equal depth: split features and thresholds by heap order, values at the leaves."""

    base: float
    depth: int
    features: np.ndarray  # trees x inner nodes
    thresholds: np.ndarray
    values: np.ndarray  # trees x leaves

    def score(self, x: np.ndarray) -> np.ndarray:
        """Log odds of each row."""
        total, rows = np.full(len(x), self.base), np.arange(len(x))
        for features, thresholds, values in zip(self.features, self.thresholds, self.values):
            at = np.zeros(len(x), "int64")
            for _ in range(self.depth):
                at = 2 * at + 1 + (x[rows, features[at]] > thresholds[at])
            total += values[at - (2**self.depth - 1)]
        return total


def fit(x: np.ndarray, y: np.ndarray, *, trees: int = 40, depth: int = 4, rate: float = 0.25, bins: int = 24, least: float = 4.0, ridge: float = 1.0) -> Boosted:
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1], method="lower")) for f in range(x.shape[1])]
    binned = np.stack([np.searchsorted(e, x[:, f], side="left") for f, e in enumerate(edges)], axis=1)
    n, width = binned.shape
    share = min(max(y.mean(), 1e-3), 1 - 1e-3)
    base = float(np.log(share / (1 - share)))
    score, inner, leaves = np.full(n, base), 2**depth - 1, 2**depth
    all_features, all_thresholds, all_values = [], [], []
    offsets = np.arange(width) * bins
    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        gradient, weight = y - p, p * (1 - p)
        features, thresholds, at = np.zeros(inner, "int64"), np.full(inner, np.inf), np.zeros(n, "int64")
        for level in range(depth):
            first, many = 2**level - 1, 2**level
            cell = ((at - first)[:, None] * (width * bins) + offsets + binned).ravel()
            shape = (many, width, bins)
            g = np.bincount(cell, np.repeat(gradient, width), many * width * bins).reshape(shape).cumsum(axis=2)
            h = np.bincount(cell, np.repeat(weight, width), many * width * bins).reshape(shape).cumsum(axis=2)
            all_g, all_h = g[:, :, -1:], h[:, :, -1:]
            gain = g**2 / (h + ridge) + (all_g - g) ** 2 / (all_h - h + ridge) - all_g**2 / (all_h + ridge)
            gain[(h < least * 0.25) | (all_h - h < least * 0.25)] = 0
            best = gain.reshape(many, -1).argmax(axis=1)
            for k in range(many):
                f, b = divmod(int(best[k]), bins)
                if gain[k, f, b] > 1e-9 and b < len(edges[f]):
                    features[first + k], thresholds[first + k] = f, edges[f][b]
            at = 2 * at + 1 + (x[np.arange(n), features[at]] > thresholds[at])
        leaf = at - inner
        values = rate * np.bincount(leaf, gradient, leaves) / (np.bincount(leaf, weight, leaves) + ridge)
        score = score + values[leaf]
        all_features.append(features)
        all_thresholds.append(thresholds)
        all_values.append(values)
    return Boosted(base, depth, np.array(all_features), np.array(all_thresholds), np.array(all_values))
