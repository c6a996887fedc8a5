"""Gradient-boosted trees for two classes, on numpy arrays."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Forest:
    """Complete binary trees: per inner node a feature and a threshold, per leaf a value."""

    feature: np.ndarray  # trees x (2**depth - 1)
    threshold: np.ndarray
    leaf: np.ndarray  # trees x 2**depth
    base: float

    def log_odds(self, x: np.ndarray) -> np.ndarray:
        rows, total = np.arange(len(x)), np.full(len(x), self.base)
        inner = self.feature.shape[1]
        for feature, threshold, leaf in zip(self.feature, self.threshold, self.leaf, strict=True):
            at = np.zeros(len(x), np.int64)
            while at.size and at[0] < inner:
                at = 2 * at + 1 + (x[rows, feature[at]] > threshold[at])
            total += leaf[at - inner]
        return total


def fit(x: np.ndarray, y: np.ndarray, weight: np.ndarray, trees: int = 60, depth: int = 4, rate: float = 0.2, bins: int = 32, ridge: float = 1.0) -> Forest:
    """Second-order boosting of the logistic loss over binned features."""
    cuts = [np.unique(np.quantile(column, np.linspace(0, 1, bins + 1)[1:-1])) for column in x.T]
    binned = np.stack([np.searchsorted(c, column, side="left") for c, column in zip(cuts, x.T, strict=True)], axis=1)
    # rows above the cut of features that have one, where they are few: their sums give both sides
    few = {f: above for f, c in enumerate(cuts) if len(c) == 1 and len(above := np.flatnonzero(binned[:, f])) * 8 < len(y)}
    share = np.average(y, weights=weight)
    base = float(np.log(share / (1 - share)))
    score = np.full(len(y), base)
    inner = 2**depth - 1
    out = Forest(np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf), np.zeros((trees, inner + 1)), base)
    for tree in range(trees):
        p = 1 / (1 + np.exp(-score))
        grad, hess = weight * (y - p), weight * p * (1 - p)
        at = np.zeros(len(y), np.int64)
        for level in range(depth):
            first, count = 2**level - 1, 2**level
            local = at - first
            best = np.full(count, 1e-9)
            where = np.zeros((count, 2), np.int64) - 1
            whole_g, whole_h = np.bincount(local, grad, count)[:, None], np.bincount(local, hess, count)[:, None]
            for f, c in enumerate(cuts):
                if not len(c):
                    continue
                gs, hs = whole_g, whole_h
                if f in few:
                    at_rows = local[few[f]]
                    gl, hl = (s - np.bincount(at_rows, v[few[f]], count)[:, None] for s, v in ((gs, grad), (hs, hess)))
                else:
                    key = local * (bins + 1) + binned[:, f]
                    gl, hl = (np.bincount(key, v, count * (bins + 1)).reshape(count, -1).cumsum(1)[:, : len(c)] for v in (grad, hess))
                gain = gl**2 / (hl + ridge) + (gs - gl) ** 2 / (hs - hl + ridge) - gs**2 / (hs + ridge)
                pick = gain.argmax(1)
                top = gain[np.arange(count), pick]
                better = top > best
                best[better], where[better] = top[better], np.stack([np.full(count, f), pick], 1)[better]
            for node in range(count):
                if where[node, 0] >= 0:
                    out.feature[tree, first + node] = where[node, 0]
                    out.threshold[tree, first + node] = cuts[where[node, 0]][where[node, 1]]
            at = 2 * at + 1 + (x[np.arange(len(x)), out.feature[tree, at]] > out.threshold[tree, at])
        leaf = at - inner
        out.leaf[tree] = rate * np.bincount(leaf, grad, inner + 1) / (np.bincount(leaf, hess, inner + 1) + ridge)
        score += out.leaf[tree, leaf]
    return out
