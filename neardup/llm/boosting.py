"""Gradient-boosted trees and isotonic calibration for a bounded, dense training set."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Trees:
    """Complete binary trees of one depth: split features, thresholds, leaf values."""

    depth: int
    start: float
    feature: np.ndarray  # trees x (2**depth - 1)
    threshold: np.ndarray
    leaf: np.ndarray  # trees x 2**depth

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.start)
        rows = np.arange(len(x))
        for f, t, v in zip(self.feature, self.threshold, self.leaf, strict=True):
            node = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                node = 2 * node + 1 + (x[rows, f[node]] > t[node])
            out += v[node - (2**self.depth - 1)]
        return out


def fit_trees(x: np.ndarray, y: np.ndarray, n_trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, least: float = 1.0, ridge: float = 1.0) -> Trees:
    """Second-order boosting of the logistic loss over quantile histograms."""
    n, m = x.shape
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(m)]
    binned = np.stack([np.searchsorted(e, x[:, j], "left") for j, e in enumerate(edges)], 1)
    share = np.clip(y.mean(), 1e-4, 1 - 1e-4)
    start = float(np.log(share / (1 - share)))
    margin = np.full(n, start)
    inner, leaves = 2**depth - 1, 2**depth
    out = Trees(depth, start, np.zeros((n_trees, inner), np.int64), np.full((n_trees, inner), np.inf), np.zeros((n_trees, leaves)))
    for k in range(n_trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = y - p, p * (1 - p)
        node = np.zeros(n, np.int64)
        for level in range(depth):
            first, width = 2**level - 1, 2**level
            slot = node - first
            total_g, total_h = np.bincount(slot, g, width), np.bincount(slot, h, width)
            best = np.zeros(width)
            for j in range(m):
                if not len(edges[j]):
                    continue
                at = slot * (bins + 1) + binned[:, j]
                left_g = np.bincount(at, g, width * (bins + 1)).reshape(width, -1).cumsum(1)[:, : len(edges[j])]
                left_h = np.bincount(at, h, width * (bins + 1)).reshape(width, -1).cumsum(1)[:, : len(edges[j])]
                right_g, right_h = total_g[:, None] - left_g, total_h[:, None] - left_h
                gain = left_g**2 / (left_h + ridge) + right_g**2 / (right_h + ridge) - (total_g**2 / (total_h + ridge))[:, None]
                gain[(left_h < least * 1e-2) | (right_h < least * 1e-2)] = 0
                pick = gain.argmax(1)
                better = gain[np.arange(width), pick] > best + 1e-9
                best = np.where(better, gain[np.arange(width), pick], best)
                for s in np.flatnonzero(better):
                    out.feature[k, first + s], out.threshold[k, first + s] = j, edges[j][pick[s]]
            node = 2 * node + 1 + (x[np.arange(n), out.feature[k, node]] > out.threshold[k, node])
        slot = node - inner
        out.leaf[k] = rate * np.bincount(slot, g, leaves) / (np.bincount(slot, h, leaves) + ridge)
        margin += out.leaf[k][slot]
    return out


def fit_isotonic(margin: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the least-squares monotone map from margins to rates, pooled by adjacent violators."""
    order = np.argsort(margin, kind="stable")
    blocks: list[list[float]] = []  # sum of labels, rows, least margin, largest margin
    for v, t in zip(margin[order].tolist(), y[order].tolist(), strict=True):
        blocks.append([t, 1, v, v])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            s, n, _, high = blocks.pop()
            blocks[-1][0] += s
            blocks[-1][1] += n
            blocks[-1][3] = high
    xs, ys = [], []
    for s, n, low, high in blocks:
        for v in (low, high) if high > low else (low,):
            if not xs or v > xs[-1]:
                xs.append(v)
                ys.append(s / n)
    return np.array(xs), np.array(ys)
