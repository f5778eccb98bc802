"""Small gradient-boosted trees for binary labels: histogram splits, logistic loss."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class Boosted:
    edges: list[np.ndarray] = field(default_factory=list)
    start: float = 0.0
    #: each tree: (feature, bin) of its inner nodes in heap order (feature -1: no split), then the leaves' values
    trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)
    depth: int = 3

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([np.searchsorted(e, x[:, j], "right") for j, e in enumerate(self.edges)]).astype(np.int16) if len(x) else np.zeros((0, len(self.edges)), np.int16)

    def logit(self, x: np.ndarray) -> np.ndarray:
        b = self.binned(x)
        out = np.full(len(b), self.start)
        rows = np.arange(len(b))
        for feature, cut, leaf in self.trees:
            at = np.zeros(len(b), np.int64)
            for _ in range(self.depth):
                f = feature[at]
                at = 2 * at + 1 + ((f >= 0) & (b[rows, f] > cut[at]))
            out += leaf[at - len(feature)]
        return out


def train(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 3, rate: float = 0.3, bins: int = 32, ridge: float = 1.0, least: int = 10) -> Boosted:
    model = Boosted(depth=depth)
    for j in range(x.shape[1]):
        model.edges.append(np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])))
    b = model.binned(x).astype(np.int64)
    share = min(max(y.mean(), 1e-3), 1 - 1e-3)
    model.start = float(np.log(share / (1 - share)))
    f = np.full(len(y), model.start)
    inner = 2**depth - 1
    for _ in range(trees):
        p = 1 / (1 + np.exp(-f))
        g, h = y - p, p * (1 - p)
        feature, cut = np.full(inner, -1), np.zeros(inner, np.int64)
        at = np.zeros(len(y), np.int64)
        for node in range(inner):
            rows = np.flatnonzero(at == node)
            if len(rows) >= 2 * least:
                feature[node], cut[node] = _split(b[rows], g[rows], h[rows], bins, ridge, least)
            right = b[rows, feature[node]] > cut[node] if feature[node] >= 0 else np.zeros(len(rows), bool)
            at[rows] = 2 * node + 1 + right
        leaf = np.bincount(at - inner, g, inner + 1) / (np.bincount(at - inner, h, inner + 1) + ridge) * rate
        f += leaf[at - inner]
        model.trees.append((feature, cut, leaf))
    return model


def _split(b: np.ndarray, g: np.ndarray, h: np.ndarray, bins: int, ridge: float, least: int) -> tuple[int, int]:
    total_g, total_h, best, found = g.sum(), h.sum(), 1e-6, (-1, 0)
    base = total_g**2 / (total_h + ridge)
    for j in range(b.shape[1]):
        left_g, left_h = np.cumsum(np.bincount(b[:, j], g, bins))[:-1], np.cumsum(np.bincount(b[:, j], h, bins))[:-1]
        n = np.cumsum(np.bincount(b[:, j], minlength=bins))[:-1]
        gain = left_g**2 / (left_h + ridge) + (total_g - left_g) ** 2 / (total_h - left_h + ridge) - base
        gain[(n < least) | (len(b) - n < least)] = 0
        k = int(gain.argmax())
        if gain[k] > best:
            best, found = gain[k], (j, k)
    return found
