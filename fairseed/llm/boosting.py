"""Small boosted trees on binned features; numpy only. Trained on the driver on bounded samples."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


def bin_edges(x: np.ndarray, bins: int) -> np.ndarray:
    """At most bins - 1 cut points of one feature, at quantiles of its values."""
    return np.unique(np.quantile(x, np.linspace(0, 1, bins + 1)[1:-1])) if len(x) else np.zeros(0)


def digitise(x: np.ndarray, edges: list[np.ndarray]) -> np.ndarray:
    return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(edges)], 1).astype(np.int16) if len(edges) else np.zeros((len(x), 0), np.int16)


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


@dataclass
class Forest:
    """Gradient-boosted trees of fixed depth in heap order: node i has the children 2i + 1 and 2i + 2."""

    edges: list[np.ndarray]
    base: float
    feature: np.ndarray  # trees x inner nodes
    cut: np.ndarray  # go right if bin > cut
    leaf: np.ndarray  # trees x leaves
    depth: int

    def score(self, x: np.ndarray) -> np.ndarray:
        b, z = digitise(x, self.edges), np.full(len(x), self.base)
        rows = np.arange(len(x))
        for t in range(len(self.leaf)):
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                at = 2 * at + 1 + (b[rows, self.feature[t, at]] > self.cut[t, at])
            z += self.leaf[t, at - (2**self.depth - 1)]
        return sigmoid(z)


def fit_forest(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, ridge: float = 1.0) -> Forest:
    """Logistic loss, second-order leaves. With one class only, the trees are flat."""
    edges = [bin_edges(x[:, j], bins) for j in range(x.shape[1])]
    b = digitise(x, edges)
    p0 = (y.sum() + 1) / (len(y) + 2)
    base = float(np.log(p0 / (1 - p0)))
    inner, leaves = 2**depth - 1, 2**depth
    feature, cuts, leaf = np.zeros((trees, inner), np.int32), np.full((trees, inner), 1 << 14, np.int32), np.zeros((trees, leaves))
    z = np.full(len(y), base)
    for t in range(trees):
        p = sigmoid(z)
        g, h = y - p, p * (1 - p)
        at = np.zeros(len(y), np.int64)
        for level in range(depth):
            nodes = 2**level
            local = at - (nodes - 1)
            best = np.full(nodes, 1e-9)
            for j in range(x.shape[1]):
                k = len(edges[j]) + 1
                if k < 2:
                    continue
                key = local * k + b[:, j]
                sg = np.bincount(key, g, nodes * k).reshape(nodes, k).cumsum(1)
                sh = np.bincount(key, h, nodes * k).reshape(nodes, k).cumsum(1)
                tg, th = sg[:, -1:], sh[:, -1:]
                gain = sg**2 / (sh + ridge) + (tg - sg) ** 2 / (th - sh + ridge) - tg**2 / (th + ridge)
                c = gain[:, :-1].argmax(1)
                v = gain[np.arange(nodes), c]
                better = v > best
                best[better] = v[better]
                where = nodes - 1 + np.flatnonzero(better)
                feature[t, where], cuts[t, where] = j, c[better]
            at = 2 * at + 1 + (b[np.arange(len(y)), feature[t, at]] > cuts[t, at])
        local = at - inner
        sg, sh = np.bincount(local, g, leaves), np.bincount(local, h, leaves)
        leaf[t] = rate * sg / (sh + ridge)
        z += leaf[t, local]
    return Forest(edges, base, feature, cuts, leaf, depth)
