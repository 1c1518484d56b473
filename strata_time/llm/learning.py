"""Small numpy learners; they are fitted on bounded samples and shipped to executors whole."""

from __future__ import annotations

import numpy as np


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 12, seed: int = 7) -> np.ndarray:
    """k unit centroids (fewer if there are fewer rows) of unit rows, by cosine."""
    rng = np.random.default_rng(seed)
    k = min(k, len(x))
    centres = [x[rng.integers(len(x))]]
    for _ in range(1, k):  # far rows are likelier to start a cluster
        gap = np.maximum(1 - (x @ np.array(centres).T).max(1), 0)
        total = gap.sum()
        centres.append(x[rng.choice(len(x), p=gap / total)] if total > 1e-9 else x[rng.integers(len(x))])
    c = np.array(centres)
    for _ in range(rounds):
        near = (x @ c.T).argmax(1)
        new = np.zeros_like(c)
        np.add.at(new, near, x)
        norm = np.linalg.norm(new, axis=1, keepdims=True)
        c = np.where(norm > 0, new / np.maximum(norm, 1e-12), c)
    return c


def kmeans(x: np.ndarray, k: int, rounds: int = 10, seed: int = 7) -> np.ndarray:
    """k centroids by squared distance; always k rows, repeating some where rows are few."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), k, replace=len(x) < k)].copy()
    for _ in range(rounds):
        near = ((c * c).sum(1)[None] - 2 * x @ c.T).argmin(1)
        size = np.bincount(near, minlength=k)
        new = np.zeros_like(c)
        np.add.at(new, near, x)
        c = np.where(size[:, None] > 0, new / np.maximum(size, 1)[:, None], x[rng.choice(len(x), k)])
    return c


def isotonic(score: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: knots (score, value) of the best non-decreasing fit."""
    weight = np.ones(len(y)) if weight is None else weight
    at, inverse = np.unique(score, return_inverse=True)
    w = np.bincount(inverse, weight)
    v = np.bincount(inverse, weight * y) / np.maximum(w, 1e-300)
    blocks: list[list[float]] = []  # value, weight, first, last
    for i in range(len(at)):
        blocks.append([v[i], w[i], i, i])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            b = blocks.pop()
            a = blocks[-1]
            a[0] = (a[0] * a[1] + b[0] * b[1]) / (a[1] + b[1])
            a[1] += b[1]
            a[3] = b[3]
    xs, ys = [], []
    for value, _, first, last in blocks:
        xs += [at[first], at[last]]
        ys += [value, value]
    return np.array(xs), np.array(ys)


class BoostedTrees:
    """Gradient-boosted regression trees of fixed depth on binned features, logistic loss."""

    def __init__(self, rounds: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, l2: float = 1.0, least: float = 5.0):
        self.rounds, self.depth, self.rate, self.bins, self.l2, self.least = rounds, depth, rate, bins, l2, least

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)], 1) if len(x) else np.zeros(x.shape, int)

    def fit(self, x: np.ndarray, y: np.ndarray) -> "BoostedTrees":
        quantiles = np.linspace(0, 1, self.bins + 1)[1:-1]
        # Zero is a value of its own for rates and counts: an edge just above it keeps it apart.
        self.edges = [np.unique(np.append(np.quantile(x[:, j], quantiles), np.nextafter(0, 1))) for j in range(x.shape[1])]
        b, nb = self._binned(x), self.bins + 2
        p = np.clip(y.mean(), 1e-3, 1 - 1e-3)
        self.start = float(np.log(p / (1 - p)))
        f = np.full(len(y), self.start)
        self.trees = []
        for _ in range(self.rounds):
            q = 1 / (1 + np.exp(-f))
            g, h = y - q, q * (1 - q)
            node = np.zeros(len(y), int)
            splits = []
            for level in range(self.depth):
                n = 1 << level
                best = np.full(n, 1e-9)
                feature, cut = np.zeros(n, int), np.full(n, nb)
                for j in range(b.shape[1]):
                    key = node * nb + b[:, j]
                    gs = np.bincount(key, g, n * nb).reshape(n, nb).cumsum(1)
                    hs = np.bincount(key, h, n * nb).reshape(n, nb).cumsum(1)
                    cs = np.bincount(key, minlength=n * nb).reshape(n, nb).cumsum(1)
                    gr, hr, cr = gs[:, -1:] - gs, hs[:, -1:] - hs, cs[:, -1:] - cs
                    gain = gs**2 / (hs + self.l2) + gr**2 / (hr + self.l2) - gs[:, -1:] ** 2 / (hs[:, -1:] + self.l2)
                    gain[(cs < self.least) | (cr < self.least)] = -1
                    k = gain.argmax(1)
                    top = gain[np.arange(n), k]
                    won = top > best
                    best[won], feature[won], cut[won] = top[won], j, k[won]
                splits.append((feature, cut))
                node = node * 2 + (b[np.arange(len(b)), feature[node]] > cut[node])
            n = 1 << self.depth
            leaf = self.rate * np.bincount(node, g, n) / (np.bincount(node, h, n) + self.l2)
            f += leaf[node]
            self.trees.append((splits, leaf))
        return self

    def margin(self, x: np.ndarray) -> np.ndarray:
        b, rows = self._binned(x), np.arange(len(x))
        f = np.full(len(x), self.start)
        for splits, leaf in self.trees:
            node = np.zeros(len(x), int)
            for feature, cut in splits:
                node = node * 2 + (b[rows, feature[node]] > cut[node])
            f += leaf[node]
        return f
