"""Gradient-boosted trees for two classes: logistic loss, histogram splits, isotonic calibration."""

from __future__ import annotations

import numpy as np


class Boosted:
    """Complete trees of one depth, kept as arrays, so that scoring is a few gathers per tree."""

    def __init__(self, trees: int = 40, depth: int = 3, rate: float = 0.3, bins: int = 32, l2: float = 1.0) -> None:
        self.n, self.depth, self.rate, self.bins, self.l2 = trees, depth, rate, bins, l2

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        self.edges = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1])) for c in x.T]
        b = self._binned(x)
        p = min(max(y.mean(), 1e-6), 1 - 1e-6)
        self.start = float(np.log(p / (1 - p)))
        raw = np.full(len(y), self.start)
        self.split, self.cut, self.leaf = [], [], []
        for _ in range(self.n):
            p = 1 / (1 + np.exp(-raw))
            node, split, cut = np.zeros(len(y), np.int64), [], []
            for level in range(self.depth):
                f, c = self._best(b, y - p, p * (1 - p), node, 1 << level)
                split.append(f), cut.append(c)
                node = 2 * node + (b[np.arange(len(y)), f[node]] > c[node])
            g = np.bincount(node, y - p, 1 << self.depth)
            h = np.bincount(node, p * (1 - p), 1 << self.depth)
            leaf = self.rate * g / (h + self.l2)
            raw += leaf[node]
            self.split.append(split), self.cut.append(cut), self.leaf.append(leaf)
        return self

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, c, "left") for e, c in zip(self.edges, x.T, strict=True)], 1)

    def _best(self, b: np.ndarray, g: np.ndarray, h: np.ndarray, node: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Per node the feature and the bin with the largest gain; ties go to the first."""
        gain, feature, cut = np.zeros(n), np.zeros(n, np.int64), np.full(n, self.bins)
        for f in range(b.shape[1]):
            key = node * self.bins + b[:, f]
            gs = np.bincount(key, g, n * self.bins).reshape(n, -1).cumsum(1)
            hs = np.bincount(key, h, n * self.bins).reshape(n, -1).cumsum(1)
            gt, ht = gs[:, -1:], hs[:, -1:]
            score = gs**2 / (hs + self.l2) + (gt - gs) ** 2 / (ht - hs + self.l2) - gt**2 / (ht + self.l2)
            at = score.argmax(1)
            better = score[np.arange(n), at] > gain + 1e-9
            gain[better], feature[better], cut[better] = score[np.arange(n), at][better], f, at[better]
        return feature, cut

    def raw(self, x: np.ndarray) -> np.ndarray:
        b, rows = self._binned(x), np.arange(len(x))
        out = np.full(len(x), self.start)
        for split, cut, leaf in zip(self.split, self.cut, self.leaf, strict=True):
            node = np.zeros(len(x), np.int64)
            for f, c in zip(split, cut, strict=True):
                node = 2 * node + (b[rows, f[node]] > c[node])
            out += leaf[node]
        return out


class Isotonic:
    """Monotone map of raw scores to probabilities: pool adjacent violators, then steps joined by lines."""

    def fit(self, raw: np.ndarray, y: np.ndarray) -> Isotonic:
        order = np.argsort(raw, kind="stable")
        blocks: list[list[float]] = []
        for r, v in zip(raw[order], y[order], strict=True):
            blocks.append([float(v), 1.0, float(r), float(r)])
            while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
                s, n, _, hi = blocks.pop()
                blocks[-1] = [blocks[-1][0] + s, blocks[-1][1] + n, blocks[-1][2], hi]
        self.x = np.array([v for b in blocks for v in b[2:]])
        self.y = np.repeat([b[0] / b[1] for b in blocks], 2)
        return self

    def __call__(self, raw: np.ndarray) -> np.ndarray:
        return np.interp(raw, self.x, self.y)
