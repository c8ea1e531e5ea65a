"""Small learners fitted on bounded samples: histogram gradient boosting and isotonic calibration."""

from __future__ import annotations

import numpy as np


class Boosted:
    """Gradient-boosted regression trees for the logistic loss over dense features.

    Features are cut at up to ``bins`` sample quantiles; each tree grows level by level to
    ``depth`` by the second-order gain with ridge ``lam``.
    """

    def __init__(self, rounds: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, lam: float = 1.0, least: int = 5):
        self.rounds, self.depth, self.rate, self.bins, self.lam, self.least = rounds, depth, rate, bins, lam, least

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        n, d = x.shape
        self.cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, self.bins + 1)[1:-1])) if n else np.zeros(0) for f in range(d)]
        codes = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(self.cuts)], 1) if n else np.zeros((0, d), int)
        p = np.clip(y.mean(), 1e-3, 1 - 1e-3) if n else 0.5
        self.base, self.trees = float(np.log(p / (1 - p))), []
        score = np.full(n, self.base)
        for _ in range(self.rounds if n else 0):
            q = 1 / (1 + np.exp(-score))
            tree, leaf = self._grow(codes, y - q, q * (1 - q))
            self.trees.append(tree)
            score += tree[2][leaf]
        return self

    def _grow(self, codes, g, h):
        n, d = codes.shape
        feature, cut = np.full(2**self.depth, -1), np.zeros(2**self.depth, int)  # heap order from 1
        at = np.ones(n, int)
        for level in range(self.depth):
            first, width = 1 << level, 1 << level
            best, split = np.full(width, 1e-9), np.full((width, 2), -1)
            local = at - first
            G, H = np.bincount(local, g, width), np.bincount(local, h, width)
            for f in range(d):
                b = len(self.cuts[f]) + 1
                if b < 2:
                    continue
                slot = local * b + codes[:, f]
                gl, hl, nl = (np.bincount(slot, w, width * b).reshape(width, b).cumsum(1)[:, :-1] for w in (g, h, np.ones(n)))
                count = np.bincount(local, minlength=width)[:, None]
                gain = gl**2 / (hl + self.lam) + (G[:, None] - gl) ** 2 / (H[:, None] - hl + self.lam) - (G**2 / (H + self.lam))[:, None]
                gain[(nl < self.least) | (count - nl < self.least)] = 0
                k = gain.argmax(1)
                top = gain[np.arange(width), k]
                for node in np.flatnonzero(top > best):
                    best[node], split[node] = top[node], (f, k[node])
            feature[first : first + width], cut[first : first + width] = split[:, 0], split[:, 1]
            f = feature[at]
            right = (f >= 0) & (codes[np.arange(n), np.maximum(f, 0)] > cut[at])
            at = 2 * at + right
        at -= 1 << self.depth
        width = 1 << self.depth
        value = self.rate * np.bincount(at, g, width) / (np.bincount(at, h, width) + self.lam)
        return (feature, cut, value), at

    def score(self, x: np.ndarray) -> np.ndarray:
        """Log-odds of class 1."""
        codes = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(self.cuts)], 1)
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        for feature, cut, value in self.trees:
            at = np.ones(len(x), int)
            for _ in range(self.depth):
                f = feature[at]
                at = 2 * at + ((f >= 0) & (codes[rows, np.maximum(f, 0)] > cut[at]))
            out += value[at - (1 << self.depth)]
        return out


class Isotonic:
    """Non-decreasing calibration by pooling adjacent violators, smoothed toward the class mean and interpolated."""

    def fit(self, s: np.ndarray, y: np.ndarray, prior: float = 1.0) -> Isotonic:
        if not len(s):
            self.x, self.y = np.zeros(1), np.full(1, 0.5)
            return self
        order = np.argsort(s, kind="stable")
        u, first = np.unique(s[order], return_index=True)
        w = np.diff(np.append(first, len(s))).astype(float)
        v = np.add.reduceat(y[order].astype(float), first) / w
        pool: list[list[float]] = []
        for value, weight, at in zip(v, w, u, strict=True):
            pool.append([value, weight, at, at])
            while len(pool) > 1 and pool[-2][0] >= pool[-1][0]:
                b, a = pool.pop(), pool.pop()
                pool.append([(a[0] * a[1] + b[0] * b[1]) / (a[1] + b[1]), a[1] + b[1], a[2], b[3]])
        mean = float(y.mean())
        level = np.maximum.accumulate([(p * k + prior * mean) / (k + prior) for p, k, _, _ in pool])
        self.x = np.array([e for p in pool for e in (p[2], p[3])])
        self.y = np.repeat(level, 2)
        return self

    def predict(self, s: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(s, self.x, self.y), 0, 1)


def auc(score: np.ndarray, y: np.ndarray) -> float:
    """Area under the ROC curve, ties counted half."""
    u, inverse = np.unique(score, return_inverse=True)
    pos, neg = np.bincount(inverse, y, len(u)), np.bincount(inverse, 1 - y, len(u))
    below = np.cumsum(neg) - neg
    return float((pos * (below + neg / 2)).sum() / max(pos.sum() * neg.sum(), 1))
