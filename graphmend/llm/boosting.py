"""Small learners on the driver over bounded samples: boosted trees, isotonic calibration, factorisation machine."""

from __future__ import annotations

import numpy as np


class Trees:
    """Gradient-boosted trees for a 0/1 label: logistic loss, histogram splits, second-order leaves."""

    def __init__(self, rounds: int = 40, depth: int = 3, rate: float = 0.2, bins: int = 32, least: int = 10) -> None:
        self.rounds, self.depth, self.rate, self.bins, self.least = rounds, depth, rate, bins, least
        self.trees: list[list[tuple[int, float, float]]] = []
        self.base = 0.0

    def fit(self, x: np.ndarray, y: np.ndarray) -> Trees:
        share = np.clip(y.mean() if len(y) else 0.5, 1e-3, 1 - 1e-3)
        self.base = float(np.log(share / (1 - share)))
        if len(np.unique(y)) < 2:
            return self
        edges = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1])) for c in x.T]
        codes = np.stack([np.searchsorted(e, c, "left") for e, c in zip(edges, x.T, strict=True)], axis=1)
        total = np.full(len(y), self.base)
        for _ in range(self.rounds):
            p = 1 / (1 + np.exp(-total))
            grad, hess = y - p, np.maximum(p * (1 - p), 1e-9)
            node = np.zeros(len(y), np.int64)
            tree = [(-1, 0.0, 0.0)] * ((2 << self.depth) - 1)
            for at in range(len(tree)):
                own = np.flatnonzero(node == at)
                if not len(own):
                    continue
                g, h = grad[own].sum(), hess[own].sum()
                tree[at] = (-1, 0.0, float(self.rate * g / (h + 1.0)))
                if at >= (1 << self.depth) - 1 or len(own) < 2 * self.least:
                    continue
                best = (1e-3, -1, 0)
                for f, e in enumerate(edges):
                    if not len(e):
                        continue
                    c, size = codes[own, f], len(e) + 1
                    gl = np.cumsum(np.bincount(c, grad[own], size))[:-1]
                    hl = np.cumsum(np.bincount(c, hess[own], size))[:-1]
                    nl = np.cumsum(np.bincount(c, minlength=size))[:-1]
                    gain = gl**2 / (hl + 1) + (g - gl) ** 2 / (h - hl + 1) - g**2 / (h + 1)
                    gain[(nl < self.least) | (len(own) - nl < self.least)] = -1
                    k = int(gain.argmax())
                    if gain[k] > best[0]:
                        best = (float(gain[k]), f, k)
                if best[1] < 0:
                    continue
                _, f, k = best
                tree[at] = (f, float(edges[f][k]), tree[at][2])
                node[own] = np.where(codes[own, f] <= k, 2 * at + 1, 2 * at + 2)
            leaf = np.array([t[2] for t in tree])
            total += leaf[node]
            self.trees.append(tree)
        return self

    def margin(self, x: np.ndarray) -> np.ndarray:
        total = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for tree in self.trees:
            feature, cut, leaf = (np.array(c) for c in zip(*tree, strict=True))
            node = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                f = feature[node]
                go = f >= 0
                left = x[rows, np.maximum(f, 0)] <= cut[node]
                node = np.where(go, 2 * node + np.where(left, 1, 2), node)
            total += leaf[node]
        return total


class Isotonic:
    """Monotone map from margins to probabilities by pooling adjacent violators."""

    def fit(self, margin: np.ndarray, y: np.ndarray) -> Isotonic:
        at, inverse = np.unique(margin, return_inverse=True)
        weight = np.bincount(inverse).astype(float)
        mean = np.bincount(inverse, y) / weight
        blocks: list[list[float]] = []
        for x, m, w in zip(at, mean, weight, strict=True):
            blocks.append([m, w, x, x])
            while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
                b, a = blocks.pop(), blocks.pop()
                blocks.append([(a[0] * a[1] + b[0] * b[1]) / (a[1] + b[1]), a[1] + b[1], a[2], b[3]])
        self.x = np.array([v for b in blocks for v in (b[2], b[3])]) if blocks else np.zeros(1)
        self.y = np.array([b[0] for b in blocks for _ in (0, 1)]) if blocks else np.zeros(1)
        return self

    def __call__(self, margin: np.ndarray) -> np.ndarray:
        return np.clip(np.interp(margin, self.x, self.y), 0.0, 1.0)


class Factorisation:
    """Second-order factorisation machine over sparse rows (row, feature, value), logistic loss, Adagrad."""

    def __init__(self, features: int, rank: int = 4, seed: int = 7) -> None:
        self.bias, self.weights = 0.0, np.zeros(features)
        self.factors = np.random.default_rng(seed).normal(0, 0.02, (features, rank))

    def margin(self, row: np.ndarray, feature: np.ndarray, value: np.ndarray, n: int) -> np.ndarray:
        """bias + linear part + half of (squared sum - sum of squares) per factor: linear in the entries."""
        out = np.full(n, self.bias) + np.bincount(row, self.weights[feature] * value, n)
        for k in range(self.factors.shape[1]):
            v = self.factors[feature, k] * value
            out += 0.5 * (np.bincount(row, v, n) ** 2 - np.bincount(row, v * v, n))
        return out

    def fit(self, row, feature, value, y, epochs: int = 8, batch: int = 256, rate: float = 0.1, decay: float = 1e-5) -> Factorisation:
        n = len(y)
        if not n:
            return self
        cuts = np.searchsorted(row, np.arange(n + 1))
        gw, gv, gb = np.full(self.weights.shape, 1e-2), np.full(self.factors.shape, 1e-2), 1e-2
        rng = np.random.default_rng(11)
        for _ in range(epochs):
            order = rng.permutation(n)
            for low in range(0, n, batch):
                docs = order[low : low + batch]
                at = np.concatenate([np.arange(cuts[d], cuts[d + 1]) for d in docs])
                own = np.repeat(np.arange(len(docs)), cuts[docs + 1] - cuts[docs])
                f, x = feature[at], value[at]
                error = (1 / (1 + np.exp(-np.clip(self.margin(own, f, x, len(docs)), -30, 30))) - y[docs]) / len(docs)
                touched, place = np.unique(f, return_inverse=True)
                dw = np.bincount(place, error[own] * x, len(touched)) + decay * self.weights[touched]
                gw[touched] += dw**2
                step = error.sum()
                gb += step**2
                for k in range(self.factors.shape[1]):
                    v = self.factors[f, k]
                    total = np.bincount(own, v * x, len(docs))
                    dv = np.bincount(place, error[own] * x * (total[own] - v * x), len(touched)) + decay * self.factors[touched, k]
                    gv[touched, k] += dv**2
                    self.factors[touched, k] -= rate * dv / np.sqrt(gv[touched, k])
                self.weights[touched] -= rate * dw / np.sqrt(gw[touched])
                self.bias -= rate * step / np.sqrt(gb)
        return self
