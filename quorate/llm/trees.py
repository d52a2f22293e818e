"""Small decision trees on the driver: one grower for gradient boosting and for random forests."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

BINS = 32


@dataclass(frozen=True)
class Tree:
    """Node i asks x[feature[i]] <= cut[i]: left[i] if so, else right[i]. A leaf has feature -1."""

    feature: list[int]
    cut: list[float]
    left: list[int]
    right: list[int]
    value: list[float]

    def __call__(self, x: np.ndarray) -> np.ndarray:
        at = np.zeros(len(x), np.int64)
        feature, cut = np.array(self.feature), np.array(self.cut)
        left, right = np.array(self.left), np.array(self.right)
        while True:
            inner = feature[at] >= 0
            if not inner.any():
                return np.array(self.value)[at]
            rows = np.flatnonzero(inner)
            node = at[rows]
            at[rows] = np.where(x[rows, feature[node]] <= cut[node], left[node], right[node])


def _cuts(x: np.ndarray) -> list[np.ndarray]:
    out = []
    for col in x.T:
        values = np.unique(col)
        if len(values) > BINS:
            values = np.unique(np.quantile(col, np.linspace(0, 1, BINS), method="lower"))
        out.append((values[:-1] + values[1:]) / 2)
    return out


def grow(x: np.ndarray, gradient: np.ndarray, hessian: np.ndarray, depth: int, least: float, ridge: float, cuts: list[np.ndarray], rng: np.random.Generator | None = None, tried: int = 0) -> Tree:
    """A tree of second-order gains. With ``tried``, each node looks at so many features drawn by ``rng``."""
    tree = Tree([], [], [], [], [])
    binned = np.stack([np.searchsorted(c, col, side="left") for c, col in zip(cuts, x.T)], axis=1)

    def node(rows: np.ndarray, left_depth: int) -> int:
        me = len(tree.feature)
        g, h = gradient[rows].sum(), hessian[rows].sum()
        for part, v in zip((tree.feature, tree.cut, tree.left, tree.right, tree.value), (-1, 0.0, -1, -1, float(-g / (h + ridge)))):
            part.append(v)
        if left_depth == 0 or h < 2 * least:
            return me
        best = (1e-9, -1, -1)
        features = range(x.shape[1]) if not tried else sorted(rng.choice(x.shape[1], tried, replace=False))
        for f in features:
            n = len(cuts[f])
            if not n:
                continue
            gs = np.cumsum(np.bincount(binned[rows, f], gradient[rows], n + 1))[:-1]
            hs = np.cumsum(np.bincount(binned[rows, f], hessian[rows], n + 1))[:-1]
            fits = (hs >= least) & (h - hs >= least)
            gain = np.where(fits, gs**2 / (hs + ridge) + (g - gs) ** 2 / (h - hs + ridge) - g**2 / (h + ridge), 0)
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (float(gain[k]), f, k)
        if best[1] >= 0:
            _, f, k = best
            goes = binned[rows, f] <= k
            tree.feature[me], tree.cut[me] = int(f), float(cuts[f][k])
            tree.left[me] = node(rows[goes], left_depth - 1)
            tree.right[me] = node(rows[~goes], left_depth - 1)
        return me

    node(np.arange(len(x)), depth)
    return tree


def boost(x: np.ndarray, y: np.ndarray, rounds: int = 60, rate: float = 0.2, depth: int = 3) -> tuple[float, list[Tree]]:
    """Logistic gradient boosting: the first log-odds and the trees, whose values already hold the rate."""
    share = min(max(float(y.mean()), 1e-3), 1 - 1e-3)
    base = float(np.log(share / (1 - share)))
    z, cuts, out = np.full(len(x), base), _cuts(x), []
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-z))
        tree = grow(x, p - y, p * (1 - p), depth, 1.0, 1.0, cuts)
        tree.value[:] = [rate * v for v in tree.value]
        z += tree(x)
        out.append(tree)
    return base, out


def forest(x: np.ndarray, y: np.ndarray, trees: int = 24, depth: int = 6, seed: int = 7) -> list[Tree]:
    """Bagged trees; a leaf's value is the share of positive examples in it."""
    rng = np.random.default_rng(seed)
    cuts, out = _cuts(x), []
    tried = max(1, int(np.sqrt(x.shape[1]) + 0.5))
    for _ in range(trees):
        weight = rng.multinomial(len(x), np.full(len(x), 1 / len(x))).astype(float)
        out.append(grow(x, -y * weight, weight, depth, 2.0, 1e-6, cuts, rng, tried))
    return out
