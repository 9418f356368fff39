"""Gradient-boosted trees for two-class problems in numpy, flattened into node arrays, with isotonic calibration.

Fitting runs on a bounded sample at the driver; scoring is vectorised over rows and trees and runs in executors.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Forest:
    """All trees in flat arrays: an inner node goes left where ``x[feature] <= threshold``; a leaf points to itself."""

    feature: np.ndarray
    threshold: np.ndarray
    left: np.ndarray
    right: np.ndarray
    value: np.ndarray
    roots: np.ndarray
    base: float
    depth: int

    def raw(self, x: np.ndarray) -> np.ndarray:
        """Log-odds of every row of ``x``; 8192 rows at a time keep the (rows, trees) arrays small."""
        out = np.empty(len(x))
        for lo in range(0, len(x), 8192):
            part = x[lo : lo + 8192]
            at = np.broadcast_to(self.roots, (len(part), len(self.roots))).copy()
            rows = np.arange(len(part))[:, None]
            for _ in range(self.depth):
                goes = part[rows, self.feature[at]] <= self.threshold[at]
                at = np.where(goes, self.left[at], self.right[at])
            out[lo : lo + 8192] = self.base + self.value[at].sum(1)
        return out

    def proba(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.raw(x), -40, 40)))


def fit_forest(
    x: np.ndarray,
    y: np.ndarray,
    *,
    monotone: dict[int, int] | None = None,
    trees: int = 80,
    depth: int = 4,
    rate: float = 0.15,
    bins: int = 64,
    min_rows: int = 10,
    ridge: float = 1.0,
) -> Forest:
    """Fits by second-order boosting on quantile bins. ``monotone`` maps a feature to +1 or -1: raising it alone then
    never lowers (+1) or never raises (-1) the score; a child's value is kept inside the bounds that its ancestors'
    constrained splits set. One class only, or no row, gives a constant forest.
    """
    monotone = monotone or {}
    n = len(y)
    mean = float(np.clip((y.sum() + 0.5) / (n + 1), 1e-4, 1 - 1e-4))
    base = float(np.log(mean / (1 - mean)))
    nodes: list[list[float]] = []

    def node() -> int:
        k = len(nodes)
        nodes.append([0, 0.0, k, k, 0.0])
        return k

    roots: list[int] = []
    if n and 0 < y.sum() < n:
        width = x.shape[1]
        cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(width)]
        coded = np.stack([np.searchsorted(c, x[:, f], side="left") for f, c in enumerate(cuts)], 1)
        flat = coded + np.arange(width) * bins
        raw = np.full(n, base)
        for _ in range(trees):
            p = 1 / (1 + np.exp(-raw))
            g, h = y - p, p * (1 - p)
            root = node()
            roots.append(root)
            open_nodes = [(root, np.arange(n), -np.inf, np.inf, 0)]
            while open_nodes:
                k, rows, low, high, level = open_nodes.pop()
                gs, hs = g[rows].sum(), h[rows].sum()
                nodes[k][4] = rate * float(np.clip(gs / (hs + ridge), low, high))
                best = None
                if level < depth and len(rows) >= 2 * min_rows:
                    codes = flat[rows].ravel()
                    size = width * bins
                    grad = np.bincount(codes, np.repeat(g[rows], width), size).reshape(width, bins).cumsum(1)
                    hess = np.bincount(codes, np.repeat(h[rows], width), size).reshape(width, bins).cumsum(1)
                    many = np.bincount(codes, minlength=size).reshape(width, bins).cumsum(1)
                    gl, hl, nl = grad[:, :-1], hess[:, :-1], many[:, :-1]
                    vl = np.clip(gl / (hl + ridge), low, high)
                    vr = np.clip((gs - gl) / (hs - hl + ridge), low, high)
                    gain = gl * vl - 0.5 * (hl + ridge) * vl**2 + (gs - gl) * vr - 0.5 * (hs - hl + ridge) * vr**2
                    gain[(nl < min_rows) | (len(rows) - nl < min_rows)] = -np.inf
                    for f, sign in monotone.items():
                        gain[f][sign * (vr[f] - vl[f]) < 0] = -np.inf
                    here = float(np.clip(gs / (hs + ridge), low, high))
                    gain -= gs * here - 0.5 * (hs + ridge) * here**2
                    best = np.unravel_index(int(gain.argmax()), gain.shape)
                    if not gain[best] > 1e-6 or best[1] >= len(cuts[best[0]]):
                        best = None
                if best is None:
                    raw[rows] += nodes[k][4]
                    continue
                f, b = int(best[0]), int(best[1])
                goes = coded[rows, f] <= b
                a, c = node(), node()
                nodes[k][:4] = [f, float(cuts[f][b]), a, c]
                lows, highs = [low, low], [high, high]
                if f in monotone:
                    middle = float(vl[f, b] + vr[f, b]) / 2
                    up = monotone[f] > 0
                    highs[0 if up else 1] = min(high, middle)
                    lows[1 if up else 0] = max(low, middle)
                open_nodes.append((a, rows[goes], lows[0], highs[0], level + 1))
                open_nodes.append((c, rows[~goes], lows[1], highs[1], level + 1))
    if not roots:
        roots = [node()]
    table = np.array(nodes)
    inner = table[:, 2] != np.arange(len(table))
    table[inner, 4] = 0
    return Forest(
        table[:, 0].astype(np.int32), table[:, 1], table[:, 2].astype(np.int32), table[:, 3].astype(np.int32),
        table[:, 4], np.array(roots, np.int32), base, depth,
    )


@dataclass
class Isotonic:
    """A non-decreasing, piecewise linear map of scores to probabilities."""

    at: np.ndarray
    value: np.ndarray

    def __call__(self, p: np.ndarray) -> np.ndarray:
        """A hundredth of the raw score is mixed in, so scores inside one level keep their order."""
        return np.clip(0.99 * np.interp(p, self.at, self.value) + 0.01 * p, 0, 1)


def fit_isotonic(p: np.ndarray, y: np.ndarray) -> Isotonic:
    """Pools adjacent violators; each block stands at its mean score. Without rows, or one class only: the identity."""
    if len(p) == 0 or y.min() == y.max():
        return Isotonic(np.array([0.0, 1.0]), np.array([0.0, 1.0]))
    order = np.argsort(p, kind="stable")
    blocks: list[list[float]] = []
    for s, label in zip(p[order], y[order]):
        blocks.append([float(label), 1.0, float(s)])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            top = blocks.pop()
            blocks[-1] = [a + b for a, b in zip(blocks[-1], top)]
    at = np.array([b[2] / b[1] for b in blocks])
    value = np.array([b[0] / b[1] for b in blocks])
    return Isotonic(at, value)
