"""Gradient-boosted trees for small tables, in NumPy: binary log loss, quantile bins, calibrated probabilities."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass
class Booster:
    base: float
    rate: float
    trees: list[tuple[np.ndarray, np.ndarray, np.ndarray]]  # feature and threshold of each inner node, value of each leaf
    slope: float = 1.0
    shift: float = 0.0

    def margin(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.base)
        for feature, threshold, value in self.trees:
            node = np.zeros(len(x), dtype=np.int64)
            depth = int(np.log2(len(value)))
            for _ in range(depth):
                node = 2 * node + 1 + (x[np.arange(len(x)), feature[node]] > threshold[node])
            out += self.rate * value[node - (len(value) - 1)]
        return out

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-(self.slope * self.margin(x) + self.shift)))


def _grow(x: np.ndarray, cuts: list[np.ndarray], gradient: np.ndarray, hessian: np.ndarray, depth: int, ridge: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    inner, leaves = 2**depth - 1, 2**depth
    feature, threshold, value = np.zeros(inner, dtype=np.int64), np.full(inner, np.inf), np.zeros(leaves)
    rows = {0: np.arange(len(x))}
    for node in range(inner):
        own = rows.pop(node)
        best = (1e-9, 0, np.inf)
        g, h = gradient[own].sum(), hessian[own].sum()
        for f, c in enumerate(cuts):
            if len(c) and len(own):
                bin_ = np.searchsorted(c, x[own, f], side="left")  # bin k: at most cut k
                gl = np.cumsum(np.bincount(bin_, weights=gradient[own], minlength=len(c) + 1))[:-1]
                hl = np.cumsum(np.bincount(bin_, weights=hessian[own], minlength=len(c) + 1))[:-1]
                gain = gl**2 / (hl + ridge) + (g - gl) ** 2 / (h - hl + ridge) - g**2 / (h + ridge)
                k = int(gain.argmax())
                if gain[k] > best[0]:
                    best = (gain[k], f, c[k])
        _, feature[node], threshold[node] = best
        right = x[own, feature[node]] > threshold[node]
        rows[2 * node + 1], rows[2 * node + 2] = own[~right], own[right]
    for node, own in rows.items():
        value[node - inner] = -gradient[own].sum() / (hessian[own].sum() + ridge)
    return feature, threshold, value


def boost(x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 3, rate: float = 0.2, bins: int = 32, ridge: float = 1.0) -> Booster:
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1], method="lower")) for f in range(x.shape[1])]
    rate_up = min(max(y.mean(), 1e-3), 1 - 1e-3)
    model = Booster(float(np.log(rate_up / (1 - rate_up))), rate, [])
    margin = np.full(len(x), model.base)
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        tree = _grow(x, cuts, p - y, p * (1 - p), depth, ridge)
        model.trees.append(tree)
        margin += Booster(0.0, rate, [tree]).margin(x)
    return model


def calibrate(model: Booster, x: np.ndarray, y: np.ndarray, steps: int = 50) -> None:
    """Logistic calibration on rows that the trees haven't seen, by Newton steps, slightly pulled to slope 1."""
    m = model.margin(x)
    a, b = 1.0, 0.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-(a * m + b)))
        w = p * (1 - p)
        g = np.array([((p - y) * m).sum() + 0.1 * (a - 1), (p - y).sum() + 0.1 * b])
        h = np.array([[(w * m * m).sum() + 0.1, (w * m).sum()], [(w * m).sum(), w.sum() + 0.1]])
        step = np.linalg.solve(h, g)
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-9:
            break
    model.slope, model.shift = float(a), float(b)


def threshold_for(probability: np.ndarray, y: np.ndarray, precision: float, least: float = 0.5) -> float:
    """Least probability from which on at least this share of rows is positive; above 1 if there is none."""
    order = np.argsort(-probability, kind="stable")
    hit = np.cumsum(y[order]) / np.arange(1, len(y) + 1)
    good = np.flatnonzero(hit >= precision)
    return max(least, float(probability[order[good[-1]]])) if len(good) else 1.1
