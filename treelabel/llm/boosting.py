"""Small gradient-boosted trees, fitted on the driver and scored as one Spark expression."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass
class Trees:
    """Trees of depth two over named features, their sum's start, and the calibration of the sum."""

    features: list[str]
    start: float = 0.0
    nodes: list[tuple] = field(default_factory=list)  # (feature, cut, left, right), a leaf being a number
    slope: float = 1.0
    shift: float = 0.0

    def margin(self, x: np.ndarray) -> np.ndarray:
        def value(node, rows):
            if not isinstance(node, tuple):
                return np.full(len(rows), node)
            f, cut, left, right = node
            return np.where(rows[:, f] <= cut, value(left, rows), value(right, rows))

        return self.start + sum((value(t, x) for t in self.nodes), np.zeros(len(x)))

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.margin(x) + self.shift, -30, 30)))

    def expression(self, feature) -> Column:
        """The probability as a column; feature(name) gives a feature's column."""

        def of(node) -> Column:
            if not isinstance(node, tuple):
                return F.lit(float(node))
            f, cut, left, right = node
            return F.when(feature(self.features[f]) <= float(cut), of(left)).otherwise(of(right))

        total = F.lit(float(self.start))
        for t in self.nodes:
            total = total + of(t)
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-(total * self.slope + self.shift)))


def _stump(x, gradient, hessian, rows, ridge, least):
    """The best cut of some rows: (gain, feature, cut)."""
    best = (1e-9, None, None)
    g, h = gradient[rows], hessian[rows]
    whole = g.sum() ** 2 / (h.sum() + ridge)
    for f in range(x.shape[1]):
        values = x[rows, f]
        order = np.argsort(values, kind="stable")
        v, cg, ch = values[order], np.cumsum(g[order]), np.cumsum(h[order])
        at = np.flatnonzero(v[:-1] < v[1:])
        at = at[(at + 1 >= least) & (len(v) - at - 1 >= least)]
        if len(at):
            gain = cg[at] ** 2 / (ch[at] + ridge) + (cg[-1] - cg[at]) ** 2 / (ch[-1] - ch[at] + ridge) - whole
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (float(gain[k]), f, float((v[at[k]] + v[at[k] + 1]) / 2))
    return best


def fit_trees(x: np.ndarray, y: np.ndarray, features: list[str], rounds: int = 30, rate: float = 0.3, ridge: float = 1.0, least: int = 5) -> Trees:
    """Boosting on two quarters of the rows, calibration of the sum on a third; the last is left for thresholds."""
    own, third = np.arange(len(y)) % 4 < 2, np.arange(len(y)) % 4 == 2
    xt, yt = x[own], y[own].astype(float)
    share = np.clip(yt.mean(), 1e-3, 1 - 1e-3)
    model = Trees(features, float(np.log(share / (1 - share))))
    margin = np.full(len(yt), model.start)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-margin))
        gradient, hessian = yt - p, p * (1 - p)

        def grow(rows, depth, gradient=gradient, hessian=hessian):
            gain, f, cut = _stump(xt, gradient, hessian, rows, ridge, least) if depth else (0, None, None)
            if f is None:
                return float(rate * gradient[rows].sum() / (hessian[rows].sum() + ridge))
            low = xt[rows, f] <= cut
            return (f, cut, grow(rows[low], depth - 1), grow(rows[~low], depth - 1))

        tree = grow(np.arange(len(yt)), 2)
        model.nodes.append(tree)
        margin = model.margin(xt)
    rest = model.margin(x[third])
    if len(rest) and 0 < y[third].mean() < 1:
        from .fitting import fit_logistic

        model.shift, model.slope = map(float, fit_logistic(rest[:, None], y[third].astype(float), ridge=1e-3))
    return model
