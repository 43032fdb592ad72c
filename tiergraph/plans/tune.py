"""Learned choice of the numbers of slices, strips and dices."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class RuntimeModel:
    """Runtime as a polynomial in p, q and r: an intercept and one coefficient for each triple of exponents."""

    exponents: list[tuple[int, int, int]]
    weights: np.ndarray
    scale: tuple[float, float, float]

    def predict(self, p, q, r):
        x = [np.asarray(v, float) / s for v, s in zip((p, q, r), self.scale, strict=True)]
        return self.weights[0] + sum(w * x[0] ** i * x[1] ** j * x[2] ** k for w, (i, j, k) in zip(self.weights[1:], self.exponents, strict=True))

    def gradient_hessian(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        g, h = np.zeros(3), np.zeros((3, 3))
        s = np.array(self.scale)
        x = v / s
        for w, e in zip(self.weights[1:], self.exponents, strict=True):
            e = np.array(e, float)
            for a in range(3):
                if e[a]:
                    da = e.copy()
                    da[a] -= 1
                    g[a] += w * e[a] * np.prod(x**da) / s[a]
                    for b in range(3):
                        if da[b]:
                            db = da.copy()
                            db[b] -= 1
                            h[a, b] += w * e[a] * da[b] * np.prod(x**db) / s[a] / s[b]
        return g, h


def fit(samples: DataFrame, orders: tuple[int, int, int] = (2, 2, 2), from_zero: bool = False, ridge: float = 1e-10) -> RuntimeModel:
    """Least squares over samples (p, q, r, t): the normal equations are sums over the samples, only they reach the
    driver. Exponents start at 1, or at 0 with `from_zero`."""
    low = 0 if from_zero else 1
    exps = [e for e in product(*(range(low, o + 1) for o in orders)) if e != (0, 0, 0)]
    top = samples.agg(*[F.max(c) for c in "pqr"]).first()
    scale = tuple(float(v or 1) for v in top)
    feats = [F.lit(1.0), *[F.pow(F.col("p") / scale[0], F.lit(i)) * F.pow(F.col("q") / scale[1], F.lit(j)) * F.pow(F.col("r") / scale[2], F.lit(k)) for i, j, k in exps]]
    n = len(feats)
    named = samples.select(*[f.alias(f"f{k}") for k, f in enumerate(feats)], F.col("t").cast("double").alias("t"))
    sums = named.agg(*[F.sum(F.col(f"f{a}") * F.col(f"f{b}")) for a in range(n) for b in range(a, n)], *[F.sum(F.col(f"f{a}") * F.col("t")) for a in range(n)]).first()
    gram, k = np.zeros((n, n)), 0
    for a in range(n):
        for b in range(a, n):
            gram[a, b] = gram[b, a] = sums[k]
            k += 1
    weights = np.linalg.solve(gram + ridge * np.trace(gram) / n * np.eye(n), np.array([float(x) for x in sums[k:]]))
    return RuntimeModel(exps, weights, scale)


def minimize(model: RuntimeModel, bounds: list[tuple[int, int]], starts: int = 27, rounds: int = 60) -> tuple[tuple[int, int, int], float]:
    """Least predicted runtime in the box, by successive convex approximation: around each point the quadratic of the
    model is made convex (negative curvature is lifted), minimized and projected; then integers near by are searched."""
    low, high = (np.array(x, float) for x in zip(*bounds, strict=True))
    axes = [np.unique(np.linspace(a, b, 3)) for a, b in zip(low, high, strict=True)]
    best, at = np.inf, low
    for start in list(product(*axes))[:starts]:
        v = np.array(start, float)
        value = float(model.predict(*v))
        for _ in range(rounds):
            g, h = model.gradient_hessian(v)
            eig, vec = np.linalg.eigh(h)
            convex = vec @ np.diag(np.maximum(np.abs(eig), 1e-9 + 1e-6 * np.abs(eig).max())) @ vec.T
            step, moved = -np.linalg.solve(convex, g), False
            for t in (1.0, 0.5, 0.25, 0.1, 0.02):
                w = np.clip(v + t * step, low, high)
                if (f := float(model.predict(*w))) < value - 1e-12:
                    v, value, moved = w, f, True
                    break
            if not moved:
                break
        if value < best:
            best, at = value, v
    point = tuple(int(x) for x in np.clip(np.round(at), low, high))
    cost = float(model.predict(*point))
    while True:  # integer neighbours and box corners of one axis
        near = {tuple(int(x) for x in np.clip(np.array(point) + d, low, high)) for d in product((-1, 0, 1), repeat=3)}
        near |= {tuple(int(b[0 if e == 0 else 1]) if a == k else point[a] for a, b in enumerate(bounds)) for k in range(3) for e in (0, 1)}
        c, n = min((float(model.predict(*x)), x) for x in near)
        if c >= cost - 1e-12:
            return point, cost
        point, cost = n, c
