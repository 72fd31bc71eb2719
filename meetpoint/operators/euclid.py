"""Euclidean contrasts: the point of least total distance in the plane, and the smallest enclosing circle."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame


def weber(points: DataFrame, iterations: int = 60) -> DataFrame:
    """``query_id, x, y, total``: weighted geometric median by damped re-weighting from the centre of gravity."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        p, w = pdf[["px", "py"]].to_numpy(float) / 100, pdf["w"].to_numpy(float)
        cost = lambda c: float((w * np.hypot(*(p - c).T)).sum())
        c = np.average(p, axis=0, weights=w) if w.sum() else p.mean(axis=0)
        for _ in range(iterations):
            d = np.maximum(np.hypot(*(p - c).T), 1e-9)
            c = np.average(p, axis=0, weights=w / d) if w.sum() else c
        at_point = min(range(len(p)), key=lambda k: (cost(p[k]), k))
        if cost(p[at_point]) <= cost(c):
            c = p[at_point]
        return pd.DataFrame({"query_id": [pdf["query_id"].iloc[0]], "x": [c[0]], "y": [c[1]], "total": [cost(c)]})

    return points.select("query_id", "px", "py", "w").groupBy("query_id").applyInPandas(solve, "query_id long, x double, y double, total double")


def enclosing_circle(points: DataFrame) -> DataFrame:
    """``query_id, x, y, radius``: the smallest circle around each group."""

    def around(a, b, c=None):
        if c is None:
            centre = (a + b) / 2
        else:
            (bx, by), (cx, cy) = b - a, c - a
            d = 2 * (bx * cy - by * cx)
            if abs(d) < 1e-12:
                return None
            centre = a + np.array([cy * (bx * bx + by * by) - by * (cx * cx + cy * cy), bx * (cx * cx + cy * cy) - cx * (bx * bx + by * by)]) / d
        return centre, max(math.dist(centre, x) for x in (a, b, *(() if c is None else (c,))))

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        p = np.unique(pdf[["px", "py"]].to_numpy(float) / 100, axis=0)
        p = p[np.random.default_rng(0).permutation(len(p))]
        out = lambda x, c: math.dist(x, c[0]) > c[1] * (1 + 1e-12) + 1e-9
        best = (p[0], 0.0)
        for i in range(1, len(p)):
            if out(p[i], best):
                best = (p[i], 0.0)
                for j in range(i):
                    if out(p[j], best):
                        best = around(p[i], p[j])
                        for k in range(j):
                            if out(p[k], best):
                                best = around(p[i], p[j], p[k]) or best
        return pd.DataFrame({"query_id": [pdf["query_id"].iloc[0]], "x": [best[0][0]], "y": [best[0][1]], "radius": [best[1]]})

    return points.select("query_id", "px", "py").groupBy("query_id").applyInPandas(solve, "query_id long, x double, y double, radius double")
