"""Distances between points and rectangles as Columns (whole-stage codegen: flat coordinates, no arrays) and in numpy.

A point is a list of Columns, a rectangle a pair of such lists. Metrics: l2, l1, linf.
"""

from __future__ import annotations

from functools import reduce
from operator import add

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

METRICS = ("l2", "l1", "linf")


def axes(d: int, prefix: str = "c") -> list[str]:
    return [f"{prefix}{i}" for i in range(d)]


def cols(d: int, prefix: str = "c", table: str = "") -> list[Column]:
    return [F.col(f"{table}.{a}" if table else a) for a in axes(d, prefix)]


def _norm(gaps: list[Column], metric: str) -> Column:
    if metric == "l2":
        return F.sqrt(reduce(add, [g * g for g in gaps]))
    if metric == "l1":
        return reduce(add, [F.abs(g) for g in gaps])
    if metric == "linf":
        return F.greatest(*[F.abs(g) for g in gaps]) if len(gaps) > 1 else F.abs(gaps[0])
    raise ValueError(f"metric {metric}")


def point_dist(a: list[Column], b: list[Column], metric: str = "l2") -> Column:
    return _norm([x - y for x, y in zip(a, b, strict=True)], metric)


def point_box_min(p: list[Column], lo: list[Column], hi: list[Column], metric: str = "l2") -> Column:
    return _norm([F.greatest(x_lo - x, x - x_hi, F.lit(0.0)) for x, x_lo, x_hi in zip(p, lo, hi, strict=True)], metric)


def box_box_min(a: tuple[list[Column], list[Column]], b: tuple[list[Column], list[Column]], metric: str = "l2") -> Column:
    return _norm([F.greatest(al - bh, bl - ah, F.lit(0.0)) for al, ah, bl, bh in zip(*a, *b, strict=True)], metric)


def box_box_max(a: tuple[list[Column], list[Column]], b: tuple[list[Column], list[Column]], metric: str = "l2") -> Column:
    return _norm([F.greatest(F.abs(ah - bl), F.abs(bh - al)) for al, ah, bl, bh in zip(*a, *b, strict=True)], metric)


def np_norm(gaps: np.ndarray, metric: str = "l2") -> np.ndarray:
    """Norms along the last axis."""
    if metric == "l2":
        return np.sqrt((gaps * gaps).sum(axis=-1))
    return np.abs(gaps).sum(axis=-1) if metric == "l1" else np.abs(gaps).max(axis=-1)


def np_box_min(lo: np.ndarray, hi: np.ndarray, lo2: np.ndarray, hi2: np.ndarray, metric: str = "l2") -> np.ndarray:
    """Least distances between rectangles (a point is a rectangle with lo = hi); shapes broadcast."""
    return np_norm(np.maximum(np.maximum(lo - hi2, lo2 - hi), 0.0), metric)


def np_dists(points: np.ndarray, queries: np.ndarray, metric: str = "l2") -> np.ndarray:
    """Distances of each point to each query, an axis at a time: no array of gaps of all axes is built."""
    out = None
    for i in range(points.shape[1]):
        gap = points[:, i, None] - queries[None, :, i]
        np.multiply(gap, gap, out=gap) if metric == "l2" else np.abs(gap, out=gap)
        if out is None:
            out = gap
        elif metric == "linf":
            np.maximum(out, gap, out=out)
        else:
            out += gap
    return np.sqrt(out, out=out) if metric == "l2" else out


def np_totals(points: np.ndarray, queries: np.ndarray, metric: str = "l2", step: int = 65_536, w: np.ndarray | None = None) -> np.ndarray:
    """Sum of the (weighted) distances of each point to all queries, a block that fits the cache at a time."""
    out = np.zeros(len(points))
    for j in range(0, len(queries), step):
        y = queries[j : j + step]
        rows = max(1, step // len(y))
        for i in range(0, len(points), rows):
            dist = np_dists(points[i : i + rows], y, metric)
            out[i : i + rows] += dist.sum(axis=1) if w is None else np.einsum("ij,j->i", dist, w[j : j + step])
    return out
