"""Lower bounds of the total distance, as Columns and in numpy.

For any rectangle: box <= block <= sum <= least total inside, and centre <= sum.  A bound prunes only beyond reach(), so
that ties under the ranking (total rounded to 4 decimals, then id) are never lost.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from meetpoint.functions.geometry import np_box_min, np_norm

DECIMALS = 4
SLACK = 1e-4


def reach(best):
    """The bound up to which something may still rank among the best: Column or number."""
    return best * (1 + 1e-9) + SLACK


def lb_centre(dist_to_centre, n, total_at_centre):
    """Total >= n * distance to any point q - total of q, by the triangle inequality."""
    return n * dist_to_centre - total_at_centre


def lb_box(dist_to_box, n):
    """Every query point lies in the box."""
    return n * dist_to_box


def lb_pairs(acc, cnt, n, now):
    """Known distances, and for each query point not met yet the distance that the pairs have come to."""
    return acc + (n - cnt) * now


def lb_running(acc, rest):
    """Distances to the blocks done, and the block bound of the others only."""
    return acc + rest


def pair_threshold(acc: Column, cnt: Column, n: Column, best: Column) -> Column:
    """The pair distance from which a candidate can't come below best."""
    return (best - acc) / (n - cnt)


def np_lb_sum(lo: np.ndarray, hi: np.ndarray, q: np.ndarray, metric: str = "l2") -> np.ndarray:
    """For each rectangle (rows of lo, hi), the sum of its least distances to the query points."""
    out = np.zeros(len(lo))
    step = max(1, 2_000_000 // max(1, len(lo) * lo.shape[1]))
    for i in range(0, len(q), step):
        part = q[i : i + step]
        out += np_box_min(lo[:, None], hi[:, None], part[None], part[None], metric).sum(axis=1)
    return out


def np_lb_block(lo, hi, sizes, blo, bhi, metric: str = "l2") -> np.ndarray:
    """For each rectangle, the sum over blocks of size times least distance."""
    return (np_box_min(lo[:, None], hi[:, None], blo[None], bhi[None], metric) * sizes).sum(axis=1)


def np_lb_tangent(lo: np.ndarray, hi: np.ndarray, q: np.ndarray, centre: np.ndarray, steps: int = 2) -> np.ndarray:
    """For one rectangle: the total is convex, so each tangent plane's minimum over the rectangle is a bound (l2).

    Tangents are laid at the centre, clamped to the rectangle, and at steps against the gradient.
    """
    x, best = np.clip(centre, lo, hi), 0.0
    for k in range(steps + 1):
        gap = x - q
        d = np.sqrt((gap * gap).sum(axis=1))
        g = (gap / np.where(d > 0, d, 1.0)[:, None]).sum(axis=0)  # any subgradient: 0 for a query point at x
        best = max(best, d.sum() + np.where(g > 0, g * (lo - x), g * (hi - x)).sum())
        x = np.clip(x - np.sign(g) * (hi - lo) / 4 ** (k + 1), lo, hi)
    return best


def seed_best(uppers: np.ndarray, counts: np.ndarray, k: int) -> float:
    """k-th smallest upper bound, cells counted with their points. Not valid where points are filtered later."""
    order = np.argsort(uppers)
    at = np.searchsorted(np.cumsum(counts[order]), k)
    return float(uppers[order][at]) if at < len(order) else float("inf")


def totals_rounded(total: Column) -> Column:
    return F.round(total, DECIMALS)


def merge_threshold(cursors):
    """Sum of what each stream has come to: a point that no stream has given yet totals at least this."""
    return float(np.sum(cursors))


__all__ = ["np_norm", "lb_box", "lb_centre", "lb_pairs", "lb_running", "merge_threshold", "np_lb_block", "np_lb_sum", "np_lb_tangent", "pair_threshold", "reach", "seed_best", "totals_rounded"]
