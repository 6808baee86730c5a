"""A sieve before the methods: of points by many query points, those that a lower bound leaves within reach of the answer.

A group's query points are gathered in cells of a grid, of which only weights and centres of mass are kept.  A norm is convex,
so the weighted distances to these centres never add up to more than those to the query points (Jensen); and the sum is
convex in the point, so a tangent plane laid at a page's middle bounds it over the page.  Totals of a few points of the pages
of least bound are exact upper bounds.  Every point whose bound is within reach() of the k-th of these stays, so that answers
are exact, ties included; the methods then run on what stays.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.functions.bounds import reach
from meetpoint.functions.geometry import axes, np_totals
from meetpoint.operators.exhaustive import complete_groups, sent, top_k
from meetpoint.operators.result import Best
from meetpoint.plans.layout import Layout
from meetpoint.sources.points import mbr, written

#: From so many pairs of a point and a query point on, in so many groups at most.
PAIRS, GROUPS = 100_000_000, 64
#: Cells of the grid along an axis of two, and how many of them make one of the coarse grid; centres of all groups together.
SIDE, FOLD, CENTRES = 128, 8, 262_144


def _centres(q: DataFrame, groups: DataFrame, d: int, n: int) -> dict:
    """For each group, centres of mass and weights of its query points, in coarse and in fine cells."""
    side = int(max(FOLD, min(SIDE ** (2 / d), (CENTRES / n) ** (1 / d)))) // FOLD * FOLD
    at = [F.least(F.lit(side - 1), F.floor((F.col(f"q{i}") - F.col(f"mlo{i}")) / F.greatest(F.col(f"mhi{i}") - F.col(f"mlo{i}"), F.lit(1e-9)) * side)).cast("int").alias(f"a{i}") for i in range(d)]
    cells = q.where("w > 0").join(F.broadcast(groups.select("group_id", *axes(d, "mlo"), *axes(d, "mhi"))), "group_id").select("group_id", "w", *[(F.col(f"q{i}") * F.col("w")).alias(f"s{i}") for i in range(d)], *at)
    rows = cells.groupBy("group_id", *axes(d, "a")).agg(F.sum("w").alias("w"), *[F.sum(f"s{i}").alias(f"s{i}") for i in range(d)]).toArrow()
    g, w = (np.asarray(rows.column(c)) for c in ("group_id", "w"))
    s, a = (np.stack([np.asarray(rows.column(f"{p}{i}")) for i in range(d)], 1) for p in ("s", "a"))
    out = {}
    for v in np.unique(g):
        own = g == v
        _, cell = np.unique(a[own] // FOLD, axis=0, return_inverse=True)
        cell = cell.ravel()
        cw = np.bincount(cell, w[own])
        cm = np.stack([np.bincount(cell, s[own, i]) for i in range(d)], 1) / cw[:, None]
        out[int(v)] = (cm, cw, s[own] / w[own, None], w[own])
    return out


def _page_bounds(d: int, state):
    def run(batches):
        for b in batches:
            lo, hi = (np.stack([np.asarray(b.column(f"{p}{i}")) for i in range(d)], 1) for p in ("lo", "hi"))
            page, mid = np.asarray(b.column("page_id")), (lo + hi) / 2
            for key, (m, w, _, _) in state.value.items():
                lb = np.zeros(len(mid))
                step = max(1, 100_000 // len(m))
                for i in range(0, len(mid), step):
                    gap = mid[i : i + step, None, :] - m[None]
                    dist = np.sqrt((gap * gap).sum(axis=2))
                    slope = np.einsum("ijk,ij->ik", gap, w / np.where(dist > 0, dist, 1.0))
                    half = (hi - lo)[i : i + step] / 2
                    lb[i : i + step] = dist @ w - (np.abs(slope) * half).sum(axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(mid), key)), pa.array(page), pa.array(lb)], ["group_id", "page_id", "lb"])

    return run


def _point_bounds(d: int, state):
    """lb of points; those beyond their bar go."""

    def run(batches):
        for b in batches:
            g, bar, x = np.asarray(b.column("group_id")), np.asarray(b.column("bar")), np.stack([np.asarray(b.column(a)) for a in axes(d)], 1)
            lb = np.full(len(g), np.inf)
            for key in np.unique(g):
                cm, cw, m, w = state.value[key]
                at = np.flatnonzero(g == key)
                at = at[np_totals(x[at], cm, w=cw) <= bar[at]]
                lb[at] = np_totals(x[at], m, w=w)
            keep = np.flatnonzero(lb <= bar)
            yield pa.RecordBatch.from_arrays([pa.array(g[keep]), b.column("point_id").take(pa.array(keep)), *[pa.array(x[keep, i]) for i in range(d)], pa.array(lb[keep])], ["group_id", "point_id", *axes(d), "lb"])

    return run


def sifted(layout: Layout, q: DataFrame, groups: DataFrame, k: int, metric: str = "l2", objective: str = "sum", **more) -> Layout:
    """The layout of the points that may be among the k of a group, or the layout itself where no sieve is of use.

    q: query_frame(), groups: describe() of it; more: filters of the caller, which the bars know nothing of.
    """
    d = layout.d
    if layout.sifted or metric != "l2" or objective != "sum" or any(v is not None for v in more.values()):
        return layout
    n = groups.agg(F.count("*"), F.sum("rows"), F.min("n")).first()
    points = layout.cells.agg(F.sum("n")).first()[0] or 0
    if not n[0] or n[0] > GROUPS or not n[2] or points * n[1] < PAIRS:
        return layout
    spark = layout.leaf.sparkSession
    state = spark.sparkContext.broadcast(_centres(q, groups, d, n[0]))
    boxes = layout.pages.select("page_id", *axes(d, "lo"), *axes(d, "hi"))
    pages = written(boxes.mapInArrow(_page_bounds(d, state), "group_id long, page_id long, lb double"), "page-bounds")
    bounded = f"group_id long, point_id long, {', '.join(f'{a} double' for a in axes(d))}, lb double"
    most = -(-4 * k // layout.page_points) + 4
    heads = pages.withColumn("r", F.row_number().over(Window.partitionBy("group_id").orderBy("lb", "page_id"))).where(F.col("r") <= most)
    heads = layout.leaf.join(sent(heads.select("group_id", "page_id", F.lit(float("inf")).alias("bar"))), "page_id").select("group_id", "bar", "point_id", *axes(d))
    first = heads.mapInArrow(_point_bounds(d, state), bounded).withColumn("r", F.row_number().over(Window.partitionBy("group_id").orderBy("lb", "point_id"))).where(F.col("r") <= 2 * k)
    best = Best(k)
    for r in top_k(complete_groups(first.select("group_id", "point_id", *axes(d)), q, d), k).collect():
        best.add(r.group_id, r.point_id, r.td)
    best.trim()
    bars = spark.createDataFrame([(g, float(reach(best.bar(g)))) for g in state.value], "group_id long, bar double")
    near = pages.join(F.broadcast(bars), "group_id").where(F.col("lb") <= F.col("bar")).select("group_id", "page_id", "bar")
    left = layout.leaf.join(sent(near), "page_id").select("group_id", "bar", "point_id", *axes(d)).mapInArrow(_point_bounds(d, state), bounded)
    leaf = written(layout.leaf.join(sent(written(left.select("point_id").distinct(), "sifted-ids")), "point_id", "left_semi").select(*layout.leaf.columns), "sifted")
    own = written(mbr(leaf, d, ["page_id", "node_id"]).coalesce(1), "sifted-pages")
    cells = own.groupBy("node_id").agg(F.sum("n").alias("n"), *[F.min(f"lo{i}").alias(f"lo{i}") for i in range(d)], *[F.max(f"hi{i}").alias(f"hi{i}") for i in range(d)])
    return replace(layout, leaf=leaf, pages=own, cells=written(cells.coalesce(1), "sifted-cells"), space=layout.box(), sifted=True)
