"""Nearest points of many query points at once, and the join of two directories that it and the pair methods rest on.

Query points are kept in blocks along the curve, blocks in runs.  Cells meet runs, then blocks, and pages meet blocks, each
time only those that the rectangles leave; points then meet query points by an ordinary join on the page and on the block.
"""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.functions.bounds import SLACK, reach
from meetpoint.functions.geometry import axes, box_box_max, box_box_min, cols, np_norm
from meetpoint.operators.exhaustive import sent, top_k
from meetpoint.operators.result import CostReport, GroupResult
from meetpoint.operators.scans import box_scan
from meetpoint.plans.layout import Layout, make_blocks
from meetpoint.sources.points import mbr, written

#: Query points of a block, blocks of a run, and points that a task compares with a block at once.
BLOCK_POINTS, RUN_BLOCKS, CHUNK_POINTS = 256, 1024, 4096


def indexed(layout: Layout, q: DataFrame, block_points: int = BLOCK_POINTS) -> DataFrame:
    """q (q_id, c0.., more) with block_id: consecutive along the curve of the layout's workspace."""
    d = layout.d
    box = layout.box()
    return make_blocks(q, d, [float(v or 0.0) for v in box[:d]], [float(v or 1.0) for v in box[d:]], block_points)


def met_pages(layout: Layout, blocks: DataFrame, narrow: Callable[[DataFrame, str, str], DataFrame]) -> DataFrame:
    """(block_id, page_id, n, lo.., hi.., mlo.., mhi..) and what narrow adds; blocks: (block_id, c0..).

    narrow(rows, outer, node) keeps the pairs of rectangles lo, hi (of node) and mlo, mhi (of outer) that may matter.
    """
    d = layout.d
    m = [F.col(f"{s}{i}").alias(f"m{s}{i}") for s in ("lo", "hi") for i in range(d)]
    of_q, of_p = [f"m{s}{i}" for s in ("lo", "hi") for i in range(d)], [f"{s}{i}" for s in ("lo", "hi") for i in range(d)]
    keyed = blocks.withColumn("run", F.floor(F.col("block_id") / RUN_BLOCKS))
    inner = mbr(keyed, d, ["run", "block_id"]).select("run", "block_id", *m)
    outer = mbr(keyed, d, ["run"]).select("run", *m)
    cells = narrow(layout.cells.select("node_id", "n", *of_p).crossJoin(sent(outer)), "run", "node_id")
    cells = narrow(cells.select("run", "node_id", "n", *of_p).join(inner, "run"), "block_id", "node_id")
    return narrow(layout.pages.select("page_id", "node_id", "n", *of_p).join(cells.select("block_id", "node_id", *of_q), "node_id"), "block_id", "page_id")


def _boxes(d: int):
    return (cols(d, "lo"), cols(d, "hi")), (cols(d, "mlo"), cols(d, "mhi"))


def in_band(d: int, r0: float, r1: float) -> Callable[[DataFrame, str, str], DataFrame]:
    """Pairs of rectangles that may hold points at r0 <= distance < r1."""
    return lambda rows, outer, node: rows.where((box_box_min(*_boxes(d)) < r1) & (box_box_max(*_boxes(d)) >= r0))


def within_reach(d: int, k: int, metric: str = "l2") -> Callable[[DataFrame, str, str], DataFrame]:
    """Nodes no farther from a rectangle than the least radius that surely holds k points of each of its own; adds near."""

    def narrow(rows: DataFrame, outer: str, node: str) -> DataFrame:
        rows = rows.withColumn("near", box_box_min(*_boxes(d), metric)).withColumn("far", box_box_max(*_boxes(d), metric))
        own = Window.partitionBy(outer)
        upto = F.sum("n").over(own.orderBy("far", node).rowsBetween(Window.unboundedPreceding, Window.currentRow))
        radius = F.coalesce(F.min(F.when(F.col("upto") >= k, F.col("far"))).over(own), F.lit(float("inf")))
        return rows.withColumn("upto", upto).withColumn("radius", radius).where(F.col("near") <= reach(F.col("radius")))

    return narrow


def _nearest(k: int, d: int, metric: str):
    """Of some points and a block of query points: for each of these the k nearest, with those as near as the last."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        x, y = (np.stack([t.column(a).to_numpy() for a in axes(d)], 1) for t in (left, right))
        ids, qs = left.column("point_id").to_numpy(), right.column("q_id").to_numpy()
        step, out = max(1, 4_000_000 // max(1, len(x) * d)), []
        for i in range(0, len(y), step):
            dist = np_norm(y[i : i + step, None, :] - x[None], metric)
            last = np.partition(dist, k - 1, axis=1)[:, k - 1 : k] if len(x) > k else np.inf
            a, b = np.nonzero(dist <= last + 2 * SLACK)
            out.append((qs[i + a], ids[b], dist[a, b]))
        return pa.table([np.concatenate(c) for c in zip(*out, strict=True)], names=["group_id", "point_id", "total"])

    return run


def knn(layout: Layout, points: DataFrame, k: int, metric: str = "l2", block_points: int = BLOCK_POINTS, **more) -> GroupResult:
    """k nearest points of each query point. points: (group_id, c0..), a group each; nothing of them comes to the driver.

    Filters and weights, which the counts of the directory know nothing of, go through the box scan of groups of one.
    """
    if more or "w" in points.columns:
        out = box_scan(layout, points, k, ("box",), metric, **more)
        out.cost.method = "knn"
        return out
    d, began = layout.d, time.time()
    blocks = indexed(layout, points.select(F.col("group_id").cast("long").alias("q_id"), *axes(d)), block_points)
    pages = met_pages(layout, blocks, within_reach(d, k, metric))
    before = F.sum("n").over(Window.partitionBy("block_id").orderBy("near", "page_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("n")
    pages = written(pages.select("block_id", "node_id", "page_id", F.floor(before / CHUNK_POINTS).alias("chunk")), "near-pages")
    key, of_q = ["block_id", "chunk"], ["of_block", "of_chunk"]  # names of their own: both sides come of the same tables
    at = layout.leaf.select("page_id", "point_id", *axes(d)).join(sent(pages.drop("node_id")), "page_id").drop("page_id")
    asked = blocks.join(pages.select(*key).distinct(), "block_id").select("q_id", *axes(d), *[F.col(a).alias(b) for a, b in zip(key, of_q, strict=True)])
    rows = at.groupBy(*key).cogroup(asked.groupBy(*of_q)).applyInArrow(_nearest(k, d, metric), "group_id long, point_id long, total double")
    found = written(top_k(rows, k), "neighbours")
    tally = pages.agg(F.countDistinct("node_id"), F.countDistinct("page_id")).first()
    return GroupResult(found, CostReport("knn", cells_read=tally[0], cells_total=layout.cells.count(), pages_read=tally[1], waves=1, seconds=time.time() - began))
