"""Closest pairs: k of them, those in a band of distances, and the method that accumulates them by point."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetpoint.functions.bounds import lb_pairs, pair_threshold, reach
from meetpoint.functions.geometry import axes, cols, point_box_min, point_dist
from meetpoint.operators.exhaustive import query_frame, sent, top_k
from meetpoint.operators.neighbours import in_band, indexed, met_pages
from meetpoint.operators.result import Best, CostReport, GroupResult
from meetpoint.operators.scans import describe
from meetpoint.operators.sieve import sifted
from meetpoint.plans.layout import Layout
from meetpoint.sources.points import written


def pairs_in_band(layout: Layout, q: DataFrame, r0: float, r1: float) -> DataFrame:
    """(point_id, q_no, d): pairs with r0 <= d < r1. q: numbered(). Cells, pages and blocks out of the band never meet."""
    d = layout.d
    blocks = q.select("block_id", *[F.col(f"q{i}").alias(a) for i, a in enumerate(axes(d))])
    met = met_pages(layout, blocks, in_band(d, r0, r1)).select("page_id", "block_id", *axes(d, "mlo"), *axes(d, "mhi"))
    near = layout.leaf.join(met, "page_id").where(point_box_min(cols(d), cols(d, "mlo"), cols(d, "mhi")) < r1).select("block_id", "point_id", *axes(d))
    dist = point_dist(cols(d), cols(d, "q"))
    return near.join(q, "block_id").select("point_id", "q_no", dist.alias("d")).where((F.col("d") >= r0) & (F.col("d") < r1))


def numbered(layout: Layout, queries: DataFrame, block_points: int = 64) -> DataFrame:
    """(group_id, q0.., w, q_no, block_id) of queries (q_id?, c0..): the index on the query points."""
    d = layout.d
    rows = queries.select(*(["q_id"] if "q_id" in queries.columns else []), *axes(d))
    if "q_id" not in queries.columns:
        rows = rows.withColumn("q_id", F.monotonically_increasing_id())
    blocks = indexed(layout, rows, block_points)
    return blocks.select(F.lit(0).cast("long").alias("group_id"), *[F.col(a).alias(f"q{i}") for i, a in enumerate(axes(d))], F.lit(1.0).alias("w"), F.col("q_id").alias("q_no"), "block_id")


def first_radius(layout: Layout, k: int) -> float:
    """About the distance within which a point of an even spread has k others."""
    d = layout.d
    row = layout.cells.agg(F.sum("n"), *[F.max(f"hi{i}") - F.min(f"lo{i}") for i in range(d)]).first()
    side = max([x for x in row[1:] if x] or [1.0])
    return max(1e-9, side * (k / max(1, row[0] or 1)) ** (1 / d))


def closest_pairs(layout: Layout, queries: DataFrame, k: int) -> DataFrame:
    """(rk, point_id, q_id, d) of the k closest pairs; queries: (q_id, c0..). The radius doubles until k pairs are within."""
    q = numbered(layout, queries)
    total = (layout.cells.agg(F.sum("n")).first()[0] or 0) * q.count()
    r = first_radius(layout, k)
    while True:
        near = pairs_in_band(layout, q, 0.0, r).select("point_id", F.col("q_no").alias("q_id"), F.round("d", 4).alias("d"))
        top = near.orderBy("d", "point_id", "q_id").limit(k).collect()
        if len(top) >= min(k, total):
            break
        r *= 2
    return layout.leaf.sparkSession.createDataFrame([(i + 1, *t) for i, t in enumerate(map(tuple, top))], "rk int, point_id long, q_id long, d double")


def pair_accumulate(layout: Layout, queries: DataFrame, k: int = 1, band_growth: float = 1.5, max_pairs: int | None = None, max_state: int | None = None, max_bands: int = 80, first: float | None = None) -> GroupResult:
    """Pairs in ascending bands; a point with a pair for each query point is complete.

    Before k are complete every point met counts; then no new one, and those out of reach by the pairs still to come go.
    Beyond max_pairs or max_state, if given, the status is 'aborted' and asking for the answer raises.
    """
    spark, began = layout.leaf.sparkSession, time.time()
    first = first or first_radius(layout, 4 * k)
    asked = query_frame(queries.select(*axes(layout.d)), layout.d)
    layout = sifted(layout, asked, describe(asked, layout.d), k)
    q = numbered(layout, queries)
    n = q.count()
    cost, best = CostReport("pair_accumulate", cells_total=layout.cells.count()), Best(k)
    points = layout.cells.agg(F.sum("n")).first()[0] or 0
    state = spark.createDataFrame([], "point_id long, cnt long, acc double")
    r0, r1 = 0.0, first
    closed = False
    for _ in range(max_bands):
        band = pairs_in_band(layout, q, r0, r1).groupBy("point_id").agg(F.count("*").alias("cnt"), F.sum("d").alias("acc"))
        if closed:
            band = band.join(sent(state.select("point_id")), "point_id", "left_semi")
        new = written(state.unionByName(band).groupBy("point_id").agg(F.sum("cnt").alias("cnt"), F.sum("acc").alias("acc")), "pair-state")
        before = cost.pairs
        whole = new.where(F.col("cnt") >= n)
        for r in top_k(whole.select(F.lit(0).cast("long").alias("group_id"), "point_id", F.col("acc").alias("total")), k).collect():
            best.add(0, r.point_id, r.td)
        best.trim()
        bar = float(reach(best.bar(0)))
        state = new.where(F.col("cnt") < n)
        closed = n * r1 > bar  # what has no pair yet totals n * r1 at least
        if closed:
            state = state.where(lb_pairs(F.col("acc"), F.col("cnt"), F.lit(n), F.lit(r1)) <= bar)
        row = state.agg(F.count("*"), F.max(pair_threshold(F.col("acc"), F.col("cnt"), F.lit(n), F.lit(bar)))).first()
        tally = new.agg(F.count("*"), F.sum("cnt")).first()
        cost.pairs = max(before, int(tally[1] or 0)) if not closed else before + int(band.agg(F.sum("cnt")).first()[0] or 0)
        cost.waves, cost.state_peak = cost.waves + 1, max(cost.state_peak, int(tally[0]))
        cost.trace.append((r1, best.bar(0)))
        if (closed and (not row[0] or r1 >= row[1])) or (not closed and not row[0] and int(tally[0]) >= points):
            break
        if (max_pairs and cost.pairs > max_pairs) or (max_state and tally[0] > max_state):
            cost.status = "aborted"
            break
        r0, r1 = r1, r1 * band_growth if not closed else min(r1 * band_growth, row[1] * (1 + 1e-9) + 1e-9)
    else:
        cost.status = "aborted"
    cost.seconds = time.time() - began
    return GroupResult(best.frame(spark), cost)
