"""Methods that merge streams: per query point, per block of query points; and the block box scan."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.functions.bounds import SLACK, lb_running, np_lb_block, reach
from meetpoint.functions.geometry import axes, box_box_min, cols, np_box_min, np_totals, point_box_min
from meetpoint.operators.exhaustive import complete, complete_groups, query_frame, sent, top_k, totals
from meetpoint.operators.neighbours import knn
from meetpoint.operators.result import Best, CostReport, GroupResult
from meetpoint.operators.scans import box_scan, describe
from meetpoint.operators.sieve import sifted
from meetpoint.plans.layout import Layout
from meetpoint.sources.points import unwritten, written

#: Query points held by each task of the leaf kernel; beyond it blocks are joined step by step.
KERNEL_POINTS = 4_000_000
#: Pairs of a candidate's position and a query point up to which a step of the leaf takes further blocks.
STEP_PAIRS = 2_000_000_000


def point_merge(layout: Layout, queries: DataFrame, k: int = 1, batch: int = 8, growth: int = 2, max_rounds: int = 24, **more) -> GroupResult:
    """Neighbours of every query point, depth doubling; done when the depths' distances add up to the k-th total."""
    spark, d, began = layout.leaf.sparkSession, layout.d, time.time()
    q = query_frame(queries, d)
    q = q.withColumn("cursor", F.row_number().over(Window.partitionBy("group_id").orderBy(*[f"q{i}" for i in range(d)])) + F.col("group_id") * F.lit(1 << 24)).persist()
    layout = sifted(layout, q, describe(q, d), k, **more)
    n_points = layout.cells.agg(F.sum("n")).first()[0] or 0
    best, cost, live = Best(k), CostReport("point_merge"), sorted(r.group_id for r in q.select("group_id").distinct().collect())
    depth = max(batch, k)
    for _ in range(max_rounds):
        if not live:
            break
        own = q.where(F.col("group_id").isin(live))
        near = knn(layout, own.select(F.col("cursor").alias("group_id"), *[F.col(f"q{i}").alias(a) for i, a in enumerate(axes(d))]), depth, **more)
        met = near.df.select(F.col("group_id").alias("cursor"), "point_id", "rk", "td").join(sent(own.select("cursor", "group_id", "w")), "cursor").persist()
        reached = met.groupBy("group_id", "cursor", "w").agg(F.max("td").alias("t"), F.count("*").alias("c"))
        rows = reached.groupBy("group_id").agg(F.sum((F.col("t") - SLACK) * F.col("w")).alias("T"), F.min("c").alias("c")).collect()
        candidates = met.select("group_id", "point_id").distinct()  # a point comes through several cursors
        at = layout.leaf.join(sent(candidates), "point_id").select("group_id", "point_id", *axes(d))
        for r in top_k(totals(at, own.drop("cursor"), d), k).collect():
            best.add(r.group_id, r.point_id, r.td)
        best.trim()
        cost.waves, cost.depth, cost.points_evaluated = cost.waves + 1, depth, cost.points_evaluated + candidates.count()
        cost.cells_read += near.cost.cells_read
        met.unpersist()
        live = [r.group_id for r in rows if not (r.T >= reach(best.bar(r.group_id)) or r.c >= min(depth, n_points) == n_points)]
        depth *= growth
    cost.status = "complete" if not live else "aborted"
    cost.seconds = time.time() - began
    return GroupResult(best.frame(spark), cost)


def point_merge_disk(layout: Layout, queries: DataFrame, k: int = 1, batch: int = 64, growth: int = 4, max_pairs: int | None = None, max_rounds: int = 24) -> GroupResult:
    """point_merge() of one group that stays in a table: a cursor for each of its points, none of them on the driver.

    A baseline: each round holds depth neighbours of every query point. Beyond max_pairs of them, if given, it is stopped.
    """
    spark, d, began = layout.leaf.sparkSession, layout.d, time.time()
    # query points at one position have one cursor between them
    q = written(queries.groupBy(*axes(d)).agg(F.count("*").cast("double").alias("w")).withColumn("cursor", F.monotonically_increasing_id()), "cursors")
    asked = query_frame(q, d)
    layout = sifted(layout, asked, describe(asked, d), k)
    n, n_points = q.count(), layout.cells.agg(F.sum("n")).first()[0] or 0
    best, cost, depth, known = Best(k), CostReport("point_merge_disk", status="aborted"), max(batch, k), None
    for _ in range(max_rounds):
        if max_pairs and n * depth > max_pairs:
            break
        near = knn(layout, q.select(F.col("cursor").alias("group_id"), *axes(d)), depth)
        reached = near.df.groupBy(F.col("group_id").alias("cursor")).agg(F.max("td").alias("t"), F.count("*").alias("c"))
        row = reached.join(q.select("cursor", "w"), "cursor").agg(F.sum((F.col("t") - SLACK) * F.col("w")), F.min("c")).first()
        ids = written(near.df.select("point_id").distinct(), "met")
        new = ids if known is None else ids.join(known, "point_id", "left_anti")
        got = complete_groups(_at(layout, new).withColumn("group_id", F.lit(0).cast("long")), asked, d)
        for r in top_k(got, k).collect():
            best.add(0, r.point_id, r.td)
        best.trim()
        cost.waves, cost.depth, cost.pairs, cost.cells_read = cost.waves + 1, depth, n * min(depth, n_points), cost.cells_read + near.cost.cells_read
        known = ids
        cost.points_evaluated = known.count()  # a deeper round meets what the one before met
        cost.trace.append((row[0] or 0.0, best.bar(0)))
        if not n or (row[1] or 0) >= n_points or row[0] >= reach(best.bar(0)):
            cost.status = "complete"
            break
        depth *= growth
    cost.seconds = time.time() - began
    return GroupResult(best.frame(spark), cost)


def _as_groups(blocks: DataFrame, d: int) -> DataFrame:
    return blocks.select(F.col("block_id").alias("group_id"), *axes(d))


def _at(layout: Layout, ids: DataFrame) -> DataFrame:
    return layout.leaf.join(sent(ids), "point_id", "left_semi").select("point_id", *axes(layout.d))


def block_merge(layout: Layout, blocks: DataFrame, k: int = 1, batch: int = 64, growth: int = 4, accumulate: str = "eager", memo: bool = True, max_rounds: int = 16) -> GroupResult:
    """Group neighbours of every block, depth growing, until the blocks' thresholds add up to the k-th total.

    blocks: (q_id, c0.., block_id).  'eager' totals every candidate over all query points in one scan of them; 'lazy' first
    those that the blocks' known distances and thresholds leave as the best, then what these leave within reach.
    """
    spark, d, began = layout.leaf.sparkSession, layout.d, time.time()
    asked = query_frame(blocks.select(*axes(d)), d)
    layout = sifted(layout, asked, describe(asked, d), k)
    n_points = layout.cells.agg(F.sum("n")).first()[0] or 0
    best, cost, depth, known = Best(k), CostReport("block_merge"), max(batch, k), None
    m = blocks.select("block_id").distinct().count()
    for _ in range(max_rounds):
        inner = box_scan(layout, _as_groups(blocks, d), depth)
        met = inner.df.select(F.col("group_id").alias("block_id"), "point_id", "td").persist()
        cursors = met.groupBy("block_id").agg(F.max("td").alias("t"), F.count("*").alias("c")).persist()
        rows = cursors.collect()
        done = all(r.c >= n_points for r in rows)
        threshold = float("inf") if done else sum(r.t - SLACK for r in rows)
        pending = met.select("point_id").distinct()
        if known is not None and memo:
            pending = pending.join(known, "point_id", "left_anti")
        steps = [pending]
        if accumulate == "lazy":
            t_all = float(sum(r.t for r in rows))
            lower = met.join(F.broadcast(cursors), "block_id").groupBy("point_id").agg((F.sum(F.col("td") - F.col("t")) + F.lit(t_all) - m * SLACK).alias("lower")).join(pending, "point_id", "left_semi").persist()
            firsts = [r.point_id for r in lower.orderBy("lower", "point_id").limit(4 * k).collect()]
            steps = [lower.where(F.col("point_id").isin(firsts)).select("point_id"), lower.where(~F.col("point_id").isin(firsts))]
        for i, ids in enumerate(steps):
            if i:
                ids = ids.where(F.col("lower") <= float(reach(best.bar(0)))).select("point_id")
            got = complete(_at(layout, ids), blocks, d).select(F.lit(0).cast("long").alias("group_id"), "point_id", "total")
            cost.points_evaluated += ids.count()
            for r in top_k(got, k).collect():
                best.add(0, r.point_id, r.td)
            best.trim()
        ids = met.select("point_id").distinct()
        known = ids if known is None else known.unionByName(ids).distinct()
        known = written(known, "known")
        cost.waves, cost.depth, cost.cells_read = cost.waves + 1, depth, cost.cells_read + inner.cost.cells_read
        cost.trace.append((threshold, best.bar(0)))
        met.unpersist()
        if threshold >= reach(best.bar(0)) or done:
            break
        depth *= growth
    else:
        cost.status = "aborted"
    cost.seconds = time.time() - began
    return GroupResult(best.frame(spark), cost)


def _leaf_kernel(d: int, state, bar: float, running: bool, order: str):
    """Points of cells, blocks taken one at a time; a point out of reach goes between blocks."""

    def run(batches):
        sizes, blo, bhi, contents = state.value
        for b in batches:
            node = np.asarray(b.column("node_id"))
            x = np.stack([np.asarray(b.column(a)) for a in axes(d)], 1)
            ids, out_id, out_t, n_dist = np.asarray(b.column("point_id")), [], [], 0
            for c in np.unique(node):
                at = np.flatnonzero(node == c)
                p = x[at]
                near = np_box_min(p.min(axis=0), p.max(axis=0), blo, bhi)
                steps = {"far_first": np.argsort(-near, kind="stable"), "near_first": np.argsort(near, kind="stable"), "id": np.arange(len(sizes))}[order]
                rest_by = np_box_min(p[:, None], p[:, None], blo[None], bhi[None]) * sizes
                rest, acc, alive = rest_by.sum(axis=1), np.zeros(len(p)), np.arange(len(p))
                for s in steps:
                    if running:
                        alive = alive[lb_running(acc[alive], rest[alive]) <= bar]
                    if not len(alive):
                        break
                    acc[alive] += np_totals(p[alive], contents[s])
                    n_dist += len(alive) * len(contents[s])
                    rest[alive] -= rest_by[alive, s]
                out_id += ids[at[alive]].tolist()
                out_t += acc[alive].tolist()
            # the count comes on a row of its own, also where no point is left
            yield pa.RecordBatch.from_arrays([pa.array([*out_id, None], pa.int64()), pa.array([*out_t, None], pa.float64()), pa.array([0] * len(out_id) + [n_dist], pa.int64())], ["point_id", "total", "n_dist"])

    return run


def block_box_scan(layout: Layout, blocks: DataFrame, k: int = 1, bounds: tuple[str, ...] = ("block", "running"), block_order: str = "far_first", leaf: str = "auto", first: int = 4, seed: bool = True) -> GroupResult:
    """Cells by the block bound, in waves; within a leaf, blocks one at a time under the running bound.

    leaf: 'kernel' holds all blocks in each task, 'steps' scans the query points block by block and keeps the points
    alive between, 'auto' decides by the number of query points.  seed: the pages of least bound in the first cell are
    totalled before anything else, so that no wave runs without a bar.  Within a wave's cells pages are pruned by the
    block bound too, and points are dealt evenly to tasks.
    """
    spark, d, began = layout.leaf.sparkSession, layout.d, time.time()
    q = query_frame(blocks.select(F.col("block_id").alias("group_id"), *axes(d)), d)
    described = describe(q, d).orderBy("group_id")
    sums = described.collect()
    summaries = spark.createDataFrame(sums, described.schema)  # the query points are not scanned again for each use
    whole = summaries.groupBy(F.lit(0).cast("long").alias("group_id")).agg(F.sum("n").alias("n"), F.sum("rows").alias("rows"), *[F.min(f"mlo{i}").alias(f"mlo{i}") for i in range(d)], *[F.max(f"mhi{i}").alias(f"mhi{i}") for i in range(d)])
    layout = sifted(layout, query_frame(blocks.select(*axes(d)), d), whole, k)
    sizes = np.array([r.n for r in sums])
    blo, bhi = (np.array([[r[f"{s}{i}"] for i in range(d)] for r in sums]) for s in ("mlo", "mhi"))
    cost = CostReport("block_box_scan", cells_total=layout.cells.count())
    n_q = int(sizes.sum())
    mode = leaf if leaf != "auto" else ("kernel" if n_q <= KERNEL_POINTS else "steps")
    each = F.col("n") * box_box_min((cols(d, "lo"), cols(d, "hi")), (cols(d, "mlo"), cols(d, "mhi")))
    bounded = lambda rows, key: rows.drop("n").crossJoin(F.broadcast(summaries)).groupBy(key).agg(F.sum(each).alias("lb"))
    front = bounded(layout.cells, "node_id")
    front = front.withColumn("g", F.lit(0)).withColumn("r", F.row_number().over(Window.partitionBy("g").orderBy("lb", "node_id"))).persist()
    state = None
    if mode == "kernel":
        own: dict[int, list] = {r.group_id: [] for r in sums}
        for b in q.toArrow().to_batches():
            g, x = np.asarray(b.column("group_id")), np.stack([np.asarray(b.column(f"q{i}")) for i in range(d)], 1)
            for v in np.unique(g):
                own[v].append(x[g == v])
        state = spark.sparkContext.broadcast((sizes, blo, bhi, [np.concatenate(own[r.group_id]) for r in sums]))
    # what a sieve has left is all near: waves over it would only scan the query points again
    best, at, size = Best(k), 0, max(first, cost.cells_total) if layout.sifted else first
    head = front.orderBy("lb", "node_id").first() if seed else None
    if head is not None:
        near = bounded(layout.pages.where(F.col("node_id") == head.node_id), "page_id").orderBy("lb", "page_id").limit(-(-4 * k // layout.page_points)).select("page_id")
        points = layout.leaf.where(F.col("node_id") == head.node_id).join(F.broadcast(near), "page_id", "left_semi")
        for r in top_k(complete(points, blocks, d).select(F.lit(0).cast("long").alias("group_id"), "point_id", "total"), k).collect():
            best.add(0, r.point_id, r.td)
        best.trim()
    while True:
        bar = float(reach(best.bar(0)))
        wave = front.where((F.col("lb") <= bar) & (F.col("r") > at))
        left = wave.agg(F.min("r"), F.sum(F.when(F.col("r") <= at + size, 1))).first()
        if left[0] is None:
            break
        if not left[1]:
            size = left[0] - at
            continue
        taken = F.broadcast(wave.where(F.col("r") <= at + size).select("node_id"))
        pages = bounded(layout.pages.join(taken, "node_id", "left_semi"), "page_id").where(F.col("lb") <= bar).select("page_id").persist()
        points = layout.leaf.join(taken, "node_id", "left_semi").join(sent(pages), "page_id", "left_semi")
        cost.pages_read += pages.count()
        if mode == "kernel":
            dealt = points.select(F.col("page_id").alias("node_id"), "point_id", *axes(d)).repartition(2 * spark.sparkContext.defaultParallelism, "node_id")
            rows = dealt.mapInArrow(_leaf_kernel(d, state, bar, "running" in bounds, block_order), "point_id long, total double, n_dist long").persist()
            found = rows.where("point_id is not null").select(F.lit(0).cast("long").alias("group_id"), "point_id", "total")
            tally = rows.agg(F.count("point_id"), F.sum("n_dist")).first()
            cost.points_evaluated += tally[0]
            cost.distances += tally[1] or 0
        else:
            found = _leaf_steps(points, blocks, sums, d, bar, "running" in bounds, block_order).select(F.lit(0).cast("long").alias("group_id"), "point_id", "total")
            cost.points_evaluated += found.count()
        for r in top_k(found, k).collect():
            best.add(0, r.point_id, r.td)
        best.trim()
        pages.unpersist()
        cost.waves, cost.cells_read = cost.waves + 1, cost.cells_read + int(left[1])
        at, size = at + size, size * 2
    front.unpersist()
    cost.seconds = time.time() - began
    return GroupResult(best.frame(spark), cost)


def _leaf_steps(points: DataFrame, blocks: DataFrame, sums: list, d: int, bar: float, running: bool, order: str) -> DataFrame:
    """The leaf without blocks in memory: one scan for each step, candidates sent to it, the state shrinking.

    A step takes the next block, and those after it as long as they make no more than STEP_PAIRS pairs with the candidates' positions.
    """
    rest = F.lit(0.0)
    sizes = {r.group_id: r.rows for r in sums}
    gap = {}
    for r in sums:
        lo, hi = ([F.lit(float(r[f"{s}{i}"])) for i in range(d)] for s in ("mlo", "mhi"))
        gap[r.group_id] = r.n * point_box_min(cols(d), lo, hi)
        rest = rest + gap[r.group_id]
    # written at each step: the plans of states kept in memory would hold one another, and their text alone fill the driver
    state = written(points.select("point_id", *axes(d), F.lit(0.0).alias("acc"), rest.alias("rest")), "steps")
    far = sorted(gap) if order == "id" else [g for _, g in sorted(((v, g) for g, v in zip(gap, state.agg(*[F.avg(c) for c in gap.values()]).first() or [], strict=False) if v is not None), reverse=order == "far_first")]
    at = 0
    while at < len(far):
        alive = state.where(lb_running(F.col("acc"), F.col("rest")) <= bar) if running else state
        n = alive.select(*axes(d)).distinct().count()
        if not n:
            return alive.select("point_id", F.col("acc").alias("total"))
        to, pairs = at + 1, n * sizes[far[at]]
        while to < len(far) and pairs + n * sizes[far[to]] <= STEP_PAIRS:
            pairs, to = pairs + n * sizes[far[to]], to + 1
        part = complete(alive, blocks.where(F.col("block_id").isin(far[at:to])), d).withColumnRenamed("total", "part")
        left = F.col("rest")
        for g in far[at:to]:
            left = left - gap[g]
        after = written(alive.join(part, "point_id").select("point_id", *axes(d), (F.col("acc") + F.col("part")).alias("acc"), left.alias("rest")), "steps")
        unwritten(state)
        state, at = after, to
    return state.select("point_id", F.col("acc").alias("total"))


__all__ = ["block_box_scan", "block_merge", "np_lb_block", "point_merge", "point_merge_disk"]
