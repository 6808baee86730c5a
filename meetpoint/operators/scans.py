"""Centre scan and box scan, distributed: cells in waves of ascending bound, all groups in one job.

A wave takes, for each group, its next cells with a bound within reach of the group's k-th total, reads each of them
once for all groups, drops points by the cheap bound, and sums distances of the rest.  Waves double, so rounds are few;
the answer is exact for any size of wave.
"""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from meetpoint.functions.bounds import lb_box, lb_centre, np_lb_tangent, reach
from meetpoint.functions.geometry import axes, box_box_min, cols, np_box_min, np_norm, point_box_min, point_dist
from meetpoint.operators.exhaustive import AGG, complete, complete_groups, query_frame, sent, top_k
from meetpoint.operators.result import Best, CostReport, GroupResult
from meetpoint.operators.sieve import sifted
from meetpoint.plans.layout import Layout
from meetpoint.sources.points import written


#: Query points up to this number are sent to the cells for the sum bound.
SUM_POINTS = 200_000
#: Groups of more query points than this are summed in numpy, if all groups together have no more than KERNEL_POINTS.
JOINED_POINTS, KERNEL_POINTS = 500, 4_000_000


def describe(q: DataFrame, d: int) -> DataFrame:
    """group_id, n (weights), rows, mlo0.., mhi0.. of query_frame()."""
    return q.groupBy("group_id").agg(F.sum("w").alias("n"), F.count("*").alias("rows"), *[F.min(f"q{i}").alias(f"mlo{i}") for i in range(d)], *[F.max(f"q{i}").alias(f"mhi{i}") for i in range(d)])


def np_centre(q: np.ndarray, w: np.ndarray, method: str = "gradient", tol: float = 1e-9, most: int = 200, metric: str = "l2") -> np.ndarray:
    """A point of nearly least total: gradient steps that are halved until they help, or fixed-point reweighting."""
    total = lambda x: float((np_norm(q - x, metric) * w).sum())
    x = (q * w[:, None]).sum(axis=0) / max(w.sum(), 1e-300)
    if method == "mean" or len(q) == 1:
        return x
    now, step = total(x), float(np.abs(q - x).max()) or 1.0
    for _ in range(most):
        gap = x - q
        dist = np.sqrt((gap * gap).sum(axis=1))
        far = dist > 1e-12  # at a query point the gradient is not defined: its term is left out
        if method == "weiszfeld":
            u = w[far] / dist[far]
            if not u.sum():
                break
            new = (q[far] * u[:, None]).sum(axis=0) / u.sum()
        elif method == "gradient":
            g = (gap[far] * (w[far] / dist[far])[:, None]).sum(axis=0)
            size = np.sqrt((g * g).sum())
            if size == 0:
                break
            while step > 1e-12 and total(x - step * g / size) >= now:
                step /= 2
            new = x - step * g / size
        else:
            raise ValueError(f"centre {method}")
        then = total(new)
        if then >= now:
            break
        done = now - then <= tol * now
        x, now = new, then
        if done:
            break
    return x


def centres(q: DataFrame, d: int, method="gradient", metric: str = "l2") -> DataFrame:
    """group_id, t0.., total_c: one centre for each group. method may be a point for all. Groups are worked on apart, in parallel."""
    point = None if isinstance(method, str) else np.asarray(method, float)

    def run(_, pdf):
        import pandas as pd

        x, w = pdf[[f"q{i}" for i in range(d)]].to_numpy(), pdf["w"].to_numpy()
        c = np_centre(x, w, method, metric=metric) if point is None else point
        return pd.DataFrame([[int(pdf["group_id"].iloc[0]), *c, float((np_norm(x - c, metric) * w).sum())]], columns=["group_id", *[f"t{i}" for i in range(d)], "total_c"])

    return q.groupBy("group_id").applyInPandas(run, "group_id long, " + ", ".join(f"t{i} double" for i in range(d)) + ", total_c double")


def centre_of_big(q: DataFrame, d: int, method: str = "weiszfeld", tol: float = 1e-6, most: int = 30) -> tuple[list[float], float]:
    """The centre of a query set too large for one task: an aggregate over it for each step."""
    x = list(q.agg(*[F.avg(f"q{i}") for i in range(d)]).first())
    best, at = float("inf"), x
    for _ in range(most):
        dist = point_dist(cols(d, "q"), [F.lit(float(v)) for v in x])
        u = F.when(dist > 1e-12, F.col("w") / dist)
        row = q.agg(F.sum(dist * F.col("w")), F.sum(u), *[F.sum(u * F.col(f"q{i}")) for i in range(d)]).first()
        if row[0] < best:
            gain, best, at = best - row[0], row[0], x
            if gain <= tol * best or method == "mean" or not row[1]:
                break
        else:
            break
        x = [row[2 + i] / row[1] for i in range(d)]
    return list(map(float, at)), float(best)


def _tangent(d: int, queries: dict, centre: dict):
    def run(batches):
        for b in batches:
            g = b.column("group_id").to_pylist()
            lo, hi = (np.stack([np.asarray(b.column(f"{s}{i}")) for i in range(d)], 1) for s in ("lo", "hi"))
            lb = np.asarray(b.column("lb")).copy()
            for i, k in enumerate(g):
                lb[i] = max(lb[i], np_lb_tangent(lo[i], hi[i], queries[k], centre[k]))
            yield pa.RecordBatch.from_arrays([b.column("group_id"), b.column("node_id"), b.column("n_node"), pa.array(lb)], ["group_id", "node_id", "n_node", "lb"])

    return run


def _box_sums(cells: DataFrame, q: DataFrame, d: int, metric: str, objective: str) -> DataFrame:
    """(group_id, node_id, lb_sum) in one scan of a query set too large to send: the cells are sent."""
    rows = cells.select("node_id", *axes(d, "lo"), *axes(d, "hi")).collect()
    at = np.array([r[:] for r in rows], float).reshape(-1, 1 + 2 * d)
    state = q.sparkSession.sparkContext.broadcast(([r.node_id for r in rows], at[:, 1 : 1 + d], at[:, 1 + d :]))
    fold = {"sum": np.add, "max": np.maximum, "min": np.minimum}[objective]

    def run(batches):
        ids, lo, hi = state.value
        for b in batches:
            of, w = np.asarray(b.column("group_id")), np.asarray(b.column("w"))
            y = np.stack([np.asarray(b.column(f"q{i}")) for i in range(d)], 1)
            for g in np.unique(of):
                here = np.flatnonzero(of == g)
                sums = [fold.reduce(np_box_min(lo[i], hi[i], y[here], y[here], metric) * w[here]) for i in range(len(ids))]
                yield pa.RecordBatch.from_arrays([pa.array([int(g)] * len(ids)), pa.array(ids, pa.int64()), pa.array(sums, pa.float64())], ["group_id", "node_id", "part"])

    return q.mapInArrow(run, "group_id long, node_id long, part double").groupBy("group_id", "node_id").agg(AGG[objective](F.col("part")).alias("lb_sum"))


def frontier(layout: Layout, groups: DataFrame, q: DataFrame, bounds: tuple[str, ...], metric: str, objective: str) -> DataFrame:
    """(group_id, node_id, n_node, lb) for every cell and group; groups has n, mlo.., mhi.. and, for 'centre', t.. and total_c."""
    d = layout.d
    cells = layout.cells.withColumnRenamed("n", "n_node")
    box = (cols(d, "lo"), cols(d, "hi"))
    pairs = cells.crossJoin(F.broadcast(groups))
    n = F.col("n") if objective == "sum" else F.lit(1.0)
    lbs: list[Column] = [F.lit(0.0)]
    if "box" in bounds:
        lbs.append(lb_box(box_box_min(box, (cols(d, "mlo"), cols(d, "mhi")), metric), n))
    if "centre" in bounds:
        if objective != "sum":
            raise ValueError("the centre bound is for sums")
        lbs.append(lb_centre(point_box_min(cols(d, "t"), *box, metric), n, F.col("total_c")))
    out = pairs.withColumn("lb", F.greatest(*lbs) if len(lbs) > 1 else lbs[0])
    if "sum" in bounds and (groups.agg(F.sum("rows")).first()[0] or 0) > SUM_POINTS:
        out = out.join(_box_sums(cells, q, d, metric, objective), ["group_id", "node_id"]).withColumn("lb", F.greatest("lb", "lb_sum"))
    elif "sum" in bounds:
        each = point_box_min(cols(d, "q"), *box, metric) * F.col("w")
        sums = cells.crossJoin(F.broadcast(q)).groupBy("group_id", "node_id").agg(AGG[objective](each).alias("lb_sum"))
        out = out.join(sums, ["group_id", "node_id"]).withColumn("lb", F.greatest("lb", "lb_sum"))
    keep = ["group_id", "node_id", "n_node", "lb"]
    if "tangent" in bounds:
        rows = q.collect()  # query points of groups that are broadcast anyway
        own: dict[int, list] = {}
        for r in rows:
            own.setdefault(r.group_id, []).append([r[f"q{i}"] for i in range(d)])
        arrays = {g: np.array(v) for g, v in own.items()}
        mid = {g: np_centre(v, np.ones(len(v))) for g, v in arrays.items()}
        return out.select(*keep, *axes(d, "lo"), *axes(d, "hi")).mapInArrow(_tangent(d, arrays, mid), "group_id long, node_id long, n_node long, lb double")
    return out.select(*keep)


def _group_totals(d: int, state, metric: str, objective: str):
    """(group_id, point_id, total) of points, their group's query points being at hand."""
    fold = {"sum": np.sum, "max": np.max, "min": np.min}[objective]

    def run(batches):
        for b in batches:
            g, x = np.asarray(b.column("group_id")), np.stack([np.asarray(b.column(a)) for a in axes(d)], 1)
            out = np.zeros(len(g))
            for key in np.unique(g):
                q, w = state.value[key]
                at = np.flatnonzero(g == key)
                step = max(1, 2_000_000 // max(1, len(q) * d))
                for i in range(0, len(at), step):
                    part = at[i : i + step]
                    out[part] = fold(np_norm(x[part][:, None, :] - q[None], metric) * w, axis=1)
            yield pa.RecordBatch.from_arrays([b.column("group_id"), b.column("point_id"), pa.array(out)], ["group_id", "point_id", "total"])

    return run


def _count(seen: Observation) -> int:
    try:
        return int(seen.get["points"])
    except (Py4JJavaError, KeyError, TypeError):  # the plan of an input found empty at run time has no metric left
        return 0


def drive(layout: Layout, q: DataFrame, groups: DataFrame, front: DataFrame, keep_point, k: int, cost: CostReport, metric: str = "l2", objective: str = "sum", where: Column | None = None, exclude: DataFrame | None = None, max_total: float | None = None, first: int = 1, ties: str = "id") -> GroupResult:
    """keep_point(bar): a filter on points with their group's columns, which may drop what is out of reach of bar."""
    spark, d, began = layout.leaf.sparkSession, layout.d, time.time()
    order = Window.partitionBy("group_id").orderBy("lb", "node_id")
    front = front.withColumn("r", F.row_number().over(order)).persist()
    cost.cells_total = layout.cells.count()
    best, at, size = Best(k, max_total), 0, first
    ids = [r.group_id for r in groups.select("group_id").collect()]
    rows_q = groups.agg(F.sum("rows"), F.max("rows")).first()
    scan = objective == "sum" and (rows_q[1] or 0) > JOINED_POINTS and (layout.sifted or rows_q[0] > KERNEL_POINTS)
    kernel = not scan and (rows_q[1] or 0) > JOINED_POINTS and rows_q[0] <= KERNEL_POINTS
    if kernel:  # large groups: arrays in the tasks, not a row for each pair
        own: dict[int, list] = {}
        for b in q.toArrow().to_batches():
            g, x = np.asarray(b.column("group_id")), np.stack([np.asarray(b.column(f"q{i}")) for i in range(d)] + [np.asarray(b.column("w"))], 1)
            for v in np.unique(g):
                own.setdefault(int(v), []).append(x[g == v])
        state = spark.sparkContext.broadcast({g: (np.concatenate(v)[:, :d], np.concatenate(v)[:, d]) for g, v in own.items()})
    elif not scan:
        qs = sent(q)
    while True:
        bars = spark.createDataFrame([(g, float(reach(best.bar(g)))) for g in ids], "group_id long, bar double")
        wave = front.join(F.broadcast(bars), "group_id").where((F.col("lb") <= F.col("bar")) & (F.col("r") > at))
        left = wave.agg(F.min("r"), F.count("*"), F.sum(F.when(F.col("r") <= at + size, 1))).first()
        if not left[1]:
            break
        if not left[2]:
            size = left[0] - at
            continue
        taken = wave.where(F.col("r") <= at + size)
        seen = Observation()
        leaf = layout.leaf if where is None else layout.leaf.where(where)
        points = leaf.join(F.broadcast(taken.select("node_id", "group_id", "bar")), "node_id").join(F.broadcast(groups), "group_id").where(keep_point(F.col("bar")))
        if exclude is not None:
            points = points.join(sent(exclude), ["group_id", "point_id"], "left_anti")
        points = points.select("group_id", "point_id", *axes(d)).observe(seen, F.count("*").alias("points"))
        if scan:
            rows = complete_groups(points, q, d, metric)
        elif kernel:
            rows = points.mapInArrow(_group_totals(d, state, metric, objective), "group_id long, point_id long, total double")
        else:
            dist = point_dist(cols(d), cols(d, "q"), metric) * F.col("w")
            rows = points.join(qs, "group_id").groupBy("group_id", "point_id").agg(AGG[objective](dist).alias("total"))
        for r in top_k(rows, k, ties).collect():
            best.add(r.group_id, r.point_id, r.td)
        if ties == "id":
            best.trim()
        cost.waves += 1
        cost.cells_read += int(left[2])
        cost.points_evaluated += _count(seen)
        at, size = at + size, size * 2
    front.unpersist()
    per = groups.agg(F.avg("rows")).first()[0] or 0
    cost.distances, cost.seconds = int(cost.points_evaluated * per), time.time() - began
    if ties == "all":
        rows = spark.createDataFrame([(g, p, t) for g, have in best.rows.items() for p, t in have.items()], "group_id long, point_id long, total double")
        return GroupResult(top_k(rows, k, "all"), cost)
    return GroupResult(best.frame(spark), cost)


def _asked(queries: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """query_frame() and describe(); only a query set that is sent to tasks is kept in memory."""
    q = query_frame(queries, d)
    groups = describe(q, d).persist()
    return (q.persist() if (groups.agg(F.sum("rows")).first()[0] or 0) <= KERNEL_POINTS else q), groups


def box_scan(layout: Layout, queries: DataFrame, k: int = 1, bounds: tuple[str, ...] = ("box", "sum"), metric: str = "l2", objective: str = "sum", **more) -> GroupResult:
    """bounds: any of 'box', 'sum', 'tangent' for cells. Points are dropped by the box bound."""
    d = layout.d
    q, groups = _asked(queries, d)
    layout = sifted(layout, q, groups, k, metric, objective, where=more.get("where"), exclude=more.get("exclude"))
    n = F.col("n") if objective == "sum" else F.lit(1.0)
    keep = lambda bar: lb_box(point_box_min(cols(d), cols(d, "mlo"), cols(d, "mhi"), metric), n) <= bar
    return drive(layout, q, groups, frontier(layout, groups, q, bounds, metric, objective), keep, k, CostReport("box_scan"), metric, objective, **more)


def centre_scan(layout: Layout, queries: DataFrame, k: int = 1, centre="gradient", metric: str = "l2", **more) -> GroupResult:
    """Any centre gives exact answers. Only points within (bar + total of the centre) / n of it matter."""
    d = layout.d
    q, groups = _asked(queries, d)
    layout = sifted(layout, q, groups, k, metric, where=more.get("where"), exclude=more.get("exclude"))
    groups = groups.join(centres(q, d, centre, metric), "group_id").persist()
    keep = lambda bar: lb_centre(point_dist(cols(d), cols(d, "t"), metric), F.col("n"), F.col("total_c")) <= bar
    return drive(layout, q, groups, frontier(layout, groups, q, ("centre",), metric, "sum"), keep, k, CostReport("centre_scan"), metric, **more)


def centre_scan_big(layout: Layout, queries: DataFrame, k: int = 1, per_wave: int = 1024) -> GroupResult:
    """centre_scan() of one group whose query points are never held in one task or on the driver. queries: (c0..).

    Points come in order of their distance to the centre, which is the order of their bound, per_wave at a time and
    twice as many each time; each wave's points are totalled in one scan of the query points.
    """
    spark, d, began = layout.leaf.sparkSession, layout.d, time.time()
    q = written(query_frame(queries, d), "asked")
    groups = describe(q, d)
    n = groups.agg(F.sum("n")).first()[0] or 0.0
    layout = sifted(layout, q, groups, k)
    best, cost = Best(k), CostReport("centre_scan_big", cells_total=layout.cells.count())
    if n:
        at, total = centre_of_big(q, d)
        here = [F.lit(v) for v in at]
        away = point_dist(cols(d), here)
        bound = lambda dist: lb_centre(dist, F.lit(float(n)), F.lit(float(total)))
        points = layout.leaf.select("node_id", "point_id", *axes(d), away.alias("away"))
        near = layout.cells.select("node_id", bound(point_box_min(here, cols(d, "lo"), cols(d, "hi"))).alias("lb"))
        done = -1.0
        while True:
            bar = float(reach(best.bar(0)))
            left = points.join(F.broadcast(near.where(F.col("lb") <= bar).select("node_id")), "node_id", "left_semi").where((F.col("away") > done) & (bound(F.col("away")) <= bar))
            # the distance that the next per_wave points are within: ties come along
            edge = left.select("away").orderBy("away").limit(per_wave).agg(F.max("away"), F.count("*")).first()
            if not edge[1]:
                break
            wave = left.where(F.col("away") <= edge[0])
            got = complete(wave, q.select(*[F.col(f"q{i}").alias(a) for i, a in enumerate(axes(d))]), d).select(F.lit(0).cast("long").alias("group_id"), "point_id", "total")
            for r in top_k(got, k).collect():
                best.add(0, r.point_id, r.td)
            best.trim()
            cost.waves, cost.points_evaluated, done, per_wave = cost.waves + 1, cost.points_evaluated + int(edge[1]), float(edge[0]), per_wave * 2
    cost.distances, cost.seconds = int(cost.points_evaluated * n), time.time() - began
    return GroupResult(best.frame(spark), cost)


def radius_of(bars: list[float], totals: list[float], n: list[float]) -> list[float]:
    """The prune radius around a centre."""
    return [(b + t) / m for b, t, m in zip(bars, totals, n, strict=True)]


__all__ = ["box_scan", "centre_of_big", "centre_scan", "centre_scan_big", "centres", "describe", "drive", "frontier", "np_centre", "radius_of"]
