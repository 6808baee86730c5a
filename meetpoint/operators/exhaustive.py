"""The definition: all points, all query points. Baseline and oracle of the other methods; and an inexact foil."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.functions.bounds import reach, totals_rounded
from meetpoint.functions.geometry import axes, cols, np_dists, np_totals, point_dist

#: Query points and candidates up to this number are broadcast.
BROADCAST_ROWS = 2_000_000
#: Points up to this number are sent to a scan of the query points.
SENT_POINTS = 200_000
AGG = {"sum": F.sum, "max": F.max, "min": F.min}


def sent(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df to be broadcast, if its size allows."""
    return F.broadcast(df) if df.count() <= rows else df


def query_frame(q: DataFrame, d: int) -> DataFrame:
    """(group_id, q0.., w) of (group_id?, c0.., w?); a query point without a coordinate is at no distance and goes."""
    group = F.col("group_id").cast("long") if "group_id" in q.columns else F.lit(0).cast("long")
    w = F.col("w").cast("double") if "w" in q.columns else F.lit(1.0)
    w = F.when(w < 0, F.raise_error(F.lit("weights must not be negative"))).otherwise(w)
    return q.select(group.alias("group_id"), *[F.col(a).alias(f"q{i}") for i, a in enumerate(axes(d))], w.alias("w")).dropna(subset=axes(d, "q"))


def totals(points: DataFrame, q: DataFrame, d: int, metric: str = "l2", objective: str = "sum", by: list[str] = ("group_id", "point_id")) -> DataFrame:
    """by + total, of points x query points; of one group only if points has group_id."""
    dist = point_dist(cols(d), cols(d, "q"), metric) * F.col("w")
    pairs = points.join(q, "group_id") if "group_id" in points.columns else points.crossJoin(q)
    return pairs.groupBy(*by).agg(AGG[objective](dist).alias("total"))


def top_k(rows: DataFrame, k: int, ties: str = "id") -> DataFrame:
    """group_id, rk, point_id, td. ties='all' keeps every point that totals as much as the k-th."""
    rows = rows.withColumn("td", totals_rounded(F.col("total")))
    w = Window.partitionBy("group_id")
    rank: Column = F.rank().over(w.orderBy("td")) if ties == "all" else F.row_number().over(w.orderBy("td", "point_id"))
    return rows.withColumn("rk", rank).where(F.col("rk") <= k).select("group_id", F.col("rk").cast("int").alias("rk"), "point_id", "td")


def brute_force(p: DataFrame, q: DataFrame, d: int, k: int = 1, metric: str = "l2", objective: str = "sum", ties: str = "id") -> DataFrame:
    qf = query_frame(q, d)
    if qf.count() > BROADCAST_ROWS:
        return top_k(totals(p, qf, d, metric, objective), k, ties)
    rows, own = qf.toArrow(), {}
    group, w = (np.asarray(rows.column(c)) for c in ("group_id", "w"))
    x = np.stack([np.asarray(rows.column(a)) for a in axes(d, "q")], 1)
    for g in np.unique(group):
        own[int(g)] = x[group == g], w[group == g]
        if objective == "sum":  # those at one position count together
            at, slot = np.unique(own[int(g)][0], axis=0, return_inverse=True)
            own[int(g)] = at, np.bincount(slot.ravel(), own[int(g)][1])
    near = p.select("point_id", *axes(d)).mapInArrow(_nearest_totals(d, q.sparkSession.sparkContext.broadcast(own), k, metric, objective), "group_id long, point_id long, total double")
    return top_k(near, k, ties)


def _nearest_totals(d: int, state, k: int, metric: str, objective: str):
    """Totals of all points of a batch; only those as small as its k-th leave the task."""

    def run(batches):
        for b in batches:
            ids, x = np.asarray(b.column("point_id")), np.stack([np.asarray(b.column(a)) for a in axes(d)], 1)
            if not len(x):
                continue
            at, slot = np.unique(x, axis=0, return_inverse=True)
            for g, (q, w) in state.value.items():
                if objective == "sum":
                    out = np_totals(at, q, metric, w=w)
                else:
                    step = max(1, 1_000_000 // len(q))
                    out = np.concatenate([getattr(np, objective)(np_dists(at[i : i + step], q, metric) * w, axis=1) for i in range(0, len(at), step)])
                out = out[slot.ravel()]
                last = np.partition(out, k - 1)[k - 1] if len(out) > k else np.inf
                keep = np.flatnonzero(out <= reach(last))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keep), g)), pa.array(ids[keep]), pa.array(out[keep])], ["group_id", "point_id", "total"])

    return run


def complete(candidates: DataFrame, q: DataFrame, d: int, metric: str = "l2") -> DataFrame:
    """(point_id, total) of few candidates over many query points: candidates are sent to one scan of the query points."""
    one = F.lit(0).cast("long").alias("group_id")
    return complete_groups(candidates.select(one, "point_id", *axes(d)), query_frame(q.select(*axes(d)), d), d, metric).select("point_id", "total")


def complete_groups(candidates: DataFrame, q: DataFrame, d: int, metric: str = "l2") -> DataFrame:
    """(group_id, point_id, total) of few candidates (group_id, point_id, c0..), each over its group's many query points.

    q: query_frame(). Candidates are sent to one scan of it; those at one position are totalled once.
    """
    candidates = candidates.select("group_id", "point_id", *axes(d)).distinct()
    rows = candidates.limit(SENT_POINTS + 1).toArrow()
    if rows.num_rows > SENT_POINTS:  # beyond what is sent: an ordinary join
        return totals(candidates, q, d, metric)
    spark = q.sparkSession
    group, ids = (np.asarray(rows.column(c)) for c in ("group_id", "point_id"))
    x = np.stack([np.asarray(rows.column(a)) for a in axes(d)], 1)
    own, slots = {}, []
    for g in np.unique(group):
        at = np.flatnonzero(group == g)
        own[int(g)], slot = np.unique(x[at], axis=0, return_inverse=True)
        slots += zip([int(g)] * len(at), ids[at].tolist(), slot.ravel().tolist(), strict=True)
    state = spark.sparkContext.broadcast(own)

    def run(batches):
        sums = {g: np.zeros(len(p)) for g, p in state.value.items()}
        for b in batches:
            of, w = np.asarray(b.column("group_id")), np.asarray(b.column("w"))
            y = np.stack([np.asarray(b.column(f"q{i}")) for i in range(d)], 1)
            for g in np.unique(of):
                if (p := state.value.get(int(g))) is not None:
                    here = of == g
                    sums[int(g)] += np_totals(p, y[here], metric, w=w[here])
        for g, s in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(s), g)), pa.array(np.arange(len(s))), pa.array(s)], ["group_id", "slot", "part"])

    parts = q.select("group_id", *axes(d, "q"), "w").mapInArrow(run, "group_id long, slot long, part double")
    found = parts.groupBy("group_id", "slot").agg(F.sum("part").alias("total"))
    named = spark.createDataFrame(pa.table([pa.array([s[i] for s in slots], pa.int64()) for i in range(3)], names=["group_id", "point_id", "slot"]))
    return found.join(F.broadcast(named), ["group_id", "slot"]).select("group_id", "point_id", "total")


def centre_nearest(p: DataFrame, q: DataFrame, d: int, k: int = 1) -> DataFrame:
    """Inexact: the k points nearest to the mean of the query points, with their true totals. A foil for recall."""
    qf = query_frame(q, d)
    mean = qf.groupBy("group_id").agg(*[F.avg(f"q{i}").alias(f"m{i}") for i in range(d)])
    near = p.crossJoin(F.broadcast(mean)).withColumn("total", point_dist(cols(d), cols(d, "m")))
    near = near.withColumn("r", F.row_number().over(Window.partitionBy("group_id").orderBy("total", "point_id"))).where(F.col("r") <= k)
    return top_k(totals(near.select("group_id", "point_id", *axes(d)), sent(qf), d), k)


def recall(found: DataFrame, true: DataFrame) -> DataFrame:
    """(k, recall, worst): share of true answers found, and the largest difference of totals at a rank."""
    hit = true.join(found.select("group_id", "point_id", F.lit(1).alias("hit")), ["group_id", "point_id"], "left")
    gap = true.join(found.select("group_id", "rk", F.col("td").alias("t2")), ["group_id", "rk"], "left").agg(F.max(F.abs(F.col("td") - F.col("t2"))).alias("worst"))
    return hit.agg(F.count("*").alias("k"), (F.sum(F.coalesce("hit", F.lit(0))) / F.count("*")).alias("recall")).crossJoin(gap)
