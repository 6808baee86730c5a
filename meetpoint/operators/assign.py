"""Assignments: nearest centre of each point, the cost of clusters, and facilities with capacities."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.functions.geometry import axes, cols, np_box_min, np_dists, np_norm, point_dist
from meetpoint.operators.exhaustive import BROADCAST_ROWS
from meetpoint.sources.points import written

#: Centres of a block and points compared with the blocks at once.
BLOCK, CHUNK = 64, 128


def _boxed(ids: np.ndarray, x: np.ndarray) -> tuple:
    """Centres by id, and blocks of near ones with their boxes: cut by the first axis, then by the next."""
    order = np.lexsort((ids, *x.T[::-1]))
    slices = max(1, round((len(x) / BLOCK) ** 0.5))
    cut = np.array_split(order, slices)
    blocks = [np.sort(b) for s in cut for b in np.array_split(s[np.argsort(x[s, -1], kind="stable")], max(1, round(len(s) / BLOCK))) if len(b)]
    return ids, x, blocks, np.array([x[b].min(axis=0) for b in blocks]), np.array([x[b].max(axis=0) for b in blocks])


def _closest(d: int, state, metric: str):
    """facility_id and dist of each point, beside its columns."""

    def run(batches):
        ids, y, blocks, blo, bhi = state.value
        for b in batches:
            x = np.stack([np.asarray(b.column(a)) for a in axes(d)], 1)
            best, dist = np.zeros(len(x), np.int64), np.zeros(len(x))
            slices = max(1, round((len(x) / CHUNK) ** 0.5))
            for s in np.array_split(np.argsort(x[:, 0], kind="stable"), slices):
                s = s[np.argsort(x[s, -1], kind="stable")]
                for at in np.array_split(s, max(1, round(len(s) / CHUNK))):
                    if not len(at):
                        continue
                    lo, hi = x[at].min(axis=0), x[at].max(axis=0)
                    far = np_norm(np.maximum(np.abs(hi - blo), np.abs(bhi - lo)), metric).min()
                    near = np.flatnonzero(np_box_min(lo, hi, blo, bhi, metric) <= far * (1 + 1e-9))
                    own = np.sort(np.concatenate([blocks[i] for i in near]))  # in order of ids: of ties the first
                    gaps = np_dists(x[at], y[own], metric)
                    first = gaps.argmin(axis=1)
                    best[at], dist[at] = ids[own[first]], gaps[np.arange(len(at)), first]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(best), pa.array(dist)], [*b.schema.names, "facility_id", "dist"])

    return run


def assign_nearest(points: DataFrame, centres: DataFrame, d: int, metric: str = "l2") -> DataFrame:
    """(point_id, facility_id, dist): of ties the smallest id. centres: (q_id, c0..), broadcast in blocks; the points are not shuffled."""
    q = centres.select(F.col("q_id").cast("long").alias("facility_id"), *[F.col(f"c{i}").cast("double").alias(f"q{i}") for i in range(d)]).dropna()
    places = q.groupBy(*axes(d, "q")).agg(F.min("facility_id").alias("facility_id"))
    return _assigned(points.select("point_id", *axes(d)), places, d, metric).select("point_id", "facility_id", "dist")


def _assigned(points: DataFrame, places: DataFrame, d: int, metric: str = "l2") -> DataFrame:
    """points with facility_id and dist. places: (facility_id, q0..), each at a position of its own."""
    rows = places.limit(BROADCAST_ROWS + 1).toArrow()
    if rows.num_rows > BROADCAST_ROWS:  # too many to send: all pairs
        pairs = points.crossJoin(places).select("point_id", *axes(d), "facility_id", point_dist(cols(d), cols(d, "q"), metric).alias("dist"))
        return pairs.groupBy("point_id", *axes(d)).agg(F.min(F.struct("dist", "facility_id")).alias("b")).select("point_id", *axes(d), "b.facility_id", "b.dist")
    if not rows.num_rows:
        return points.limit(0).withColumns({"facility_id": F.lit(0).cast("long"), "dist": F.lit(0.0)})
    ids, x = np.asarray(rows.column("facility_id")), np.stack([np.asarray(rows.column(a)) for a in axes(d, "q")], 1)
    order = np.argsort(ids)
    state = points.sparkSession.sparkContext.broadcast(_boxed(ids[order], x[order]))
    schema = ", ".join(["point_id long", *[f"{a} double" for a in axes(d)], "facility_id long", "dist double"])
    return points.mapInArrow(_closest(d, state, metric), schema)


def cluster_cost(points: DataFrame, centres: DataFrame, d: int) -> DataFrame:
    """(facility_id, n, cost, worst): how far each centre's points are in sum and at most (outliers)."""
    return assign_nearest(points, centres, d).groupBy("facility_id").agg(F.count("*").alias("n"), F.round(F.sum("dist"), 4).alias("cost"), F.round(F.max("dist"), 4).alias("worst"))


def assign_capacity(points: DataFrame, centres: DataFrame, d: int, cap: int) -> DataFrame:
    """(point_id, facility_id, dist), at most cap points each: a heuristic. In each round points ask their nearest place
    that is not full, which takes the closest ones; facilities at one place share its points in order of their ids. Rounds
    go on until no point is left or all is full."""
    spark = points.sparkSession
    q = centres.select(F.col("q_id").cast("long").alias("facility_id"), *[F.col(f"c{i}").cast("double").alias(f"q{i}") for i in range(d)]).dropna()
    places = written(q.groupBy(*axes(d, "q")).agg(F.min("facility_id").alias("place"), F.sort_array(F.collect_list("facility_id")).alias("facilities")), "places")
    size = {r.place: r.n * cap for r in places.select("place", F.size("facilities").alias("n")).collect()} if cap > 0 else {}
    room, left, out = dict(size), points.select("point_id", *axes(d)), None
    while any(room.values()) and not left.isEmpty():
        open_ = spark.createDataFrame([(p, n, size[p] - n) for p, n in room.items() if n], "place long, room long, taken long")
        asks = _assigned(left, places.join(F.broadcast(open_), "place").select(F.col("place").alias("facility_id"), *axes(d, "q")), d).withColumnRenamed("facility_id", "place")
        order = Window.partitionBy("place").orderBy("dist", "point_id")
        asks = written(asks.withColumn("r", F.row_number().over(order)).join(F.broadcast(open_), "place"), "asks")
        got = asks.where("r <= room").join(F.broadcast(places.select("place", "facilities")), "place")
        got = got.select("point_id", F.get("facilities", F.floor((F.col("taken") + F.col("r") - 1) / cap).cast("int")).alias("facility_id"), "dist")
        for r in asks.where("r <= room").groupBy("place").count().collect():
            room[r.place] -= r["count"]
        out = got if out is None else out.unionByName(got)
        left = asks.where("r > room").select("point_id", *axes(d))
    return out if out is not None else points.select("point_id", F.lit(None).cast("long").alias("facility_id"), F.lit(None).cast("double").alias("dist")).limit(0)
