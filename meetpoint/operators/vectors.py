"""Many dimensions: rectangles prune little, so arrays are scanned in one pass under the centre bound, in numpy over Arrow."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetpoint.functions.bounds import lb_centre, reach
from meetpoint.functions.geometry import np_norm, np_totals
from meetpoint.operators.exhaustive import top_k
from meetpoint.operators.kernels import Top
from meetpoint.operators.result import CostReport, GroupResult
from meetpoint.operators.scans import np_centre

#: Query points of all groups together, at most.
QUERY_POINTS = 200_000


def vector_scan(points: DataFrame, queries: DataFrame, k: int = 1) -> GroupResult:
    """points: (point_id, c array<double>), queries: (group_id, c array<double>) of a checked size. k rows a group and batch leave a task."""
    began, groups = time.time(), {}
    rows = queries.select("group_id", "c").limit(QUERY_POINTS + 1).collect()
    if len(rows) > QUERY_POINTS:
        raise ValueError("too many query points to send; group them in blocks")
    for r in rows:
        groups.setdefault(r.group_id, []).append(r.c)
    own = {}
    for g, v in groups.items():
        q = np.array(v, float)
        c = np_centre(q, np.ones(len(q)))
        own[g] = (q, c, float(np_norm(q - c).sum()))
    sent = points.sparkSession.sparkContext.broadcast(own)

    def run(batches):
        tops = {g: Top(k) for g in sent.value}
        for b in batches:
            x, ids = np.array(b.column("c").to_pylist(), float), np.asarray(b.column("point_id"))
            if not len(x):
                continue
            for g, (q, c, total) in sent.value.items():
                lb = lb_centre(np_norm(x - c), len(q), total)
                order = np.argsort(lb, kind="stable")
                for i in range(0, len(order), 64):
                    part = order[i : i + 64]
                    if lb[part[0]] > reach(tops[g].bar):
                        break
                    tops[g].add(ids[part], np_totals(x[part], q))
        out = [(g, p, t) for g, top in tops.items() for t, p in top.rows]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], kind) for i, kind in enumerate((pa.int64(), pa.int64(), pa.float64()))], ["group_id", "point_id", "total"])

    found = points.select("point_id", F.col("c").cast("array<double>").alias("c")).mapInArrow(run, "group_id long, point_id long, total double")
    return GroupResult(top_k(found, k), CostReport("vector_scan", seconds=time.time() - began))
