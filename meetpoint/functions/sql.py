"""The SQL surface: inlined scalar functions, Arrow functions for arrays, and a table function of the whole query."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType

from meetpoint.functions.geometry import np_norm
from meetpoint.operators.kernels import Tree, box_scan
from meetpoint.operators.scans import np_centre

#: Catalyst puts these expressions in place of the calls: they stay in generated code.
SCALAR = {
    "pt_dist": ("x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE", "sqrt((x1-x2)*(x1-x2)+(y1-y2)*(y1-y2))"),
    "pt_box_dist": (
        "x DOUBLE, y DOUBLE, lox DOUBLE, loy DOUBLE, hix DOUBLE, hiy DOUBLE",
        "sqrt(greatest(lox-x, x-hix, 0D)*greatest(lox-x, x-hix, 0D)+greatest(loy-y, y-hiy, 0D)*greatest(loy-y, y-hiy, 0D))",
    ),
    "box_box_dist": (
        "alox DOUBLE, aloy DOUBLE, ahix DOUBLE, ahiy DOUBLE, blox DOUBLE, bloy DOUBLE, bhix DOUBLE, bhiy DOUBLE",
        "sqrt(greatest(alox-bhix, blox-ahix, 0D)*greatest(alox-bhix, blox-ahix, 0D)+greatest(aloy-bhiy, bloy-ahiy, 0D)*greatest(aloy-bhiy, bloy-ahiy, 0D))",
    ),
}


#: Place of cell (x, y) of a grid of 65,536 a side along the Hilbert curve.
HILBERT2 = """CREATE OR REPLACE TEMPORARY FUNCTION hilbert2(x BIGINT, y BIGINT) RETURNS BIGINT RETURN aggregate(
    transform(sequence(15, 0, -1), b -> shiftleft(1L, b)), named_struct('x', x, 'y', y, 'h', 0L),
    (s, side) -> named_struct(
        'x', CASE WHEN (s.y & side) > 0 THEN s.x WHEN (s.x & side) > 0 THEN 65535L - s.y ELSE s.y END,
        'y', CASE WHEN (s.y & side) > 0 THEN s.y WHEN (s.x & side) > 0 THEN 65535L - s.x ELSE s.x END,
        'h', s.h + side * side * (CASE WHEN (s.x & side) > 0 THEN 3L ELSE 0L END ^ CASE WHEN (s.y & side) > 0 THEN 1L ELSE 0L END)),
    s -> s.h)"""


@pandas_udf(DoubleType())
def total_dist(point: pd.Series, queries: pd.Series) -> pd.Series:
    """Total distance of an array point to an array of array points."""
    return pd.Series([float(np_norm(np.stack([np.asarray(v, float) for v in q]) - np.asarray(p, float)).sum()) if len(q) else 0.0 for p, q in zip(point, queries, strict=True)])


@pandas_udf(ArrayType(DoubleType()))
def centre_of(x: pd.Series, y: pd.Series) -> list:
    """The centre of a small group of points (a grouped aggregate)."""
    q = np.stack([x.to_numpy(float), y.to_numpy(float)], 1)
    return np_centre(q, np.ones(len(q))).tolist()


def nearest_function(points, k: int):
    """A table function (group_id, x, y rows of one partition) -> k best; points: (ids, coordinates), held by each worker."""
    ids, at = points

    @udtf(returnType="group_id long, rk int, point_id long, td double")
    class GroupNearest:
        def __init__(self):
            self.rows, self.group = [], None

        def eval(self, row):
            self.group = row["group_id"]
            self.rows.append((row["c0"], row["c1"]))

        def terminate(self):
            if self.rows:
                got, _ = box_scan(Tree(ids, at), np.array(self.rows, float), k)
                for i, (t, p) in enumerate(got):
                    yield self.group, i + 1, p, t

    return GroupNearest


def register(spark: SparkSession, points=None, k: int = 8) -> None:
    """Temporary functions of this session; with points also group_nearest(TABLE(q) PARTITION BY group_id)."""
    for name, (args, body) in SCALAR.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")
    spark.sql(HILBERT2)
    spark.udf.register("total_dist", total_dist)
    spark.udf.register("centre_of", centre_of)
    if points is not None:
        spark.udtf.register("group_nearest", nearest_function(points, k))


def mbr_of(x: str, y: str):
    return [F.min(x).alias("lo0"), F.max(x).alias("hi0"), F.min(y).alias("lo1"), F.max(y).alias("hi1")]
