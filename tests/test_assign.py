"""Assignments without a row for each pair."""

from pyspark.sql import functions as F

from meetpoint.operators.assign import assign_capacity, assign_nearest, cluster_cost


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_nearest_shuffles_no_pairs(spark):
    p = spark.range(500).select(F.col("id").alias("point_id"), (F.col("id") % 40 * 10.0).alias("c0"), (F.col("id") % 7 * 10.0).alias("c1"))
    q = spark.range(300).select((299 - F.col("id")).alias("q_id"), (F.col("id") % 50 * 20.0).alias("c0"), (F.col("id") % 3 * 20.0).alias("c1"))
    got = assign_nearest(p, q, 2)
    assert "NestedLoop" not in _plan(got) and "SortAggregate" not in _plan(got)
    dist = F.sqrt((p.c0 - q.c0) * (p.c0 - q.c0) + (p.c1 - q.c1) * (p.c1 - q.c1))
    want = p.crossJoin(q).select("point_id", dist.alias("dist"), "q_id").groupBy("point_id").agg(F.min(F.struct("dist", "q_id")).alias("b"))
    assert sorted(map(tuple, got.collect())) == sorted((r.point_id, r.b.q_id, r.b.dist) for r in want.collect())


def test_capacity_has_no_last_round(spark):
    """60 facilities of one place for a point each: more rounds than 50 if each took one."""
    at = lambda name: spark.range(60).select(F.col("id").alias(name), F.lit(1.0).alias("c0"), F.lit(2.0).alias("c1"))
    got = assign_capacity(at("point_id"), at("q_id"), 2, 1).collect()
    assert len({r.point_id for r in got}) == len({r.facility_id for r in got}) == len(got) == 60


def test_capacity_fills_all_places_when_points_are_too_many(spark):
    at = lambda name, n: spark.range(n).select(F.col("id").alias(name), (F.col("id") % 2).cast("double").alias("c0"), F.lit(2.0).alias("c1"))
    got = assign_capacity(at("point_id", 50), at("q_id", 6), 2, 5).groupBy("facility_id").count().collect()
    assert sorted((r.facility_id, r["count"]) for r in got) == [(i, 5) for i in range(6)]


def test_cost_shuffles_no_pairs(spark):
    p = spark.range(90).select(F.col("id").alias("point_id"), F.col("id").cast("double").alias("c0"), F.lit(0.0).alias("c1"))
    q = spark.range(3).select(F.col("id").alias("q_id"), (F.col("id") * 30.0 + 10).alias("c0"), F.lit(0.0).alias("c1"))
    got = cluster_cost(p, q, 2)
    assert "NestedLoop" not in _plan(got)
    assert sorted((r.facility_id, r.n, r.worst) for r in got.collect()) == [(0, 26, 15.0), (1, 30, 15.0), (2, 34, 19.0)]
