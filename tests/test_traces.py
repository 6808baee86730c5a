"""Time-aligned groups and reports."""

from meetpoint.operators import traces


def test_as_of(spark):
    e = spark.createDataFrame([(1, "2024-01-01 00:00:00", 1.0, 1.0), (1, "2024-01-01 02:00:00", 2.0, 2.0), (2, "2024-01-01 01:30:00", 5.0, 5.0)], "user_id long, ts string, c0 double, c1 double")
    t = spark.createDataFrame([(7, "2024-01-01 01:00:00"), (8, "2024-01-01 02:00:00")], "group_id long, at string")
    rows = {tuple(r) for r in traces.positions_as_of(e, t).collect()}
    assert rows == {(7, 1, 1.0, 1.0), (8, 1, 2.0, 2.0), (8, 2, 5.0, 5.0)}


def test_reports(spark):
    r = traces.rounds(spark, [(1.0, 9.0), (3.0, 8.0)]).collect()
    assert [tuple(x) for x in r] == [(0, 1.0, 9.0, None, 9.0), (1, 3.0, 8.0, 2.0, 8.0)]
    s = spark.createDataFrame([(1, 0, 5.0, 4.0), (1, 1, 3.0, 2.0), (1, 2, 13.0, 12.0)], "point_id long, step int, dist double, box_min double")
    low = {x.step: (x.acc, x.rest, x.lower) for x in traces.running_bounds(s).collect()}
    assert low == {0: (5.0, 14.0, 19.0), 1: (8.0, 12.0, 20.0), 2: (21.0, 0.0, 21.0)}
    a = spark.createDataFrame([(0, 1, 5, 1.0)], "group_id long, rk int, point_id long, td double")
    assert traces.agreement(a, a).count() == 0 and traces.agreement(a, a.withColumn("td", a.td + 1)).count() == 2
    q = spark.createDataFrame([(0, 1.0, 2.0), (1, 3.0, 4.0)], "group_id long, c0 double, c1 double")
    assert traces.statistics(q).first().n == 2
