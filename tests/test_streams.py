"""Windows of a stream: sliding, sessions, replayed and late rows; SQL names of curve and centre."""

import time

import numpy as np
from pyspark.sql import functions as F

from meetpoint.functions.curves import hilbert2
from meetpoint.functions.sql import register
from meetpoint.streaming.groups import LateRows, window_groups

SCHEMA = "event_id long, ts timestamp, c0 double, c1 double"


def rows(spark, *minutes):
    return spark.createDataFrame([(i, m, float(m), 0.0) for i, m in minutes], "event_id long, m long, c0 double, c1 double").select("event_id", F.timestamp_seconds(F.col("m") * 60).alias("ts"), "c0", "c1")


def test_sliding_and_sessions(spark):
    e = rows(spark, (1, 5), (2, 12), (3, 50))
    slid = {r.group_id // 60: sorted(p.c0 for p in r.positions) for r in window_groups(e, window="20 minutes", slide="10 minutes").collect()}
    assert slid == {-10: [5.0], 0: [5.0, 12.0], 10: [12.0], 40: [50.0], 50: [50.0]}
    held = {r.group_id // 60: sorted(p.c0 for p in r.positions) for r in window_groups(e, session="15 minutes").collect()}
    assert held == {5: [5.0, 12.0], 50: [50.0]}


def test_replayed_and_late_rows(spark, tmp_path):
    listener = LateRows()
    spark.streams.addListener(listener)
    path = str(tmp_path / "in")
    for i, part in enumerate([rows(spark, (1, 5), (2, 6)), rows(spark, (2, 6), (3, 300)), rows(spark, (5, 301)), rows(spark, (4, 7)), rows(spark, (6, 900))]):  # a row is late by the watermark of the batch before
        part.coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1 if i < 4 else 0)  # files are taken by their times
    s = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(path)
    out = window_groups(s, window="1 hour", watermark="10 minutes", dedupe="event_id")
    q = out.writeStream.format("memory").queryName("kept_rows").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r.group_id // 3600: sorted(p.c0 for p in r.positions) for r in spark.sql("select * from kept_rows").collect()}
    assert got == {0: [5.0, 6.0], 5: [300.0, 301.0]}
    until = time.time() + 20
    while str(q.id) not in listener.ended and time.time() < until:
        time.sleep(0.1)
    spark.streams.removeListener(listener)
    assert listener.dropped[str(q.id)] == 1


def test_sql_names(spark):
    register(spark)
    cells = spark.createDataFrame([tuple(map(int, v)) for v in np.random.default_rng(0).integers(0, 1 << 16, (50, 2))], "x long, y long")
    assert cells.where(F.expr("hilbert2(x, y)") != hilbert2(F.col("x"), F.col("y"))).count() == 0
    q = spark.createDataFrame([(1.0, 0.0), (-1.0, 0.0), (0.0, 1.0), (0.0, -1.0)], "x double, y double")
    q.createOrReplaceTempView("cross_points")
    assert np.allclose(spark.sql("select centre_of(x, y) as c from cross_points").first().c, 0.0, atol=1e-4)
