"""Groups aligned in time, and reports on how a method came to its answer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def positions_as_of(events: DataFrame, times: DataFrame, user: str = "user_id", ts: str = "ts", points: list[str] = ("c0", "c1")) -> DataFrame:
    """(group_id, user, c0..): each user's last position at or before each time of times (group_id, at).

    Times are sent (they are a report's, not the data's); a user's events and the times asked of it are read in one order, and
    the last position before a time is carried to it, so no event meets every time.
    """
    users = events.select(user).distinct()
    asked = users.crossJoin(F.broadcast(times)).select(F.col(user), F.col("at").cast("timestamp").alias("t"), "group_id", *[F.lit(None).cast("double").alias(p) for p in points], F.lit(1).alias("ask"))
    seen = events.select(F.col(user), F.col(ts).cast("timestamp").alias("t"), F.lit(None).cast("long").alias("group_id"), *[F.col(p).cast("double").alias(p) for p in points], F.lit(0).alias("ask"))
    before = Window.partitionBy(user).orderBy("t", "ask", *points).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = F.last(F.when(F.col("ask") == 0, F.struct(*points)), ignorenulls=True).over(before)
    return seen.unionByName(asked).withColumn("p", last).where("ask = 1 and p is not null").select("group_id", user, "p.*")


def recent_boxes(events: DataFrame, seconds: float, user: str = "user_id", ts: str = "ts", points: list[str] = ("c0", "c1")) -> DataFrame:
    """events with n, lo0.., hi0..: count and box of the user's positions in the seconds up to and including each event.

    A range frame in time, cut into spans as long as the frame: an event also goes, as context only, to the span after its
    own, so that a user of many events is spread over tasks by time. Events without a time are left out.
    """
    reach = int(seconds * 1e6)
    t = F.unix_micros(F.col(ts).cast("timestamp"))
    rows = events.where(F.col(ts).isNotNull()).withColumn("__t", t).withColumn("__s", F.floor(F.col("__t") / reach))
    rows = rows.withColumn("__to", F.explode(F.array(F.struct(F.col("__s").alias("span"), F.lit(True).alias("own")), F.struct((F.col("__s") + 1).alias("span"), F.lit(False).alias("own")))))
    w = Window.partitionBy(user, "__to.span").orderBy("__t").rangeBetween(-reach, 0)
    box = {f"{s}{i}": f(p).over(w) for s, f in (("lo", F.min), ("hi", F.max)) for i, p in enumerate(points)}
    return rows.withColumns({"n": F.count("*").over(w)} | box).where("__to.own").drop("__t", "__s", "__to")


def rounds(spark: SparkSession, trace: list[tuple[float, float]]) -> DataFrame:
    """(round, threshold, best, rise, so_far): of a trace of (threshold, k-th total); rise to the round before, best so far."""
    df = spark.createDataFrame([(i, float(t), float(b)) for i, (t, b) in enumerate(trace)], "round int, threshold double, best double").withColumn("one", F.lit(0))
    w = Window.partitionBy("one").orderBy("round")  # a method's rounds: a few dozen rows
    return df.select("round", "threshold", "best", (F.col("threshold") - F.lag("threshold").over(w)).alias("rise"), F.min("best").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"))


def running_bounds(steps: DataFrame) -> DataFrame:
    """steps: (point_id, step, dist, box_min) -> with acc, the distance up to a step, and rest, the bound of the steps after it."""
    w = Window.partitionBy("point_id").orderBy("step")
    acc = F.sum("dist").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    rest = F.coalesce(F.sum("box_min").over(w.rowsBetween(1, Window.unboundedFollowing)), F.lit(0.0))
    return steps.select("*", acc.alias("acc"), rest.alias("rest"), (acc + rest).alias("lower"))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one answer that the other lacks, either way; empty if two methods agree."""
    cols = ["group_id", "rk", "point_id", "td"]
    return a.select(cols).exceptAll(b.select(cols)).unionByName(b.select(cols).exceptAll(a.select(cols)))


def statistics(queries: DataFrame) -> DataFrame:
    """What the planner asks of a query set: groups, points, medians of the axes (approximate)."""
    return queries.agg(F.approx_count_distinct("group_id").alias("groups"), F.count("*").alias("n"), F.percentile_approx("c0", 0.5).alias("mid0"), F.percentile_approx("c1", 0.5).alias("mid1"))
