"""Connected components of an edge table: stars are folded towards the smallest id until nothing changes.

No step collects a node's neighbours: minima are aggregated (with partial aggregation) and joined back on the node, where
AQE splits a hub's edges.  Every round ends in a written table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetpoint.llm.common import cut, drop


def _both(e: DataFrame) -> DataFrame:
    return e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(id, component) of each id in edges (a, b): component is the smallest id reachable. Null ends and loops are ignored."""
    e = edges.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    e = cut(e, "edges")
    stamp = None
    for _ in range(most_rounds):
        # larger neighbours of a node go to the smallest of all its neighbours and itself
        both = _both(e)
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        up = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        # then a node and its smaller neighbours go to the smallest of these
        up = up.where("a <> b").distinct()
        low = up.groupBy("a").agg(F.min("b").alias("m"))
        down = up.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b")))
        new = cut(down.where("a <> b").distinct(), "edges")
        drop(e)
        e = new
        now = e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(now) == stamp:
            break
        stamp = tuple(now)
    else:
        raise RuntimeError("components did not settle")
    roots = e.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct()
    return e.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(roots)
