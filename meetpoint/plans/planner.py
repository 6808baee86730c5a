"""Which method: rules from the measured behaviour of the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetpoint.operators.merges import block_box_scan, block_merge, point_merge, point_merge_disk
from meetpoint.operators.neighbours import knn
from meetpoint.operators.pairs import pair_accumulate
from meetpoint.operators.result import GroupResult
from meetpoint.operators.scans import box_scan, centre_scan
from meetpoint.plans.layout import Layout, make_blocks

MEMORY_POINTS = 100_000
FEW_BLOCKS = 5
#: The share of the points' workspace up to which a query set is small enough for pairs (a fixed value of the experiments).
PAIRS_AREA = 0.02


def choose_method(n: int, groups: int = 1, block_size: int = 10_000) -> str:
    """Few query points: the box scan. One: plain neighbours. Many: merge up to FEW_BLOCKS blocks, else the block box scan.

    point_merge and pair_accumulate are never chosen: both lose to these at every setting.
    """
    if n == 0:
        raise ValueError("a group without query points has no answer")
    if n == groups:
        return "knn"
    if n <= MEMORY_POINTS or groups > 1:
        return "box_scan"
    return "block_merge" if -(-n // block_size) <= FEW_BLOCKS else "block_box_scan"


def pairs_suit(layout: Layout, queries: DataFrame) -> bool:
    """Whether pair_accumulate is at its best: the query points' box lies within the points' own and is small beside it."""
    d = layout.d
    p = layout.cells.agg(*[f(f"{s}{i}") for f, s in ((F.min, "lo"), (F.max, "hi")) for i in range(d)]).first()
    q = queries.agg(*[f(f"c{i}") for f in (F.min, F.max) for i in range(d)]).first()
    if q[0] is None or p[0] is None:
        return False
    share = 1.0
    for i in range(d):
        if q[i] < p[i] or q[d + i] > p[d + i]:
            return False
        share *= (q[d + i] - q[i]) / max(p[d + i] - p[i], 1e-12)
    return share <= PAIRS_AREA * (1 + 1e-9)


def group_nearest(layout: Layout, queries: DataFrame, k: int = 1, method: str = "auto", lo: list[float] | None = None, hi: list[float] | None = None, block_size: int = 10_000, **more) -> GroupResult:
    """The k points of the layout with the least total distance to each group of queries (group_id?, q_id?, c0.., w?)."""
    n = queries.count()
    groups = queries.select("group_id").distinct().count() if "group_id" in queries.columns else 1
    method = choose_method(n, groups, block_size) if method == "auto" else method
    if n == 0:
        raise ValueError("a group without query points has no answer")
    direct = {"knn": knn, "box_scan": box_scan, "centre_scan": centre_scan, "point_merge": point_merge, "point_merge_disk": point_merge_disk, "pair_accumulate": pair_accumulate}
    if method in direct:
        return direct[method](layout, queries, k, **more)
    if "q_id" not in queries.columns:
        queries = queries.withColumn("q_id", F.monotonically_increasing_id())
    d = layout.d
    low = lo or [r or 0.0 for r in queries.agg(*[F.min(f"c{i}") for i in range(d)]).first()]
    high = hi or [r or 0.0 for r in queries.agg(*[F.max(f"c{i}") for i in range(d)]).first()]
    blocks = make_blocks(queries.select("q_id", *[f"c{i}" for i in range(d)]), d, low, high, block_size)
    return {"block_merge": block_merge, "block_box_scan": block_box_scan}[method](layout, blocks, k, **more)
