"""The packed layout that stands for a tree on the points: range-clustered Parquet on a space-filling key, in two scales.

Cells are the unit of reading (a run of consecutive rows; a directory row holds id, count and rectangle), pages of
page_points the unit of accounting within.  Rows are numbered by range partitions and their offsets, never by a window
over all rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meetpoint.functions.curves import space_key
from meetpoint.functions.geometry import axes
from meetpoint.sources.points import PointSet, mbr, unwritten, written


@dataclass
class Layout:
    leaf: DataFrame  # node_id, page_id, point_id, c0..
    cells: DataFrame  # node_id, n, lo0.., hi0..
    pages: DataFrame  # page_id, node_id, n, lo0.., hi0..
    d: int
    cell_points: int
    page_points: int
    space: tuple | None = None  # the workspace, where it is more than the cells' own box
    sifted: bool = False  # whether points that a sieve has dropped are missing

    def box(self) -> tuple:
        """lo0.., hi0.. of the workspace."""
        d = range(self.d)
        return self.space or tuple(self.cells.agg(*[F.min(f"lo{i}") for i in d], *[F.max(f"hi{i}") for i in d]).first())

    def save(self, path: str) -> None:
        for name in ("leaf", "cells", "pages"):
            getattr(self, name).write.parquet(f"{path}/{name}")
        spark = self.leaf.sparkSession
        spark.createDataFrame([(self.d, self.cell_points, self.page_points)], "d int, cell_points int, page_points int").coalesce(1).write.json(f"{path}/meta")


def load_layout(spark: SparkSession, path: str) -> Layout:
    meta = spark.read.schema("d int, cell_points int, page_points int").json(f"{path}/meta").first()
    return Layout(*[spark.read.parquet(f"{path}/{name}") for name in ("leaf", "cells", "pages")], meta.d, meta.cell_points, meta.page_points)


def _dealt(df: DataFrame, order: list[str], parts: int | None = None) -> DataFrame:
    """df in ranges of the given total order, sorted and written; __at has the range and the place in it."""
    parts = parts or max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    # written before it is counted: ranges come from samples, and must not be drawn twice
    return written(df.repartitionByRange(parts, *order).sortWithinPartitions(*order).select("*", F.monotonically_increasing_id().alias("__at")), "ranges")


def _numbered(dealt: DataFrame) -> DataFrame:
    """rn from 0 for the rows of _dealt(), which are not shuffled again: ranges are counted, places are known."""
    part = F.shiftright("__at", 33)  # monotonically_increasing_id() counts in the lower 33 bits
    sizes = dealt.groupBy(part.alias("__part")).agg(F.count("*").alias("__n"))
    before = sizes.select("__part", F.coalesce(F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    rn = F.col("__before") + F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    return dealt.withColumn("__part", part).join(F.broadcast(before), "__part").withColumn("rn", rn).drop("__part", "__at", "__before")


def number_rows(df: DataFrame, order: list[str], parts: int | None = None) -> DataFrame:
    """df with rn from 0 in the given total order, clustered and sorted by it."""
    return _numbered(_dealt(df, order, parts))


def build_layout(p: PointSet, cell_points: int = 1_000_000, page_points: int = 50, order: str = "hilbert", cells: int | None = None) -> Layout:
    """cells: so many instead of cells of cell_points; the points are counted where they are written."""
    keyed = p.df.select("point_id", *p.c).withColumn("__key", space_key([F.col(a) for a in p.c], p.lo, p.hi, order=order))
    dealt = _dealt(keyed, ["__key", "point_id"])
    if cells:
        cell_points = dealt.count() // cells
    cell_points = max(page_points, cell_points - cell_points % page_points)
    rows = _numbered(dealt)
    leaf = written(rows.select(F.floor(F.col("rn") / cell_points).alias("node_id"), F.floor(F.col("rn") / page_points).alias("page_id"), "point_id", *p.c), "leaf")
    unwritten(dealt)
    pages = written(mbr(leaf, p.d, ["page_id", "node_id"]), "pages")
    d = range(p.d)
    own = pages.groupBy("node_id").agg(F.sum("n").alias("n"), *[F.min(f"lo{i}").alias(f"lo{i}") for i in d], *[F.max(f"hi{i}").alias(f"hi{i}") for i in d])
    return Layout(leaf, written(own, "cells"), pages, p.d, cell_points, page_points)


def make_blocks(q: DataFrame, d: int, lo: list[float], hi: list[float], block_size: int | None = 10_000, n_blocks: int | None = None, order: str = "hilbert") -> DataFrame:
    """Query points (q_id, c0..) in consecutive blocks along the curve: block_id is added; the last block may be short."""
    keyed = q.withColumn("__key", space_key([F.col(a) for a in axes(d)], lo, hi, order=order))
    dealt = _dealt(keyed, ["__key", "q_id"])
    if n_blocks:
        block = F.floor(F.col("rn") * n_blocks / max(1, dealt.count()))
    else:
        block = F.floor(F.col("rn") / block_size)
    out = written(_numbered(dealt).withColumn("block_id", block.cast("long")).drop("__key", "rn"), "blocks")
    unwritten(dealt)
    return out


def tree_blocks(q: DataFrame, d: int, lo: list[float], hi: list[float], block_size: int) -> DataFrame:
    """Blocks from the leaves of a layout on the query points, not from the curve alone: pages are packed by x, then by y."""
    n = q.count()
    leaves = max(1, -(-n // block_size))
    slices = max(1, round(leaves**0.5))
    rows = number_rows(q, ["c0", "q_id"]).withColumn("__slice", F.floor(F.col("rn") * slices / max(1, n)))
    within = Window.partitionBy("__slice").orderBy("c1" if d > 1 else "c0", "q_id")
    rows = rows.withColumn("block_id", F.col("__slice") * (1 << 20) + F.floor((F.row_number().over(within) - 1) / block_size))
    return written(rows.drop("__slice", "rn"), "blocks")
