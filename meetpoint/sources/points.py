"""Point sets: a table, its id column and its axes, under the fixed columns point_id, c0, c1, ..."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from meetpoint.functions.geometry import axes

FORMATS = ("parquet", "orc", "csv", "json")


def shared_folder(spark: SparkSession, what: str) -> str:
    """A new folder in the one that driver and executors share (spark.checkpoint.dir); only if unset, one of this machine."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="meetpoint-"))
        root = spark.sparkContext.getCheckpointDir()
    return f"{root.rstrip('/')}/{what}-{uuid.uuid4().hex}"


#: Spark's own setting for a session: shuffle files of a write go when it ends, not when the driver collects garbage.
CLEANS = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def written(df: DataFrame, what: str) -> DataFrame:
    """df as a written table, read again; what the write has shuffled goes when it ends."""
    spark, path = df.sparkSession, shared_folder(df.sparkSession, what)
    before = spark.conf.get(CLEANS, None)
    spark.conf.set(CLEANS, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANS) if before is None else spark.conf.set(CLEANS, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def unwritten(df: DataFrame) -> None:
    """Removes what written() wrote, once nothing reads it any more."""
    p = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._written)
    p.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


@dataclass
class PointSet:
    df: DataFrame
    d: int
    lo: list[float] = field(default_factory=list)
    hi: list[float] = field(default_factory=list)

    @property
    def c(self) -> list[str]:
        return axes(self.d)

    @staticmethod
    def of(df: DataFrame, id_col: str | Column, point: list | str, lo: float | list[float] = 0.0, hi: float | list[float] = 1e4, on_bad: str = "error", keep: list[str] = (), where: Column | None = None) -> PointSet:
        """point: axis Columns or names; or one array, struct or map column with its length, fields or keys as 'col:3' or 'col:x,y'.

        Dates count days and timestamps seconds since 1970. on_bad: 'error' or 'drop' rows whose coordinates are null, NaN or infinite.
        """
        if where is not None:
            df = df.where(where)
        if isinstance(point, str):
            name, _, spec = point.partition(":")
            parts = [F.col(name)[i] for i in range(int(spec))] if spec.isdigit() else [F.col(name)[k] for k in spec.split(",")]
        else:
            parts = [F.col(p) if isinstance(p, str) else p for p in point]
        ident = F.col(id_col) if isinstance(id_col, str) else id_col
        raw = df.select(ident.cast("long").alias("point_id"), *[F.col(k) for k in keep], *[p.alias(a) for p, a in zip(parts, axes(len(parts)), strict=True)])
        for a in axes(len(parts)):
            kind = raw.schema[a].dataType
            if isinstance(kind, T.DateType):
                raw = raw.withColumn(a, F.unix_date(a))
            elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
                raw = raw.withColumn(a, F.unix_micros(F.col(a).cast("timestamp")) / 1e6)
            raw = raw.withColumn(a, F.col(a).cast("double"))
        bad = F.lit(False)
        for a in axes(len(parts)):
            bad = bad | F.col(a).isNull() | F.isnan(a) | (F.abs(a) == float("inf"))
        if on_bad == "drop":
            raw = raw.where(~F.coalesce(bad, F.lit(True)))
        elif on_bad == "error":
            first = axes(len(parts))[0]
            raw = raw.withColumn(first, F.when(bad, F.raise_error(F.lit("a coordinate is null, NaN or infinite"))).otherwise(F.col(first)))
        else:
            raise ValueError(f"on_bad {on_bad}")
        d = len(parts)
        wide = lambda v: [float(v)] * d if isinstance(v, (int, float)) else list(map(float, v))
        return PointSet(raw, d, wide(lo), wide(hi))

    @staticmethod
    def from_table(spark: SparkSession, name: str, id_col: str, point: list, **more) -> PointSet:
        return PointSet.of(spark.table(name), id_col, point, **more)

    @staticmethod
    def from_rows(spark: SparkSession, rows: list[tuple], **more) -> PointSet:
        """rows: (id, coordinate, ...)"""
        d = len(rows[0]) - 1 if rows else 2
        return PointSet.of(spark.createDataFrame([(int(r[0]), *map(float, r[1:])) for r in rows], "id long, " + ", ".join(f"{a} double" for a in axes(d))), "id", axes(d), **more)

    def rescale(self, src: tuple[list[float], list[float]], dst: tuple[list[float], list[float]]) -> PointSet:
        """Affine from one workspace to another."""
        new = [((F.col(a) - sl) / (sh - sl) * (dh - dl) + dl).alias(a) for a, sl, sh, dl, dh in zip(self.c, *src, *dst, strict=True)]
        return PointSet(self.df.select(*[c for c in self.df.columns if c not in self.c], *new), self.d, list(dst[0]), list(dst[1]))

    def where(self, condition: Column) -> PointSet:
        """A constrained region or attribute filter; it reaches the scan."""
        return PointSet(self.df.where(condition), self.d, self.lo, self.hi)

    def within(self, centre: list[float], radius: float, metric: str = "l2") -> PointSet:
        """Points within radius: a constant box that Parquet statistics prune by, then the distance."""
        from meetpoint.functions.geometry import point_dist

        box = F.lit(True)
        for a, x in zip(self.c, centre, strict=True):
            box = box & F.col(a).between(x - radius, x + radius)
        return self.where(box & (point_dist([F.col(a) for a in self.c], [F.lit(float(x)) for x in centre], metric) <= radius))


def read_points(spark: SparkSession, path: str, id_col: str, point: list, fmt: str = "parquet", schema: str | None = None, **more) -> PointSet:
    """Points of files. Text formats need a schema: inference would read the data twice and guess."""
    if fmt not in FORMATS:
        raise ValueError(f"format {fmt}")
    reader = spark.read.format(fmt)
    if schema:
        reader = reader.schema(schema)
    elif fmt in ("csv", "json"):
        raise ValueError(f"{fmt} needs a schema")
    return PointSet.of(reader.load(path), id_col, point, **more)


def parse_wkt(col: str) -> list[Column]:
    """x and y of 'POINT(x y)'."""
    return [F.try_element_at(F.regexp_extract_all(F.col(col), F.lit(r"(-?[0-9.]+(?:[eE][-+]?[0-9]+)?)"), F.lit(1)), F.lit(i)).cast("double") for i in (1, 2)]


def mbr(df: DataFrame, d: int, by: list[str] = ()) -> DataFrame:
    """Bounding rectangle lo0.., hi0.. and count n."""
    return df.groupBy(*by).agg(F.count("*").alias("n"), *[F.min(a).alias(f"lo{i}") for i, a in enumerate(axes(d))], *[F.max(a).alias(f"hi{i}") for i, a in enumerate(axes(d))])
