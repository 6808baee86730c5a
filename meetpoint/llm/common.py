"""Things the corpus operators share: table access, scratch folders, lineage cuts."""

from __future__ import annotations

import atexit
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_made: list[tuple[SparkSession, str]] = []
#: What frees the things that operators keep in a Python worker between tasks, by operator.
_kept: dict[str, Callable[[], None]] = {}


def keeps(operator: str, forget: Callable[[], None]) -> None:
    """forget: what to call when another operator's task needs the worker's memory."""
    _kept[operator] = forget


def alone(operator: str = "") -> None:
    """At the start of a task: workers are used again, and what other operators have kept in this one goes back to the system."""
    for name, forget in _kept.items():
        if name != operator:
            forget()
    gc.collect()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # no glibc
        pass
    pa.default_memory_pool().release_unused()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A whole table, by any path that Spark can read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one made here if it is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    own = spark.sparkContext.getCheckpointDir()
    if not own:
        spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="meetpoint-"))
        own = spark.sparkContext.getCheckpointDir()
    return own.rstrip("/")


def scratch(spark: SparkSession, what: str) -> str:
    """A new folder name in the shared root; removed when the driver ends."""
    path = f"{shared_root(spark)}/{what}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


@atexit.register
def _clean() -> None:
    for spark, path in _made:
        try:
            remove(spark, path)
        except Exception:  # noqa: BLE001  the JVM may be gone; the folder is the cluster's to clear then
            return


#: Spark's own setting for a session: shuffle files of a write go when it ends, not when the driver collects garbage.
CLEANS = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


#: Rows that go to Python at a time: whole texts are long.
BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"
BATCH_ROWS = 2000


@contextmanager
def frugal(spark: SparkSession, rows: int = BATCH_ROWS):
    """Within this, what a write has shuffled is removed as soon as it ends, and batches for Python have so many rows at most."""
    before = {k: spark.conf.get(k, None) for k in (CLEANS, BATCH)}
    spark.conf.set(CLEANS, "true")
    if int(before[BATCH] or 0) <= 0 or int(before[BATCH]) > rows:
        spark.conf.set(BATCH, str(rows))
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def cut(df: DataFrame, what: str) -> DataFrame:
    """df written to the shared folder and read again: lineage ends here, and a lost executor costs nothing before it."""
    spark = df.sparkSession
    path = scratch(spark, what)
    with frugal(spark):
        df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def drop(*tables: DataFrame) -> None:
    """Frees what cut() wrote, once nothing reads it any more."""
    for df in tables:
        remove(df.sparkSession, df._scratch)


def text_bytes(col: str = "text"):
    """UTF-8 bytes of a text column; null is empty."""
    return F.coalesce(F.col(col).cast("string"), F.lit("")).cast("binary")


def ids_of(df: DataFrame, key: str, *cols: str) -> DataFrame:
    """The key column under the name it is asked by and the columns wanted, whatever else df has."""
    return df.select(F.col(key), *[F.col(c) for c in cols])
