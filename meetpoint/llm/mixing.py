"""Mixing sources to target weights by pivotal dependent rounding.

Every document of a source is to be copied target/size times on average.  The whole part is given to all; the
fractions are rounded in a reduction tree: within a node of FAN documents, two at a time trade probability, words kept
equal, until one of them is at 0 or 1; the node hands up the one document that is left.  So a source's words miss
its target by less than one document, whatever the number of tasks, and each document's expectation is exact.

Only DataFrame functions are used.  Sources by code point (null last) weigh WEIGHTS in turn.

Defined cases: a null or empty text has size 0 and nothing is taken of it; a null source is a source of its own; rows
that repeat a document share its copies in turn; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.llm.common import cut, table

WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST = 2.0
FAN = 64
#: Sources of more rows than this are not broadcast but joined under SALTS salts.
BROADCAST_SOURCES = 50_000
SALTS = 64
#: Copies of more documents than this are joined by a shuffle.
BROADCAST_DOCS = 500_000
WS = r"\x20\x09-\x0D"


def word_count(text: Column) -> Column:
    """Number of [^ \\t-\\r]+ in a text: each word with the white space around it becomes one byte."""
    one = F.regexp_replace(F.coalesce(text, F.lit("")), f"[{WS}]*+[^{WS}]++[{WS}]*+", "x")
    return F.octet_length(F.translate(one, " \t\n\x0b\x0c\r", "")).cast("long")


def source_targets(sizes: DataFrame) -> DataFrame:
    """(skey, source_size, items, target) from (skey, size, m).

    The rank of a source comes from its range partition's offset and its place there; the targets from a water level,
    raised until no target is above its cap.  Only scalars reach the driver.
    """
    src = sizes.groupBy("skey").agg(F.sum(F.col("size") * F.col("m")).alias("source_size"), F.count("*").alias("items"))
    parts = max(1, int(sizes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    src = cut(src.repartitionByRange(parts, "skey").select("*", F.spark_partition_id().alias("part")), "mix-sources")
    n = src.groupBy("part").agg(F.count("*").alias("n"))  # a row for each partition
    first = n.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    at = F.row_number().over(Window.partitionBy("part").orderBy("skey")) - 1 + F.col("before")
    src = src.join(F.broadcast(first), "part").withColumn("w", F.element_at(F.array(*map(F.lit, WEIGHTS)), (at % len(WEIGHTS) + 1).cast("int")).cast("double"))
    src = cut(src.select("skey", "source_size", "items", "w", (F.col("source_size") * MOST).alias("cap")), "mix-weights")
    words, weight = src.agg(F.sum("source_size"), F.sum("w")).first()
    level = SHARE * (words or 0) / weight if weight else 0.0
    while words:
        full = F.col("cap") <= level * F.col("w")
        capped, rest = src.agg(F.sum(F.when(full, F.col("cap")).otherwise(0.0)), F.sum(F.when(full, 0.0).otherwise(F.col("w")))).first()
        risen = (SHARE * words - capped) / rest if rest else level
        if risen <= level * (1 + 1e-15):
            break
        level = risen
    return src.select("skey", "source_size", "items", F.least("cap", level * F.col("w")).alias("target"))


def _with_source(rows: DataFrame, src: DataFrame) -> DataFrame:
    if src.count() <= BROADCAST_SOURCES:
        return rows.join(F.broadcast(src), "skey")
    salted = src.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("salt", F.pmod(F.xxhash64("doc_id", "size"), F.lit(SALTS)).cast("int")).join(salted, ["skey", "salt"]).drop("salt")


ITEM = "struct<doc_id:bigint,size:bigint,m:bigint,whole:bigint,more:bigint,p:double>"


def _fold(items: str, level: int, seed: int) -> str:
    """SQL: the array of items folded into struct(c: the item left, done: the settled ones, more raised by their bit)."""
    put = lambda x, p, more: f"named_struct('doc_id', {x}.doc_id, 'size', {x}.size, 'm', {x}.m, 'whole', {x}.whole, 'more', {x}.more + {more}, 'p', {p})"
    u = f"(shiftrightunsigned(xxhash64({seed}L, {level}, s.c.doc_id, s.c.size, x.doc_id, x.size), 11) * 1.1102230246251565E-16D)"
    gain, loss = "least(1D - s.c.p, x.p * x.size / s.c.size)", "least(s.c.p, (1D - x.p) * x.size / s.c.size)"
    clip = lambda e: f"greatest(0D, least(1D, {e}))"
    state = lambda c, d: f"named_struct('c', {c}, 'done', concat(s.done, array({d})))"
    merge = f"""
      case when s.c is null then named_struct('c', x, 'done', s.done)
      when {u} * ({gain} + {loss}) < {loss} then
        if(1D - s.c.p <= x.p * x.size / s.c.size, {state(put("x", clip(f"x.p - {gain} * s.c.size / x.size"), "0L"), put("s.c", "1D", "1L"))}, {state(put("s.c", clip(f"s.c.p + {gain}"), "0L"), put("x", "0D", "0L"))})
      else
        if(s.c.p <= (1D - x.p) * x.size / s.c.size, {state(put("x", clip(f"x.p + {loss} * s.c.size / x.size"), "0L"), put("s.c", "0D", "0L"))}, {state(put("s.c", clip(f"s.c.p - {loss}"), "0L"), put("x", "1D", "1L"))})
      end"""
    return f"aggregate({items}, named_struct('c', cast(null as {ITEM}), 'done', cast(array() as array<{ITEM}>)), (s, x) -> {merge})"


def mix(docs: DataFrame, seed: int = 20) -> DataFrame:
    """A row per row of docs: (doc_id, source, size, source_size, target, taken). taken is size times the copies."""
    skey = F.when(F.col("source").isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), F.col("source").cast("string"))).alias("skey")
    sizes = docs.select(F.col("doc_id").cast("long").alias("doc_id"), skey, word_count(F.col("text").cast("string")).alias("size"))
    sizes = cut(sizes.groupBy("doc_id", "skey", "size").agg(F.count("*").alias("m")), "mix-sizes")
    src = source_targets(sizes)
    keys = ["skey", "source_size", "target"]
    rows = _with_source(sizes, src)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    rows = rows.withColumn("r", F.when(F.abs(ratio - F.round(ratio)) < 1e-12, F.round(ratio)).otherwise(ratio)).withColumn("whole", F.floor("r").cast("long"))
    rows = rows.withColumn("e", (F.col("r") - F.col("whole")) * F.col("m")).withColumn("more", F.floor("e").cast("long")).withColumn("p", F.col("e") - F.col("more"))
    open_ = (F.col("p") > 0) & (F.col("size") > 0)
    item = F.struct("doc_id", "size", "m", "whole", "more", "p").cast(ITEM).alias("x")
    settled = [rows.where(~open_).select(*keys, item)]
    nb = F.ceil(F.col("items") / FAN)
    live = rows.where(open_).select(*keys, nb.alias("nb"), F.pmod(F.xxhash64(F.lit(seed), "doc_id", "size"), nb).alias("bucket"), item)
    most, level = src.agg(F.max(F.ceil(F.col("items") / FAN))).first()[0] or 0, 0
    while most:
        nodes = live.groupBy(*keys, "nb", "bucket").agg(F.expr("array_sort(collect_list(x)) as xs")).select(*keys, "nb", "bucket", F.expr(_fold("xs", level, seed)).alias("s"))
        nodes = cut(nodes, f"mix-level{level}")
        settled.append(nodes.select(*keys, F.explode("s.done").alias("x")))
        left = nodes.where("s.c is not null").select(*keys, F.ceil(F.col("nb") / FAN).alias("nb"), F.floor(F.col("bucket") / FAN).alias("bucket"), F.col("s.c").alias("x"))
        if most == 1:
            u = F.expr(f"shiftrightunsigned(xxhash64({seed}L, -1, x.doc_id, x.size), 11) * 1.1102230246251565E-16D")
            settled.append(left.select(*keys, F.expr("x.doc_id as doc_id"), F.expr("x.size as size"), F.expr("x.m as m"), F.expr("x.whole as whole"), (F.col("x.more") + (u < F.col("x.p")).cast("long")).alias("more"), F.col("x.p").alias("p")).select(*keys, item))
        live, most, level = left, 0 if most == 1 else -(-most // FAN), level + 1
    out = settled[0]
    for x in settled[1:]:
        out = out.unionByName(x)
    out = out.select(*keys, "x.*").withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("m") - 1)))
    taken = F.col("size") * (F.col("whole") + (F.col("i") < F.col("more")).cast("long"))
    source = F.when(F.col("skey") == "1", F.lit(None)).otherwise(F.expr("substr(skey, 2)")).alias("source")
    return out.select("doc_id", source, "size", "source_size", "target", taken.alias("taken"))


def copied(docs: DataFrame, seed: int = 20) -> DataFrame:
    """docs with each row as often as the mix takes it; rows that repeat a document share its copies in turn."""
    keys = [F.col("doc_id").cast("long").alias("__id"), F.col("source").cast("string").alias("__source"), word_count(F.col("text").cast("string")).alias("__size")]
    took = mix(docs, seed).where("size > 0").groupBy("doc_id", "source", "size").agg(F.count("*").alias("__m"), (F.sum("taken") / F.first("size")).cast("long").alias("__n")).toDF("__id", "__source", "__size", "__m", "__n")
    took = cut(took, "mix-copies")
    took = F.broadcast(took) if took.count() <= BROADCAST_DOCS else took
    same = F.expr("d.__id <=> t.__id and d.__source <=> t.__source and d.__size = t.__size")
    rows = docs.select("*", *keys).alias("d").join(took.alias("t"), same).select(*[F.col(f"d.{c}") for c in docs.columns], "d.__id", "d.__source", "d.__size", "__m", "__n")
    turn = F.row_number().over(Window.partitionBy("__id", "__source", "__size").orderBy("__m"))
    once = rows.where("__m = 1").withColumn("__k", F.col("__n"))
    shared = rows.where("__m > 1").withColumn("__i", turn).withColumn("__k", F.expr("__n div __m + if(__i <= __n % __m, 1, 0)")).drop("__i")
    return once.unionByName(shared).where("__k > 0").withColumn("__k", F.explode(F.sequence(F.lit(1).cast("long"), "__k"))).select(*docs.columns)


def op5(spark, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).drop("source")
