"""Media columns as content-defined chunks.

A payload is cut where a rolling gear hash of its last 32 bytes meets a mask, so equal passages give equal chunks
wherever they stand.  Chunks are held once: a digest belongs to the smallest payload that has it, found by a join on
digests; a payload is a recipe, the ordered list of its chunks' digests and lengths.  Reading takes the recipe's chunks
in order, checks each and the whole.

Bytes are written by the task that scans them; only digests are shuffled, and the bytes of chunks that other payloads lent.

Defined cases: a null text is an empty payload (one block of padding); equal texts share all values; rows that repeat
give their row each; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetpoint.llm.common import cut, table, text_bytes

BLOCK, PAD = 576, 255
LEAST, MOST = 256, 8192
MASK = np.uint32(0x000007FF << 16)  # a cut every 2 KB or so
#: A plan of more rows than this is joined by a shuffle.
BROADCAST_ROWS = 500_000


def _gear() -> np.ndarray:
    """A number for each byte, from a mixing rule."""
    x = (np.arange(256, dtype=np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    return (x >> np.uint64(32)).astype(np.uint32)


with np.errstate(over="ignore"):
    GEAR = _gear()


def pad(text: bytes) -> bytes:
    """The payload of a text: bytes 255 up to a positive multiple of BLOCK."""
    short = -len(text) % BLOCK if text else BLOCK
    return text + bytes([PAD]) * short


def rolling(data: bytes) -> np.ndarray:
    """For each position, the sum of gear[byte] << age over the last 32 bytes: five doublings of the window."""
    h = GEAR[np.frombuffer(data, np.uint8)]
    for k in (1, 2, 4, 8, 16):
        if len(h) > k:
            older = h[:-k] << np.uint32(k)
            h = h.copy()
            h[k:] += older
    return h


def cuts(data: bytes) -> list[int]:
    """Ends of the chunks of data: LEAST to MOST bytes each, but the last."""
    spots = np.flatnonzero((rolling(data) & MASK) == 0) + 1
    out, at, n = [], 0, len(data)
    while n - at > LEAST:
        i = int(np.searchsorted(spots, at + LEAST))
        end = int(spots[i]) if i < len(spots) else n
        at = min(end, at + MOST, n)
        out.append(at)
    if at < n:
        out.append(n)
    return out


def chunks(payload: bytes) -> list[bytes]:
    ends = cuts(payload)
    return [payload[i:j] for i, j in zip([0, *ends[:-1]], ends, strict=True)]


def recipe(n_bytes: int, parts: list[bytes]) -> bytes:
    """The head of a payload's stored form: how long it is without padding, and its chunks' digests and sizes, in order."""
    head = b"CDC1" + n_bytes.to_bytes(8, "little") + len(parts).to_bytes(4, "little")
    return head + b"".join(hashlib.sha256(c).digest() + len(c).to_bytes(4, "little") for c in parts)


def _recipes(batches):
    for b in batches:
        got = [[hashlib.sha256(c).digest() for c in chunks(pad(x.as_py()))] for x in b.column("text")]
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("pkey"), pa.array(got, pa.list_(pa.binary()))], ["doc_id", "pkey", "digests"])


STORE = "doc_id long, pkey binary, rep boolean, head binary, chunks array<struct<digest: binary, size: int, bytes: binary>>"


def _store(batches):
    kind = pa.list_(pa.struct([("digest", pa.binary()), ("size", pa.int32()), ("bytes", pa.binary())]))
    for b in batches:
        rows, heads = [], []
        for text, rep, foreign in zip(b.column("text"), b.column("rep").to_pylist(), b.column("foreign").to_pylist(), strict=True):
            if not rep:
                rows.append(None)
                heads.append(None)
                continue
            text, lent = text.as_py(), set(foreign or ())
            parts = chunks(pad(text))
            heads.append(recipe(len(text), parts))
            rows.append([{"digest": hashlib.sha256(c).digest(), "size": len(c), "bytes": None if i in lent else c} for i, c in enumerate(parts)])
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("pkey"), b.column("rep"), pa.array(heads, pa.binary()), pa.array(rows, kind)], ["doc_id", "pkey", "rep", "head", "chunks"])


MEDIA = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
NAMES = [x.split()[0] for x in MEDIA.split(", ")]


def feature(payload: bytes, parts: list[bytes]) -> str:
    """Chunk count, mean sample and the shares of 16 ranges of samples."""
    x = np.frombuffer(payload, np.uint8)
    h = np.bincount(x >> 4, minlength=16) / len(x)
    return f"chunks={len(parts)};mean={x.mean():.4f};" + ",".join(f"{v:.4f}" for v in h)


def _media(batches):
    for b in batches:
        rows = []
        for head, own, lent in zip(b.column("head"), b.column("chunks"), b.column("lent"), strict=True):
            head = head.as_py()
            n = int.from_bytes(head[4:12], "little")
            have = {x["digest"]: x["bytes"] for x in lent.as_py() or ()}
            parts = []
            for c in own.as_py():
                raw = have[c["digest"]] if c["bytes"] is None else c["bytes"]
                if len(raw) != c["size"] or hashlib.sha256(raw).digest() != c["digest"]:
                    raise ValueError("a chunk differs from its digest")
                parts.append(raw)
            payload = b"".join(parts)
            if recipe(n, parts) != head:
                raise ValueError("chunks differ from their recipe")
            form = head + payload  # as stored: the recipe, then the chunks' bytes
            rows.append((n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(form), hashlib.sha256(form).hexdigest(), feature(payload, parts)))
        cols = zip(*rows, strict=True) if rows else [[] for _ in NAMES]
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("pkey"), *(pa.array(c, pa.int64() if "long" in k else pa.string()) for c, k in zip(cols, MEDIA.split(", "), strict=True))], ["doc_id", "pkey", *NAMES])


def _sent(df: DataFrame) -> DataFrame:
    """df for a broadcast if its size is small enough."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def write_chunks(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(store, lenders): a row for each document, and the (pkey, digest) whose bytes other payloads use."""
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_bytes().alias("text")).withColumn("pkey", F.unhex(F.sha2("text", 256)))
    recipes = cut(d.mapInArrow(_recipes, "doc_id long, pkey binary, digests array<binary>"), "chunk-recipes")
    classes = recipes.groupBy("pkey").agg(F.min("doc_id").alias("rep_id"), F.count("*").alias("copies"), F.min("digests").alias("digests"))
    classes = cut(classes, "chunk-classes")
    uses = classes.select("pkey", F.posexplode("digests").alias("i", "digest"))
    owner = uses.groupBy("digest").agg(F.min(F.struct("pkey", "i")).alias("o"), F.count("*").alias("n")).where("n > 1").select("digest", "o")
    shared = cut(uses.join(owner, "digest").where(~((F.col("pkey") == F.col("o.pkey")) & (F.col("i") == F.col("o.i")))), "chunk-shared")
    lenders = shared.select(F.col("o.pkey").alias("pkey"), "digest").distinct()
    foreign = shared.groupBy("pkey").agg(F.collect_list("i").alias("foreign"))
    plan = classes.where("copies > 1").select("pkey", "rep_id").join(foreign, "pkey", "full")
    plan = cut(plan, "chunk-plan")
    rep = F.coalesce(F.col("doc_id") == F.col("rep_id"), F.lit(True))
    store = d.join(_sent(plan), "pkey", "left").select("doc_id", "pkey", "text", rep.alias("rep"), "foreign").mapInArrow(_store, STORE)
    store = cut(store, "chunk-store")
    return store, lenders


def read_chunks(store: DataFrame, lenders: DataFrame) -> DataFrame:
    """A row for each document, of what the stored bytes give."""
    lend = lenders.groupBy("pkey").agg(F.collect_set("digest").alias("wanted"))
    bytes_of = store.where("rep").join(_sent(lend), "pkey").select(F.explode(F.expr("filter(chunks, c -> c.bytes is not null and array_contains(wanted, c.digest))")).alias("c")).select("c.digest", "c.bytes").dropDuplicates(["digest"])
    misses = F.expr("exists(chunks, c -> c.bytes is null)")
    asks = store.where("rep").where(misses).select("pkey", F.explode(F.expr("array_distinct(transform(filter(chunks, c -> c.bytes is null), c -> c.digest))")).alias("digest")).distinct()
    lent = asks.join(bytes_of, "digest").groupBy("pkey").agg(F.collect_list(F.struct("digest", "bytes")).alias("lent"))
    none = F.lit(None).cast("array<struct<digest: binary, bytes: binary>>")
    cols = ["doc_id", "pkey", "head", "chunks"]
    whole = store.where("rep").where(~misses).select(*cols, none.alias("lent"))
    mixed = store.where("rep").where(misses).select(*cols).join(lent, "pkey").select(*cols, "lent")
    media = cut(whole.unionByName(mixed).mapInArrow(_media, f"doc_id long, pkey binary, {MEDIA}"), "chunk-media")
    copies = store.where(~F.col("rep")).select("doc_id", "pkey")
    return media.select("doc_id", *NAMES).unionByName(copies.join(media.dropDuplicates(["pkey"]).drop("doc_id"), "pkey").select("doc_id", *NAMES))


def op4(spark, sf_dir: str) -> DataFrame:
    out = read_chunks(*write_chunks(table(spark, sf_dir, "documents")))
    return out.select("doc_id", *NAMES)
