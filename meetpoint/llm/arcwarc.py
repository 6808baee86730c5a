"""Legacy ARC archives to WARC archives.

ARC files come in two versions whose record lines differ; a record is that line and as many bytes as the line
declares.  The converter reads either version and synthesises the WARC fields that ARC lacks: identifiers,
ISO timestamps, record types and SHA-256 digests.  A payload of at least MIN_REVISIT bytes that an archive set
already holds becomes a revisit record.

Defined cases: a null payload is empty; a null page id is written without the id field and comes back null; a null
url becomes urn:page:<id>; an empty table gives no file and no row; rows that repeat the keeper's page id are
responses too; other columns of the input are ignored.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from urllib.parse import quote

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetpoint.llm.common import scratch, table

MIN_REVISIT = 100
ROLL_BYTES = 32 << 20
#: The fields of an ARC record line, by version.
ARC_FIELDS = {
    1: ["url", "ip", "date", "type", "length"],
    2: ["url", "ip", "date", "type", "code", "checksum", "location", "offset", "filename", "length"],
}


@dataclass
class ArcRecord:
    url: str
    ip: str
    date: str
    mime: str
    block: bytes
    code: str = "-"


def arc_head(version: int, name: str, date: str) -> bytes:
    """The filedesc record that opens an ARC file and names its version and fields."""
    names = {1: "URL IP-address Archive-date Content-type Archive-length", 2: "URL IP-address Archive-date Content-type Result-code Checksum Location Offset Filename Archive-length"}[version]
    body = f"{version} 0 meetpoint\n{names}\n".encode()
    spare = "" if version == 1 else " 200 - - 0 " + name
    return f"filedesc://{name} 0.0.0.0 {date} text/plain{spare} {len(body)}\n".encode() + body + b"\n"


def arc_record(version: int, r: ArcRecord, offset: int = 0, name: str = "-") -> bytes:
    spare = "" if version == 1 else f" {r.code} - - {offset} {name}"
    return f"{r.url} {r.ip} {r.date} {r.mime}{spare} {len(r.block)}\n".encode() + r.block + b"\n"


def parse_arc(data: bytes) -> Iterator[ArcRecord]:
    """Records of an ARC file of either version. A line with the wrong number of fields or a length beyond the data raises ValueError."""
    at, version = 0, 0
    while at < len(data):
        if data[at : at + 1] == b"\n":
            at += 1
            continue
        end = data.find(b"\n", at)
        if end < 0:
            raise ValueError("record line without end")
        fields = data[at:end].decode("utf-8").split(" ")
        length = int(fields[-1])
        block = data[end + 1 : end + 1 + length]
        if length < 0 or len(block) != length:
            raise ValueError(f"record declares {length} bytes, {len(block)} are left")
        at = end + 1 + length
        if fields[0].startswith("filedesc://"):
            version = int(block.split(b" ", 1)[0])
            if version not in ARC_FIELDS:
                raise ValueError(f"ARC version {version}")
            continue
        if version not in ARC_FIELDS or len(fields) != len(ARC_FIELDS[version]):
            raise ValueError(f"{len(fields)} fields in a record line of version {version}")
        got = dict(zip(ARC_FIELDS[version], fields, strict=True))
        yield ArcRecord(got["url"], got["ip"], got["date"], got["type"], block, got.get("code", "-"))


def record_id(page_id: int | None) -> str:
    """An identifier from which page_of() gets the page id back."""
    if page_id is None:
        return f"<urn:uuid:{uuid.uuid4()}>"
    return f"<urn:uuid:{uuid.UUID(bytes=b'meetpage' + (page_id & (1 << 64) - 1).to_bytes(8, 'big'))}>"


def page_of(urn: str) -> int | None:
    raw = uuid.UUID(urn.strip("<>").removeprefix("urn:uuid:")).bytes
    return int.from_bytes(raw[8:], "big", signed=True) if raw[:8] == b"meetpage" else None


def split_http(block: bytes) -> bytes:
    """The payload of an HTTP response block."""
    if not block.startswith(b"HTTP/"):
        return block
    return block.partition(b"\r\n\r\n")[2]


def to_warc(r: ArcRecord, page_id: int | None, refers_to: int | None, revisit: bool) -> bytes:
    """The WARC record for an ARC record."""
    payload = split_http(r.block)
    head = r.block[: len(r.block) - len(payload)]
    d = r.date.ljust(14, "0")
    block = head if revisit else r.block
    lines = [
        "WARC/1.0",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: {record_id(page_id)}",
        f"WARC-Date: {d[:4]}-{d[4:6]}-{d[6:8]}T{d[8:10]}:{d[10:12]}:{d[12:14]}Z",
        f"WARC-Target-URI: {r.url}",
        f"WARC-IP-Address: {r.ip}",
        "Content-Type: application/http; msgtype=response",
        f"WARC-Payload-Digest: sha256:{hashlib.sha256(payload).hexdigest()}",
        f"WARC-Block-Digest: sha256:{hashlib.sha256(block).hexdigest()}",
        f"WARC-Payload-Length: {len(payload)}",
        f"Content-Length: {len(block)}",
    ]
    if revisit:
        lines[3:3] = ["WARC-Profile: http://netpreserve.org/warc/1.0/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(refers_to)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_warc(record: bytes) -> dict:
    """Header fields (names in lower case) and block of one WARC record; checks its lengths and digests."""
    head, _, rest = record.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("no WARC version line")
    got = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    block = rest[: int(got["content-length"])]
    if len(block) != int(got["content-length"]) or "sha256:" + hashlib.sha256(block).hexdigest() != got["warc-block-digest"]:
        raise ValueError("block differs from its length or digest")
    return got | {"block": block}


def members(stream, step: int = 1 << 20) -> Iterator[bytes]:
    """The gzip members of a file, one at a time."""
    z, out, data = zlib.decompressobj(31), [], b""
    while data or (data := stream.read(step)):
        out.append(z.decompress(data))
        data = z.unused_data
        if z.eof:
            yield b"".join(out)
            z, out = zlib.decompressobj(31), []
    if b"".join(out):
        raise ValueError("file ends within a gzip member")


def _open(folder: str):
    fs, path = pafs.FileSystem.from_uri(folder)
    fs.create_dir(path, recursive=True)
    return fs, path


def _write_files(folder: str):
    def run(batches):
        fs, base = _open(folder)
        ctx = TaskContext.get()
        n, out, path, size, count = 0, None, "", 0, 0
        done: list[tuple[str, int, int]] = []

        def close():
            nonlocal out
            if out is not None:
                out.close()
                done.append((path, count, size))
                out = None

        for b in batches:
            ids, urls, htmls, keeps, revs = (b.column(c) for c in ("page_id", "url", "payload", "keeper", "revisit"))
            for i in range(b.num_rows):
                if out is None:
                    path, size, count = f"{base}/part-{ctx.partitionId():06d}-{n:04d}-{ctx.taskAttemptId()}.warc.gz", 0, 0
                    out, n = fs.open_output_stream(path), n + 1
                pid, url, payload = ids[i].as_py(), urls[i].as_py(), htmls[i].as_py()
                version = 1 + (pid or 0) % 2
                uri = quote(url, safe="/:?&=#%+,;@~!$'()*[]") if url else f"urn:page:{pid}"
                http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode() + payload
                legacy = arc_head(version, "pages.arc", "20240101000000") + arc_record(version, ArcRecord(uri, "0.0.0.0", "20240101000000", "text/html", http, "200"), 0, "pages.arc")
                for r in parse_arc(legacy):
                    z = zlib.compressobj(6, zlib.DEFLATED, 31)
                    raw = z.compress(to_warc(r, pid, keeps[i].as_py(), revs[i].as_py())) + z.flush()
                    out.write(raw)
                    size, count = size + len(raw), count + 1
                if size >= ROLL_BYTES:
                    close()
        close()
        yield pa.RecordBatch.from_pydict({"path": [x[0] for x in done], "records": [x[1] for x in done], "bytes": [x[2] for x in done]}, schema=pa.schema([("path", pa.string()), ("records", pa.int64()), ("bytes", pa.int64())]))

    return run


READ = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, target_uri string, warc_file string"


def _read_files(folder: str):
    names = [x.split()[0] for x in READ.split(", ")]
    schema = pa.schema([(n, pa.int64() if n in ("page_id", "payload_bytes", "refers_to") else pa.string()) for n in names])

    def run(batches):
        fs, _ = pafs.FileSystem.from_uri(folder)
        for b in batches:
            for path, records in zip(b.column("path").to_pylist(), b.column("records").to_pylist(), strict=True):
                rows, seen = [], 0
                with fs.open_input_stream(path) as f:
                    for raw in members(f):
                        w = parse_warc(raw)
                        seen += 1
                        kind = w["warc-type"]
                        digest, size = w["warc-payload-digest"].removeprefix("sha256:"), int(w["warc-payload-length"])
                        if kind == "response":
                            body = split_http(w["block"])
                            if (size, digest) != (len(body), hashlib.sha256(body).hexdigest()):
                                raise ValueError(f"payload of {w['warc-record-id']} differs from its digest")
                        rows.append((page_of(w["warc-record-id"]), size, digest, kind, page_of(w["warc-refers-to"]) if kind == "revisit" else None, w["warc-target-uri"], path.rsplit("/", 1)[-1]))
                        if len(rows) >= 5000:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
                            rows = []
                if seen != records:
                    raise ValueError(f"{path} has {seen} records, {records} were written")
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return run


def plan_records(pages: DataFrame, min_bytes: int = MIN_REVISIT) -> DataFrame:
    """(page_id, url, payload, keeper, revisit): which pages are held whole and which point to an equal payload.

    Digests are made and grouped in the JVM (with partial aggregation); the join back to the pages is on the digest, and
    payloads too small for a revisit get keys of their own, so that only a hot digest is a hot key, which AQE splits.
    """
    p = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary").alias("payload"))
    p = p.withColumn("key", F.when(F.octet_length("payload") >= min_bytes, F.sha2("payload", 256)).otherwise(F.concat(F.lit("own:"), F.coalesce(F.col("page_id").cast("string"), F.lit("-")))))
    first = p.where(F.octet_length("payload") >= min_bytes).groupBy("key").agg(F.min("page_id").alias("keeper"), F.count("*").alias("copies")).where("copies > 1").drop("copies")
    return p.join(first, "key", "left").select("page_id", "url", "payload", "keeper", F.coalesce(F.expr("keeper is not null and not (page_id <=> keeper)"), F.lit(False)).alias("revisit"))


def write_archives(pages: DataFrame, folder: str) -> DataFrame:
    """Writes WARC files into folder and returns the manifest (path, records, bytes) of the files that count.

    A task that is run again writes files under new names; only those that a finished task names are in the manifest.
    """
    manifest = scratch(pages.sparkSession, "warc-manifest")
    plan_records(pages).mapInArrow(_write_files(folder), "path string, records long, bytes long").write.parquet(manifest)
    return pages.sparkSession.read.schema("path string, records long, bytes long").parquet(manifest)


def read_archives(manifest: DataFrame, folder: str) -> DataFrame:
    """A row per record of the files in the manifest; lengths, counts and digests are verified."""
    files = manifest.count()
    return manifest.repartition(max(1, min(files, 100_000))).mapInArrow(_read_files(folder), READ)


def op10(spark, sf_dir: str) -> DataFrame:
    folder = scratch(spark, "warc")
    rows = read_archives(write_archives(table(spark, sf_dir, "pages"), folder), folder)
    return rows.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


#: The same rows by SQL. The archive round trip must not change them.
OP10_SQL = """
with p as (select page_id, encode(coalesce(html, '')) as b, coalesce(html, '') as t from pages),
d as (select page_id, octet_length(b)::bigint as payload_bytes, sha256(t) as payload_digest from p),
k as (select payload_digest, min(page_id) as keeper from d where payload_bytes >= 100 group by 1)
select d.page_id, d.payload_bytes, d.payload_digest,
  case when k.keeper is not null and k.keeper <> d.page_id then 'revisit' else 'response' end as record_type,
  case when k.keeper <> d.page_id then k.keeper end as refers_to
from d left join k on d.payload_digest = k.payload_digest and d.payload_bytes >= 100
"""
