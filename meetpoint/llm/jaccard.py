"""Exact Jaccard join of word shingles as a join in a metric space.

Jaccard distance d is a metric; documents link at d <= R.  Documents of one shingle set are one point.  Pivots are the
smallest points of min-hash buckets; a point within ZONE of its pivot belongs to the pivot's Voronoi region, any other
point is a region of its own.  What is linked with a pivot is connected by it and not compared further; the others of a
region are loose.  A region with many loose points is divided: these get pivots from among themselves and regions of their
own, recursively.  Else its loose points are joined with one another, and with those of its linked points y that

    d(y, p) >= d(x, p) - R

leaves possible for the nearest loose point x, block against block, in the task that holds the blocks; of what they connect
only spanning edges leave it.  A link between points x and y of two regions with pivots p and q and radii r and s needs

    d(p, q) <= R + r + s      and      d(x, p) >= d(p, q) - s - R, likewise for y,

so for pairs of regions the pivots come first, and only points in these windows that share a shingle with the other region
are replicated to the pair and joined there.  Regions meet only if points of theirs share a shingle among their first n -
ceil(0.75 n) + 1, which any linked pair does under any one order of the shingles, at places that leave room for a link.
The order puts shingles that many documents share last.

Which shingles count as common and which points become pivots changes the work, never the result.

Defined cases: a null or empty text, or one of white space, has an empty set and is its own component; fewer words than
SIZE are one shingle; rows that repeat give their row each, and a doc_id with several texts has the links of all and follows no
pivot; a null
doc_id links with nothing and has no component; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meetpoint.llm.common import alone, cut, drop, keeps, table, text_bytes
from meetpoint.llm.components import components

SIZE = 5
#: Links at 100 * intersection >= PERCENT * union.
PERCENT = 75
R = 1 - PERCENT / 100
HASHES = 12
#: A point follows a pivot that is within this distance, if it shares FOLLOW min-hashes with it or more.
ZONE, FOLLOW = 0.65, 2
BLOCK = 512
#: Regions are divided by new pivots so many times at most; what is left is compared block against block.
LEVELS = 3
#: Tables of up to so many ids or tokens are broadcast.
BROADCAST_ROWS = 400_000
#: The order of shingles: a bit for each of ORDER_BITS hash bits; so many common shingles are put last at most.
ORDER_BITS, COMMON = 24, 500_000
#: Shingles that a task counts at a time.
COUNTED = 2_000_000
#: Shingles of one region only are sifted out by a bit table of this many hash bits (8 MB) before any join.
MET_BITS = 26
#: Bits of a token by which regions that may meet are found, tokens of a packet at most, and of a bucket about.
KEY_BITS, PACKED, BUCKET = 48, 1_000_000, 2_000_000
KNOWN = 200_000
EPS = 1e-9
_P = np.uint64(0x9E3779B97F4A7C15)


class _Words(dict):
    def __missing__(self, w: bytes) -> int:
        if len(self) > KNOWN:
            self.clear()
        got = self[w] = xxhash.xxh3_64_intdigest(w)
        return got


_words = _Words()
keeps("jaccard", _words.clear)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingles(text: bytes, size: int = SIZE) -> np.ndarray:
    """The set of a text's word shingles as ascending 64-bit hashes."""
    words = text.lower().split()  # bytes: A-Z only, and ASCII white space only
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))
    n = min(size, len(h))
    out = h[: len(h) - n + 1].copy()
    with np.errstate(over="ignore"):
        for k in range(1, n):
            out = out * _P + h[k : len(h) - n + 1 + k]
        out = np.sort(_mix(out + np.uint64(n)))
    return out[np.r_[True, out[1:] != out[:-1]]]


_SEEDS = (np.arange(HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)) * np.uint64(0xD1B54A32D192ED03 | 1)


def _bands(s: np.ndarray) -> list[int]:
    """A bucket for each min-hash."""
    with np.errstate(over="ignore"):
        return _mix(np.array([(s * m).min() for m in _SEEDS]) + np.arange(HASHES, dtype=np.uint64)).astype(np.int64).tolist()


POINTS = "doc_id long, n long, digest binary, bands array<long>, token long, times long"


def _points(size: int):
    """Rows of documents, and rows of (token, times): shingles that three documents or more of COUNTED shingles have."""
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("digest", pa.binary()), ("bands", pa.list_(pa.int64())), ("token", pa.int64()), ("times", pa.int64())])

    def run(batches):
        alone("jaccard")
        seen, held, total = set(), [], 0

        def common():
            u, n = np.unique(np.concatenate(held), return_counts=True)
            u, n = u[n > 2], n[n > 2]
            none = [None] * len(u)
            return pa.RecordBatch.from_arrays([pa.array(none, t.type) for t in list(schema)[:4]] + [pa.array(u.view(np.int64)), pa.array(n)], schema=schema)

        for b in batches:
            rows = []
            for i, t in zip(b.column("doc_id").to_pylist(), b.column("text"), strict=True):
                s = shingles(t.as_py(), size)
                d = xxhash.xxh3_128_digest(s.tobytes())
                rows.append((i, len(s), d, _bands(s) if len(s) else None))
                if d not in seen and len(s):
                    seen.add(d)
                    held.append(s)
                    total += len(s)
                    if total > COUNTED:
                        yield common()
                        seen, held, total = set(), [], 0
            none = pa.array([None] * len(rows), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows, strict=True), schema, strict=False)] + [none, none], schema=schema) if rows else pa.RecordBatch.from_pylist([], schema)
        if held:
            yield common()

    return run


def _firsts(size: int, bits):
    """(doc_id, n, tokens): the shingles that a link must share one of."""

    def run(batches):
        last = bits.value
        for b in batches:
            ids, ns, flat = [], [], []
            for i, t in zip(b.column("doc_id").to_pylist(), b.column("text"), strict=True):
                s = shingles(t.as_py(), size)
                if i is None or not len(s):
                    continue
                late = last[(s >> np.uint64(64 - ORDER_BITS)).astype(np.int64)]
                k = len(s) - -(-PERCENT * len(s) // 100) + 1
                front = s[~late][:k]
                if len(front) < k:
                    front = np.concatenate([front, s[late][: k - len(front)]])
                ids.append(i)
                ns.append(len(s))
                flat.append(front.view(np.int64))
            at = np.concatenate([[0], np.cumsum([len(f) for f in flat])]).astype(np.int32)
            tokens = pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(flat) if flat else np.zeros(0, np.int64)))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(ns, pa.int64()), tokens], ["doc_id", "n", "tokens"])

    return run


def _packets(bits: int):
    """Rows (zone, tokens) as packets (bucket, low, high, zones) of sorted token keys; zones is null where each key is of a region of its own.

    A key is the upper KEY_BITS of a token; a bucket its first bits, low and high the rest's 32 last and 8 first bits.
    """

    def packed(held: list[tuple[np.ndarray, np.ndarray | None]]):
        for own in (True, False):
            part = [h for h in held if (h[1] is None) == own]
            if not part:
                continue
            key = np.concatenate([t for t, _ in part]) >> np.uint64(64 - KEY_BITS)
            if own:
                key, zone = np.sort(key), None
            else:
                zone = np.concatenate([z for _, z in part])
                order = np.lexsort((zone, key))
                key, zone = key[order], zone[order]
                first = np.r_[True, (key[1:] != key[:-1]) | (zone[1:] != zone[:-1])]
                key, zone = key[first], zone[first]
            bucket = (key >> np.uint64(KEY_BITS - bits)).astype(np.int64)
            low, high = key.astype("<u4"), (key >> np.uint64(32)).astype("<u4")
            starts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
            ends = [*starts[1:].tolist(), len(key)]
            cut_ = lambda x: pa.array([x[i:j].tobytes() for i, j in zip(starts.tolist(), ends, strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(bucket[starts]), cut_(low), cut_(high), pa.array([None] * len(starts), pa.binary()) if own else cut_(zone.astype("<i8"))], ["bucket", "low", "high", "zones"])

    def run(batches):
        held, total = [], 0
        for b in batches:
            t = b.column("tokens")
            at, flat = t.offsets.to_numpy(), np.asarray(t.values).view(np.uint64)
            n, zoned = np.diff(at), np.asarray(b.column("zoned"))
            flat, own = flat[at[0] : at[-1]], np.repeat(~zoned, n)
            zone = np.repeat(np.asarray(b.column("zone")), n)
            held += [(flat[own], None), (flat[~own], zone[~own])]
            total += len(flat)
            if total > PACKED:
                yield from packed(held)
                held, total = [], 0
        yield from packed([h for h in held if len(h[0])])

    return run


def _meeting(batches):
    """Of packets sorted by bucket, the keys that two regions or more have."""
    bucket, held = None, []

    def keys():
        own = np.concatenate([k for k, z in held if z is None] or [np.zeros(0, np.uint64)])
        more = [(k, z) for k, z in held if z is not None]
        if more:
            key, zone = np.concatenate([k for k, _ in more]), np.concatenate([z for _, z in more])
            order = np.lexsort((zone, key))
            key, zone = key[order], zone[order]
            own = np.concatenate([own, key[np.r_[True, (key[1:] != key[:-1]) | (zone[1:] != zone[:-1])]]])
        u, n = np.unique(own, return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(u[n > 1].astype(np.int64))], ["key"])

    for b in batches:
        for k, low, high, zones in zip(b.column("bucket").to_pylist(), b.column("low"), b.column("high"), b.column("zones"), strict=True):
            if k != bucket:
                if held:
                    yield keys()
                bucket, held = k, []
            key = np.frombuffer(high.as_buffer(), "<u4").astype(np.uint64) << np.uint64(32) | np.frombuffer(low.as_buffer(), "<u4").astype(np.uint64)
            held.append((key, None if not zones.is_valid else np.frombuffer(zones.as_buffer(), "<i8").copy()))
    if held:
        yield keys()


def meeting(placed: DataFrame) -> DataFrame:
    """(key): the upper KEY_BITS of the tokens that several regions have, or seem to by these bits. placed: (tokens, zone, zoned).

    Tokens are shuffled as sorted packets, some 4 bytes each; a bucket has about BUCKET of them, whatever the input.
    """
    total = placed.agg(F.sum(F.size("tokens"))).first()[0] or 0
    bits = int(min(KEY_BITS - 8, max(6, np.ceil(np.log2(max(1, total) / BUCKET)))))
    packets = placed.select("tokens", "zone", "zoned").mapInArrow(_packets(bits), "bucket long, low binary, high binary, zones binary")
    return cut(packets.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_meeting, "key long"), "jaccard-met")


def _kept(bits):
    """(doc_id, n, pos, token) of firsts' tokens whose bit is set."""

    def run(batches):
        words = bits.value
        for b in batches:
            t = b.column("tokens")
            at, flat = t.offsets.to_numpy(), np.asarray(t.values)
            own = np.repeat(np.arange(b.num_rows), np.diff(at))
            flat = flat[at[0] : at[-1]]
            slot = flat.view(np.uint64) >> np.uint64(64 - MET_BITS)
            use = np.flatnonzero((words[(slot >> np.uint64(6)).astype(np.int64)] >> (slot & np.uint64(63))) & np.uint64(1))
            row = own[use]
            pos = use - (at[:-1] - at[0])[row]
            ids, n = (np.asarray(b.column(c)) for c in ("doc_id", "n"))
            yield pa.RecordBatch.from_arrays([pa.array(ids[row]), pa.array(n[row]), pa.array(pos.astype(np.int32)), pa.array(flat[use])], ["doc_id", "n", "pos", "token"])

    return run


def _bit_table(keys: DataFrame) -> np.ndarray:
    """A bit for each of 2^MET_BITS hash ranges with a key: at most 2^(MET_BITS - 6) rows come to the driver."""
    slot = F.shiftrightunsigned("key", KEY_BITS - MET_BITS)
    rows = keys.groupBy(F.shiftright(slot, 6).alias("w")).agg(F.bit_or(F.expr(f"shiftleft(1L, cast(shiftrightunsigned(key, {KEY_BITS - MET_BITS}) & 63 as int))")).alias("bits")).toArrow()
    out = np.zeros(1 << (MET_BITS - 6), np.uint64)
    out[np.asarray(rows.column("w"))] = np.asarray(rows.column("bits")).view(np.uint64)
    return out


def _sent(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def distances(pairs: DataFrame, docs: DataFrame, size: int = SIZE) -> DataFrame:
    """pairs (a, b) with d, and linked. docs: (doc_id, text).

    Each text of b moves once, to a task that has a's too; an a with more than BLOCK partners has several such tasks.
    """
    pairs = cut(pairs.select("a", "b").distinct(), "jaccard-pairs")
    parts = pairs.groupBy("a").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("parts"))
    split = parts.where("parts > 1")
    theirs = pairs.join(_sent(split), "a", "left").select("a", F.pmod(F.xxhash64("b"), F.coalesce("parts", F.lit(1))).cast("int").alias("part"), F.lit(1).alias("side"), F.col("b").alias("doc_id"))
    ours = parts.select("a", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(0).alias("side"), F.col("a").alias("doc_id"))
    tasks = cut(theirs.unionByName(ours), "jaccard-tasks")
    rows = docs.join(_sent(tasks), "doc_id").select("a", "part", "side", "doc_id", "text").repartition("a", "part").sortWithinPartitions("a", "part", "side", "doc_id")

    def run(batches):
        key, own = None, []
        for b in batches:
            out = []
            for a, part, side, i, t in zip(*(b.column(c).to_pylist() for c in ("a", "part", "side", "doc_id")), b.column("text"), strict=True):
                if (a, part) != key:
                    key, own = (a, part), []
                y = shingles(t.as_py(), size)
                if not side:
                    own.append(y)
                    continue
                for x in own:
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    either = len(x) + len(y) - both
                    out.append((a, i, 1 - both / either if either else 1.0, bool(either) and 100 * both >= PERCENT * either))
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in out], t) for c, t in enumerate((pa.int64(), pa.int64(), pa.float64(), pa.bool_()))], ["a", "b", "d", "linked"])

    found = rows.mapInArrow(run, "a long, b long, d double, linked boolean").groupBy("a", "b").agg(F.min("d").alias("d"), F.max("linked").alias("linked"))
    out = cut(found, "jaccard-distances")
    drop(pairs, tasks)
    return out


def _connected(sets: list[np.ndarray], side: np.ndarray) -> np.ndarray:
    """The smallest index that each set is connected with. side: sets of one side aren't compared, if there are two."""
    n = np.array([len(x) for x in sets])
    _, token, df = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(sets)), n)
    m = len(sets)
    both = np.zeros(m * m, np.int64)
    order = np.argsort(token, kind="stable")
    owner, starts = owner[order], np.concatenate([[0], np.cumsum(df)[:-1]])
    for k in np.unique(df[(df > 1) & (df <= 12)]):  # few sets have it: count their pairs
        rows = owner[starts[df == k][:, None] + np.arange(k)]
        for i in range(k):
            for j in range(i + 1, k):
                both += np.bincount(rows[:, i] * m + rows[:, j], minlength=m * m) if len(rows) * 4 > m * m else 0
                if len(rows) * 4 <= m * m:
                    np.add.at(both, rows[:, i] * m + rows[:, j], 1)
    both = both.reshape(m, m)
    both += both.T
    often = np.flatnonzero(df > 12)
    for i in range(0, len(often), 2048):  # many do: a product of their incidence
        part = often[i : i + 2048]
        x = np.zeros((m, len(part)), np.float32)
        for j, t in enumerate(part):
            x[owner[starts[t] : starts[t] + df[t]], j] = 1
        both += (x @ x.T).astype(np.int64)
    link = 100 * both >= PERCENT * (n[:, None] + n[None, :] - both)
    if (side != side[0]).any():
        link &= side[:, None] != side[None, :]
    np.fill_diagonal(link, True)
    label = np.arange(m)
    while True:
        new = np.where(link, label[None, :], m).min(axis=1)
        new = np.minimum(new, label[new])
        if (new == label).all():
            return label
        label = new


def local_links(members: DataFrame, docs: DataFrame, size: int = SIZE) -> DataFrame:
    """Edges (a, b) that connect what links connect within each group. members: (g1, g2, side, doc_id).

    A side of more than BLOCK points is dealt into blocks; each pair of blocks (of both sides, if there are two) is one task's.
    """
    side = ["g1", "g2", "side"]
    members = cut(members.distinct(), "jaccard-members")
    sizes = members.groupBy(*side).agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    dealt = members.join(sizes, side).withColumn("blk", F.pmod(F.xxhash64("doc_id"), F.col("blocks")).cast("int"))
    other = sizes.groupBy("g1", "g2").agg(F.max(F.when(F.col("side") == 0, F.col("blocks"))).alias("n0"), F.max(F.when(F.col("side") == 1, F.col("blocks"))).alias("n1"))
    dealt = dealt.join(other, ["g1", "g2"])
    # within one side: every block with itself and each later one; between two: every block with each of the other side
    pair = F.expr("""case when n1 is null then transform(sequence(0, n0 - 1), o -> struct(least(o, blk) as l, greatest(o, blk) as r))
      when side = 0 then transform(sequence(0, n1 - 1), o -> struct(blk as l, o as r)) else transform(sequence(0, n0 - 1), o -> struct(o as l, blk as r)) end""")
    tasks = dealt.where("n0 is not null").select("g1", "g2", "side", "doc_id", F.explode(pair).alias("t")).select("g1", "g2", "t.l", "t.r", "side", "doc_id")
    tasks = cut(tasks, "jaccard-tasks")
    keys = ["g1", "g2", "l", "r"]
    rows = docs.join(_sent(tasks), "doc_id").repartition(*keys).sortWithinPartitions(*keys, "side", "doc_id").select(*keys, "side", "doc_id", "text")

    def run(batches):
        key, ids, sides, sets = None, [], [], []

        def edges():
            if len(sets) > 1:
                root = _connected(sets, np.array(sides))
                at = np.flatnonzero(root != np.arange(len(root)))
                own = np.array(ids)
                return pa.RecordBatch.from_arrays([pa.array(own[root[at]]), pa.array(own[at])], ["a", "b"])
            return None

        for b in batches:
            cols = [b.column(c).to_pylist() for c in (*keys, "side", "doc_id")]
            for *k, s, i, t in zip(*cols, b.column("text"), strict=True):
                if k != key:
                    if (out := edges()) is not None:
                        yield out
                    key, ids, sides, sets = k, [], [], []
                ids.append(i)
                sides.append(s)
                sets.append(shingles(t.as_py(), size))
        if (out := edges()) is not None:
            yield out

    out = cut(rows.mapInArrow(run, "a long, b long"), "jaccard-links")
    drop(members, tasks)
    return out


def _followed(points: DataFrame, docs: DataFrame, several: DataFrame, size: int) -> DataFrame:
    """(a, b, d, linked): of each point b that has one, the pivot a, the smallest point that shares most min-hashes with it.

    points: (rep, bands); several: (rep) of points that follow none.
    """
    keys = points.select("rep", F.explode("bands").alias("band"))
    pivots = keys.groupBy("band").agg(F.min("rep").alias("pivot"), F.count("*").alias("k")).where("k > 1").drop("k")
    asks = keys.join(_sent(several), "rep", "left_anti").join(pivots, "band").where("rep <> pivot").groupBy("rep", "pivot").agg(F.count("*").alias("k")).where(F.col("k") >= FOLLOW)
    asks = asks.groupBy("rep").agg(F.min(F.struct((-F.col("k")).alias("k"), F.col("pivot"))).alias("best"))
    return distances(asks.select(F.col("best.pivot").alias("a"), F.col("rep").alias("b")), docs, size)


def regions(points: DataFrame, docs: DataFrame, several: DataFrame, size: int = SIZE) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """(doc_id, zone, d, linked) of points that follow a pivot, which is the zone; (a, b) links found; tables to drop.

    A pivot's own linked followers are connected by it. Others of its zone are loose; where a zone has more of these than
    BLOCK, they get pivots from among themselves and zones of their own, again and again, LEVELS times at most.
    """
    zones, links, made = None, None, []
    for level in range(LEVELS):
        stars = _followed(points, docs, several, size)
        made.append(stars)
        new = stars.where("linked").select("a", "b")
        links = new if links is None else links.unionByName(new)
        near = stars.where(F.col("d") <= ZONE).select(F.col("b").alias("doc_id"), F.col("a").alias("zone"), "d", "linked")
        own = cut(near.join(near.select(F.col("zone").alias("doc_id")).distinct(), "doc_id", "left_anti"), "jaccard-zones")
        made.append(own)
        crowded = own.where("not linked").groupBy("zone").agg(F.count("*").alias("k")).where(F.col("k") > BLOCK).select("zone")
        last = level == LEVELS - 1 or crowded.isEmpty()
        again = own.limit(0) if last else cut(own.where("not linked").join(crowded, "zone", "left_semi"), "jaccard-again")
        stay = own if last else own.join(_sent(again.select("doc_id")), "doc_id", "left_anti")
        zones = stay if zones is None else zones.unionByName(stay.select(*zones.columns))
        if last:
            break
        made.append(again)
        points = points.join(_sent(again.select(F.col("doc_id").alias("rep"))), "rep", "left_semi")
    return zones, links, made


def join(docs: DataFrame, size: int = SIZE) -> DataFrame:
    """(doc_id, n_shingles, component_id) for each row of docs."""
    spark = docs.sparkSession
    d = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_bytes().alias("text"))
    got = cut(d.mapInArrow(_points(size), POINTS), "jaccard-points")
    rows = got.where("digest is not null").select("doc_id", "n", "digest", "bands")
    # points: one document for each set
    live = rows.where("n > 0 and doc_id is not null")
    points = cut(live.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("bands").alias("bands")), "jaccard-classes")
    copies = live.join(_sent(points.where("copies > 1").select("digest", "rep")), "digest").where("doc_id <> rep").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))
    several = cut(live.groupBy("doc_id").agg(F.min("digest").alias("x"), F.max("digest").alias("y")).where("x <> y").select(F.col("doc_id").alias("rep")), "jaccard-several")
    zones, links, made = regions(points.select("rep", "bands"), d, several, size)
    centres = zones.select("zone").distinct().select(F.col("zone").alias("doc_id"), "zone", F.lit(0.0).alias("d"), F.lit(True).alias("linked"))
    inside = cut(zones.select("doc_id", "zone", "d", "linked").unionByName(centres), "jaccard-inside")
    links = cut(links.unionByName(local_links(_loose(inside), d, size)), "jaccard-found")
    drop(*made)
    # the order: what many documents have comes last
    often = got.where("token is not null").groupBy("token").agg(F.sum("times").alias("times")).orderBy(F.desc("times"), "token").limit(COMMON).select("token").toArrow()["token"]
    late = np.zeros(1 << ORDER_BITS, bool)
    late[(np.asarray(often).view(np.uint64) >> np.uint64(64 - ORDER_BITS)).astype(np.int64)] = True
    firsts = cut(d.mapInArrow(_firsts(size, spark.sparkContext.broadcast(late)), "doc_id long, n long, tokens array<long>"), "jaccard-firsts")
    # a point that is its own region needs no row here; a copy is no point
    gone = copies.select(F.col("b").alias("doc_id")).distinct().join(points.select(F.col("rep").alias("doc_id")), "doc_id", "left_anti").select("doc_id", F.col("doc_id").alias("zone"), F.lit(0.0).alias("d"), F.lit(True).alias("copy"))
    known = cut(inside.select("doc_id", "zone", "d", F.lit(False).alias("copy")).unionByName(gone), "jaccard-known")

    def placed(rows: DataFrame, *cols: str) -> DataFrame:
        own = rows.join(_sent(known), "doc_id", "left").where("copy is null or not copy")
        return own.select(*cols, F.coalesce("zone", "doc_id").alias("zone"), F.coalesce("d", F.lit(0.0)).alias("d"), F.col("zone").isNotNull().alias("zoned"))

    met = meeting(placed(firsts, "tokens"))
    sifted = firsts.mapInArrow(_kept(spark.sparkContext.broadcast(_bit_table(met))), "doc_id long, n long, pos int, token long")
    spots = placed(sifted, "doc_id", "n", "pos", "token").withColumn("key", F.shiftrightunsigned("token", 64 - KEY_BITS)).join(_sent(met), "key")
    spots = cut(spots.select("doc_id", "n", "pos", "token", "zone", "d"), "jaccard-spots")
    drop(firsts, met)
    # regions that meet in tokens: their sizes, the places of a token, and how many they share leave room for a link
    side = spots.groupBy("token", "zone").agg(F.min("n").alias("low"), F.max("n").alias("high"), F.min("pos").alias("pos"))
    x, y = side.toDF("token", "a", "low1", "high1", "pos1"), side.toDF("token", "b", "low2", "high2", "pos2")
    room = F.expr(f"{100 + PERCENT} * least(high1 - pos1, high2 - pos2) >= {PERCENT} * (low1 + low2)")
    shared = x.join(y, "token").where(f"a < b and 100 * least(high1, high2) >= {PERCENT} * greatest(low1, low2)")
    shared = cut(shared.select("token", "a", "b", "low1", "high1", "low2", "high2", room.alias("room")), "jaccard-shared")
    # of a link's common shingles, those behind the first ones of the point whose first ones end first are n - first at most
    low, high = [F.min(f"low{i}") for i in (1, 2)], [F.max(f"high{i}") for i in (1, 2)]
    least = F.ceil(F.lit(PERCENT) * (low[0] + low[1]) / (100 + PERCENT)) - F.greatest(*[F.ceil(F.lit(PERCENT) * h / 100) for h in high]) + 1
    pairs = shared.groupBy("a", "b").agg(F.count("*").alias("k"), F.max("room").alias("room"), least.alias("least")).where("room and k >= least").select("a", "b")
    first = distances(pairs, d, size)
    links = links.unionByName(first.where("linked").select("a", "b"))
    radius = inside.groupBy("zone").agg(F.max("d").alias("rad"))
    wide = first.join(radius.toDF("a", "ra"), "a", "left").join(radius.toDF("b", "rb"), "b", "left").fillna(0.0, ["ra", "rb"]).where(f"ra + rb > 0 and d <= {R} + ra + rb + {EPS}")
    # points in the window at either region's rim that hold a shingle by which the two meet
    meets = cut(shared.where("room").select("token", "a", "b").join(wide.select("a", "b", F.col("d").alias("apart"), "ra", "rb"), ["a", "b"]), "jaccard-meets")
    ends = meets.select("token", F.col("a").alias("zone"), F.col("a").alias("g1"), F.col("b").alias("g2"), F.lit(0).alias("side"), "apart", F.col("rb").alias("rf")).unionByName(meets.select("token", F.col("b").alias("zone"), F.col("a").alias("g1"), F.col("b").alias("g2"), F.lit(1).alias("side"), "apart", F.col("ra").alias("rf")))
    rim = spots.join(ends, ["token", "zone"]).where(f"d + {R} + rf + {EPS} >= apart").select("g1", "g2", "side", "doc_id")
    links = links.unionByName(local_links(rim, d, size))
    final = cut(components(links.unionByName(copies)), "jaccard-components")
    drop(spots, shared, meets, first, known, inside, points)
    out = rows.select("doc_id", F.col("n").alias("n_shingles")).join(final.select(F.col("id").alias("doc_id"), F.col("component").alias("component_id")), "doc_id", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def _loose(inside: DataFrame) -> DataFrame:
    """Members (g1, g2, side, doc_id) to compare within zones: loose points with one another, and with those linked with the pivot.

    A link between a loose point x and a linked point y of one pivot p needs d(y, p) >= d(x, p) - R.
    """
    loose = inside.where("not linked")
    least = loose.groupBy("zone").agg(F.min("d").alias("least"), F.count("*").alias("k"))
    rim = inside.where("linked and doc_id <> zone").join(least, "zone").where(F.col("d") + R + EPS >= F.col("least")).select(F.col("zone").alias("g1"), F.lit(None).cast("long").alias("g2"), F.lit(1).alias("side"), "doc_id")
    facing = loose.join(rim.select(F.col("g1").alias("zone")).distinct(), "zone", "left_semi").select(F.col("zone").alias("g1"), F.lit(None).cast("long").alias("g2"), F.lit(0).alias("side"), "doc_id")
    among = loose.join(least.where("k > 1"), "zone").select(F.col("zone").alias("g1"), F.col("zone").alias("g2"), F.lit(0).alias("side"), "doc_id")
    return among.unionByName(facing.unionByName(rim).withColumn("g2", -1 - F.col("g1")))


def keep_one(docs: DataFrame) -> DataFrame:
    """docs without the near-duplicates of a document with a smaller doc_id; of rows that repeat a doc_id, all or none stay."""
    stay = join(docs).select("doc_id", "component_id").distinct()
    gone = stay.where("doc_id <> component_id").select("doc_id")
    return docs.join(_sent(cut(gone, "jaccard-gone")), "doc_id", "left_anti").select(*docs.columns)


def op6(spark, sf_dir: str) -> DataFrame:
    return join(table(spark, sf_dir, "documents"))


#: The contract as SQL: all pairs that share a shingle, then the smallest doc_id reachable.
OP6_SQL = """with recursive w as (select doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') as w from documents),
s as (select distinct doc_id, unnest(case when len(w) = 0 then [] when len(w) < 5 then [array_to_string(w, ' ')] else list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) end) as g from w),
n as (select doc_id, count(*) as n from s group by 1),
p as (select a.doc_id as a, b.doc_id as b, count(*) as k from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
l as (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * k >= 75 * (x.n + y.n - k)),
e as (select a, b from l union all select b, a from l),
r as (select doc_id as id, doc_id as c from documents union select e.b, r.c from r join e on e.a = r.id and r.c < e.b)
select d.doc_id, coalesce(n.n, 0) as n_shingles, m.c as component_id from documents d left join n using (doc_id) join (select id, min(c) as c from r group by 1) m on m.id = d.doc_id"""
