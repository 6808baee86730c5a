"""Near-duplicate vectors by NN-descent.

A neighbour graph starts from windows along random projections within sign buckets, and is refined by joining each
node's neighbours with one another: neighbours of neighbours become candidates, the best K of each node stay.  Edges of
at least the threshold stay.  A node with more such neighbours than K has a list too short: components that hold such
nodes and may reach one another are compared with one another exactly, and lists are enlarged to a component's whole size
by sweeping each component of more than two nodes, block against block, in which only counts leave a task.

A sample of nodes is audited against brute force over all rows, each node by the share of its links that the graph joins,
averaged over nodes of about as many links; if any of these averages is below AUDIT, more windows and rounds follow, and
after ATTEMPTS of them all components are compared exactly.

Equal vectors are one node.  Cosine is in double precision.

Defined cases: a vector that is null, empty or zero, or holds null or non-finite components, links with nothing;
vectors of different lengths don't link; rows that repeat a vec_id count as rows; an empty table gives an empty one;
other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.llm.common import cut, drop, table
from meetpoint.llm.components import components

LINK = 0.95
K = 8
TABLES, WINDOW = 10, 5
ROUNDS, SETTLED = 4, 0.002
AUDIT, AUDIT_NODES = 0.97, 1024
ATTEMPTS = 4
BLOCK = 1024
#: Rows sent to all tasks at once in an exact comparison, and rows held against them at a time.
SLAB, STRIP = 8192, 512
#: Components up to this number are broadcast.
BROADCAST_ROWS = 200_000
PARTNERS = 2 * K


def vectors(df: DataFrame) -> DataFrame:
    """(vec_id, v): v null where the vector can't be compared."""
    v = F.col("embedding").cast("array<double>")
    good = F.expr("embedding is not null and size(embedding) > 0 and forall(embedding, x -> x is not null and not isnan(x) and abs(x) < double('infinity')) and exists(embedding, x -> x <> 0)")
    return df.select(F.col("vec_id").cast("long").alias("vec_id"), F.when(good, v).alias("v"))


def _matrix(column) -> np.ndarray:
    """Rows of a list column, all of one length, scaled to length 1."""
    a = column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1).astype(np.float64)
    a /= np.abs(a).max(axis=1, keepdims=True)  # squares neither overflow nor vanish
    return a / np.sqrt((a * a).sum(axis=1, keepdims=True))


def _by_length(batch):
    """The batch in parts of vectors of one length."""
    n = np.asarray(batch.column("v").value_lengths())
    for d in np.unique(n):
        yield int(d), batch.take(pa.array(np.flatnonzero(n == d))) if (n != d).any() else batch


def _projected(bits: int, tables: range, seed: int):
    def run(batches):
        for b in batches:
            for d, part in _by_length(b):
                x = _matrix(part.column("v"))
                for t in tables:
                    planes = np.random.default_rng([seed, t, d]).normal(size=(d, bits + 1))
                    y = x @ planes
                    key = (y[:, :bits] > 0) @ (1 << np.arange(bits, dtype=np.int64)) if bits else np.zeros(len(x), np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), t, np.int32)), pa.array(key * 4096 + d % 4096), pa.array(y[:, -1]), part.column("id"), part.column("v")], ["t", "key", "along", "id", "v"])

    return run


def _edges(a, b, cos) -> pa.RecordBatch:
    """Both directions of pairs."""
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate([a, b])), pa.array(np.concatenate([b, a])), pa.array(np.concatenate([cos, cos]))], ["u", "w", "cos"])


def _windows(batches):
    for b in batches:
        for _, part in _by_length(b):
            x, ids = _matrix(part.column("v")), np.asarray(part.column("id"))
            t, key = np.asarray(part.column("t")), np.asarray(part.column("key"))
            best: list[tuple] = []
            for step in range(1, WINDOW + 1):
                at = np.flatnonzero((t[step:] == t[:-step]) & (key[step:] == key[:-step])) if len(x) > step else np.zeros(0, np.int64)
                best.append((at, at + step, np.einsum("ij,ij->i", x[at], x[at + step])))
            i, j, c = (np.concatenate(z) for z in zip(*best, strict=True))
            if len(c):
                # of a window's pairs, those that are among a node's three best
                order = np.lexsort((-np.concatenate([c, c]), np.concatenate([i, j])))
                node = np.concatenate([i, j])[order]
                first = np.r_[True, node[1:] != node[:-1]]
                rank = np.arange(len(node)) - np.maximum.accumulate(np.where(first, np.arange(len(node)), 0))
                use = np.unique(order[rank < 3] % len(c))
                yield _edges(ids[i[use]], ids[j[use]], c[use])


def _lists(edges: DataFrame, k: int = K) -> DataFrame:
    """The k best neighbours of each node, with the worst of them as bar; new is 1 where no round has joined the edge yet."""
    one = edges.groupBy("u", "w").agg(F.max("cos").alias("cos"), F.min("new").alias("new"))
    best = one.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy(F.desc("cos"), "w"))).where(F.col("r") <= k)
    return best.drop("r")


def _local_join(batches):
    """Sorted rows (u, w, new, bar, v): pairs of u's neighbours that beat a bar."""
    held = None
    for b in _then_none(batches):
        if b is not None:
            held = b if held is None else pa.Table.from_batches([held, b]).combine_chunks().to_batches()[0]
        if held is None or not held.num_rows:
            continue
        u = np.asarray(held.column("u"))
        end = len(u) if b is None else int(np.searchsorted(u[::-1] != u[-1], True))
        done = len(u) if b is None else len(u) - end
        if not done:
            continue
        part, held = held.slice(0, done), held.slice(done)
        got: list[tuple] = []
        for _, same in _by_length(part):
            x, w = _matrix(same.column("v")), np.asarray(same.column("w"))
            uu, new, bar = (np.asarray(same.column(c)) for c in ("u", "new", "bar"))
            starts = np.flatnonzero(np.r_[True, uu[1:] != uu[:-1]])
            for i, j in zip(starts, [*starts[1:], len(uu)], strict=True):
                if j - i < 2 or not new[i:j].any():
                    continue
                c = x[i:j] @ x[i:j].T
                ok = np.triu((c > np.minimum.outer(bar[i:j], bar[i:j])) & (new[i:j, None] | new[None, i:j]).astype(bool), 1)
                p, q = np.nonzero(ok)
                got.append((w[i + p], w[i + q], c[p, q]))
        if got:
            a, z, c = (np.concatenate(k) for k in zip(*got, strict=True))
            a, z = np.minimum(a, z), np.maximum(a, z)
            _, first = np.unique(np.stack([a, z], 1), axis=0, return_index=True)
            first = first[a[first] != z[first]]
            yield _edges(a[first], z[first], c[first])


def _then_none(batches):
    yield from batches
    yield None


def _round(lists: DataFrame, nodes: DataFrame) -> DataFrame:
    """Candidates from a round of neighbours of neighbours."""
    bars = lists.groupBy("u").agg(F.min("cos").alias("low"), F.count("*").alias("n")).select(F.col("u").alias("w"), F.when(F.col("n") < K, F.lit(-1.0)).otherwise(F.col("low")).alias("bar"))
    around = lists.select("u", "w", "new").unionByName(lists.select(F.col("w").alias("u"), F.col("u").alias("w"), "new"))
    around = around.groupBy("u", "w").agg(F.max("new").alias("new"))
    around = around.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy(F.desc("new"), F.xxhash64("u", "w")))).where(F.col("r") <= PARTNERS).drop("r")
    rows = around.join(bars.join(nodes.withColumnRenamed("id", "w"), "w"), "w").select("u", "w", "new", "bar", "v")
    return rows.repartition("u").sortWithinPartitions("u").mapInArrow(_local_join, "u long, w long, cos double").withColumn("new", F.lit(1))


def _slabs(rows: DataFrame, columns: list[str], kernel, schema: str) -> DataFrame:
    """What kernel(slab, batches) yields for each slab of rows and all rows of it and of later ones. rows: (id, v, columns).

    A slab is {length: (matrix, columns...)}.
    """
    slabs = max(1, -(-rows.count() // SLAB))
    which, out = F.pmod(F.xxhash64(F.lit(7), "id"), F.lit(slabs)), None
    for s in range(slabs):
        own = rows.where(which == s).select("v", *columns).toArrow().combine_chunks().to_batches()
        held = {d: (_matrix(p.column("v")), *[np.asarray(p.column(c)) for c in columns]) for b in own for d, p in _by_length(b)}
        sent = rows.sparkSession.sparkContext.broadcast(held)
        part = cut(rows.where(which >= s).mapInArrow(lambda batches, sent=sent: kernel(sent.value, batches), schema), "nn-slab")
        out = part if out is None else out.unionByName(part)
        sent.unpersist()
    return out


def _bridges(nodes: DataFrame, threshold: float) -> DataFrame:
    """(a, b): pairs of components that join all that a link joins, by comparing all nodes. nodes: (id, c, v), c the component."""

    def kernel(held, batches):
        up: dict[int, int] = {}

        def root(i):
            while up.get(i, i) != i:
                up[i] = up.get(up[i], up[i])
                i = up[i]
            return i

        for b in batches:
            for d, part in _by_length(b):
                if d not in held:
                    continue
                (x, c), y, e = held[d], _matrix(part.column("v")), np.asarray(part.column("c"))
                got = []
                for i in range(0, len(y), STRIP):
                    p, q = np.nonzero((y[i : i + STRIP] @ x.T >= threshold) & (e[i : i + STRIP, None] != c))
                    for m, n in np.unique(np.stack([e[i + p], c[q]], 1), axis=0).tolist():
                        j, k = root(m), root(n)
                        if j != k:  # only what joins anew leaves the task
                            up[max(j, k)] = min(j, k)
                            got.append((m, n))
                a = np.asarray(got, np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(a[:, 0]), pa.array(a[:, 1])], ["a", "b"])

    return _slabs(nodes, ["c"], kernel, "a long, b long")


def _in_reach(nodes: DataFrame, threshold: float) -> DataFrame:
    """Those of nodes (id, c, v) whose component may have a link to another one, by the angles about the components' first nodes."""
    roots = nodes.where("id = c").select("c", F.col("v").alias("r"))
    few = roots.count() <= BROADCAST_ROWS

    def angles(batches):
        for b in batches:
            for _, part in _by_length(b):  # a component's vectors are of one length
                cos = np.einsum("ij,ij->i", _matrix(part.column("v")), _matrix(part.column("r")))
                c, at = np.unique(np.asarray(part.column("c")), return_inverse=True)
                wide = np.zeros(len(c))
                np.maximum.at(wide, at, np.arccos(np.clip(cos, -1, 1)))
                yield pa.RecordBatch.from_arrays([pa.array(c), pa.array(wide)], ["c", "wide"])

    wide = nodes.join(F.broadcast(roots) if few else roots, "c").select("c", "v", "r").mapInArrow(angles, "c long, wide double").groupBy("c").agg(F.max("wide").alias("wide"))
    balls = cut(wide.join(roots, "c").select(F.col("c").alias("id"), "c", F.col("r").alias("v"), "wide"), "nn-balls")
    most = float(np.arccos(np.clip(threshold, -1, 1))) + 1e-6

    def kernel(held, batches):
        for b in batches:
            for d, part in _by_length(b):
                if d not in held:
                    continue
                (x, c, w), y, e, r = held[d], _matrix(part.column("v")), np.asarray(part.column("c")), np.asarray(part.column("wide"))
                for i in range(0, len(y), STRIP):
                    apart = np.arccos(np.clip(y[i : i + STRIP] @ x.T, -1, 1)) - r[i : i + STRIP, None] - w
                    p, q = np.nonzero((apart <= most) & (e[i : i + STRIP, None] != c))
                    yield pa.RecordBatch.from_arrays([pa.array(np.union1d(e[i + p], c[q]))], ["c"])

    near = _slabs(balls, ["c", "wide"], kernel, "c long").distinct()
    return nodes.join(F.broadcast(near) if few else near, "c", "left_semi")


def _crowded(nodes: DataFrame, lists: DataFrame, found: DataFrame, threshold: float) -> DataFrame:
    """(id, c, v) of the components with a node whose list is full of links; links between them may be in no list."""
    full = lists.groupBy("u").agg(F.count("*").alias("n"), F.min("cos").alias("low")).where((F.col("n") >= K) & (F.col("low") >= threshold)).select(F.col("u").alias("id"))
    own = full.join(found, "id").select("component").distinct()
    return nodes.join(found.join(own, "component", "left_semi"), "id").select("id", F.col("component").alias("c"), "v")


def _labelled(nodes: DataFrame, found: DataFrame) -> DataFrame:
    """(id, c, v), c the component: a node without links is its own."""
    return nodes.join(found, "id", "left").select("id", F.coalesce("component", "id").alias("c"), "v")


def _audit(nodes: DataFrame, found: DataFrame, count: int, threshold: float) -> float:
    """The worst recall of a class of nodes, by brute force for about AUDIT_NODES nodes over all nodes.

    A class has the nodes of 1 link, of 2 or 3, of 4 to 7 and so on; its recall is the mean over nodes of the share of a
    node's links that the graph joins (in a component), so that no large group outvotes small ones.
    """
    rows = cut(_labelled(nodes, found), "nn-labelled")
    sample = rows.where(F.pmod(F.xxhash64(F.lit(99), "id"), F.lit(max(1, count // AUDIT_NODES))) == 0).toArrow().combine_chunks().to_batches()
    held = {d: (_matrix(p.column("v")), np.asarray(p.column("id")), np.asarray(p.column("c"))) for b in sample for d, p in _by_length(b)}
    sent = nodes.sparkSession.sparkContext.broadcast(held)

    def run(batches):
        total = {d: np.zeros((2, len(h[1])), np.int64) for d, h in sent.value.items()}
        for b in batches:
            for d, part in _by_length(b):
                if d in total:
                    (x, i, c), y, j, e = sent.value[d], _matrix(part.column("v")), np.asarray(part.column("id")), np.asarray(part.column("c"))
                    for k in range(0, len(y), STRIP):
                        hit = (y[k : k + STRIP] @ x.T >= threshold) & (j[k : k + STRIP, None] != i)
                        total[d] += np.stack([hit.sum(axis=0), (hit & (e[k : k + STRIP, None] == c)).sum(axis=0)])
        for d, (links, joined) in total.items():
            at = np.flatnonzero(links)
            yield pa.RecordBatch.from_arrays([pa.array(sent.value[d][1][at]), pa.array(links[at]), pa.array(joined[at])], ["id", "links", "joined"])

    per_node = rows.mapInArrow(run, "id long, links long, joined long").groupBy("id").agg(F.sum("links").alias("links"), F.sum("joined").alias("joined"))
    recall = per_node.groupBy(F.floor(F.log2("links"))).agg(F.avg(F.col("joined") / F.col("links")).alias("r")).agg(F.min("r")).first()[0]
    drop(rows)
    return 1.0 if recall is None else recall


def _swept(nodes: DataFrame, comp: DataFrame, threshold: float) -> DataFrame:
    """(id, linked): the rows linked with each node of comp, by comparing blocks of its component. nodes: (id, copies, v)."""
    m = nodes.join(comp, "id").withColumn("blk", F.floor((F.row_number().over(Window.partitionBy("component", F.pmod(F.xxhash64("id"), F.lit(64))).orderBy("id")) - 1) / (BLOCK // 64)).cast("int"))
    m = cut(m, "nn-blocks")
    blocks = m.select("component", "blk").distinct()
    many = blocks.toDF("component", "left_blk")
    pairs = many.join(blocks, "component").where("left_blk <= blk")
    left = pairs.join(m.withColumnRenamed("blk", "left_blk"), ["component", "left_blk"]).select("component", "left_blk", "blk", F.lit(0).alias("side"), "id", "copies", "v")
    right = pairs.where("left_blk < blk").join(m, ["component", "blk"]).select("component", "left_blk", "blk", F.lit(1).alias("side"), "id", "copies", "v")

    def run(batches):
        key, rows = None, []

        def counted():
            i, n, side = (np.concatenate([r[c] for r in rows]) for c in (0, 1, 2))
            v = [y for r in rows for y in r[3]]
            size = np.array([len(y) for y in v])
            total = np.zeros(len(i), np.int64)
            for d in np.unique(size):
                at = np.flatnonzero(size == d)
                l, r = at[side[at] == 0], at[side[at] == 1]
                x = np.stack([v[k] for k in l]) if len(l) else np.zeros((0, d))
                y = np.stack([v[k] for k in r]) if len(r) else x
                c = x @ y.T >= threshold
                if (side == 1).any():
                    total[l] += c @ n[r]
                    total[r] += c.T @ n[l]
                else:
                    np.fill_diagonal(c, False)
                    total[l] += c @ n[l]
            return pa.RecordBatch.from_arrays([pa.array(i), pa.array(total)], ["id", "linked"])

        for b in batches:
            k = np.stack([np.asarray(b.column(c)).astype(np.int64) for c in ("component", "left_blk", "blk")], 1)
            starts = np.flatnonzero(np.r_[True, (k[1:] != k[:-1]).any(axis=1)]) if len(k) else []
            for i, j in zip(starts, [*starts[1:], len(k)], strict=True):
                if key is not None and tuple(k[i]) != key:
                    yield counted()
                    rows = []
                key = tuple(k[i])
                p = b.slice(i, j - i)
                vs = p.column("v").to_pylist()
                vs = [np.asarray(v) / np.abs(v).max() for v in vs]
                rows.append((np.asarray(p.column("id")), np.asarray(p.column("copies")), np.asarray(p.column("side")), [v / np.sqrt((v * v).sum()) for v in vs]))
        if rows:
            yield counted()

    both = left.unionByName(right).repartition("component", "left_blk", "blk").sortWithinPartitions("component", "left_blk", "blk", "side", "id")
    return both.mapInArrow(run, "id long, linked long").groupBy("id").agg(F.sum("linked").alias("linked"))


def link(df: DataFrame, threshold: float = LINK, seed: int = 5) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for each row."""
    rows = vectors(df).withColumn("vkey", F.when(F.col("v").isNotNull(), F.sha2(F.expr("array_join(transform(v, x -> cast(x as string)), ',')").cast("binary"), 256)))
    members = cut(rows.select("vec_id", "vkey", "v"), "nn-rows")
    nodes = cut(members.where("v is not null").groupBy("vkey").agg(F.min("vec_id").alias("id"), F.count("*").alias("copies"), F.first("v").alias("v")), "nn-nodes")
    n = nodes.count()
    bits = max(0, int(np.ceil(np.log2(max(1, n) / 16))))
    bare = nodes.select("id", "v")
    lists, tables, recall = None, 0, 0.0

    def joined(more: DataFrame | None = None) -> DataFrame:
        links = lists.where(F.col("cos") >= threshold).select(F.col("u").alias("a"), F.col("w").alias("b"))
        return cut(components(links if more is None else links.unionByName(more)), "nn-components")

    for _ in range(ATTEMPTS):
        more = range(tables, tables + TABLES)
        tables += TABLES
        dealt = cut(bare.mapInArrow(_projected(bits, more, seed), "t int, key long, along double, id long, v array<double>"), "nn-projected")
        parts = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        start = dealt.repartitionByRange(parts, "t", "key", "along").sortWithinPartitions("t", "key", "along").mapInArrow(_windows, "u long, w long, cos double").withColumn("new", F.lit(1))
        edges = start if lists is None else start.unionByName(lists)
        lists = cut(_lists(edges), "nn-lists")
        drop(dealt)
        for _ in range(ROUNDS if n else 0):
            near = _round(lists, bare)
            new = cut(_lists(near.unionByName(lists.withColumn("new", F.lit(0)))), "nn-lists")
            drop(lists)
            lists = new
            if lists.where("new = 1").count() < SETTLED * K * n:
                break
        found = joined()
        crowd = cut(_crowded(bare, lists, found, threshold), "nn-crowded")
        if crowd.select("c").distinct().limit(2).count() == 2:
            bridges = _bridges(cut(_in_reach(crowd, threshold), "nn-reach"), threshold)
            if not bridges.isEmpty():
                found = joined(bridges)
        recall = _audit(bare, found, n, threshold) if n else 1.0
        if recall >= AUDIT:
            break
    else:
        found = joined(_bridges(cut(_labelled(bare, found), "nn-labelled"), threshold))
    close = lists.where(F.col("cos") >= threshold)
    own = nodes.select("id", "copies")
    sym = close.select("u", "w").unionByName(close.select(F.col("w").alias("u"), F.col("u").alias("w"))).distinct()
    listed = sym.join(own.toDF("w", "c"), "w").groupBy("u").agg(F.sum("c").alias("linked")).withColumnRenamed("u", "id")
    # a listed component of two has its link; in a larger one lists may be full, or lack a link that others bridge
    sized = found.join(listed.select("id", F.lit(1).alias("has")), "id", "left").groupBy("component").agg(F.count("*").alias("k"), F.count("has").alias("has"))
    full = sized.where("k > 2 or has < k").select("component")
    deep = found.join(full, "component", "left_semi").select("id", "component")
    shallow = listed.join(deep.select("id"), "id", "left_anti")
    linked = shallow.select("id", "linked").unionByName(_swept(nodes.select("id", "copies", "v"), deep, threshold).select("id", "linked"))
    per_node = nodes.select("id", "vkey", "copies").join(linked, "id", "left").join(found, "id", "left").select("vkey", (F.col("copies") - 1 + F.coalesce("linked", F.lit(0))).alias("n"), F.coalesce("component", "id").alias("c"))
    per_node = cut(per_node, "nn-result")
    out = members.select("vec_id", "vkey").join(per_node, "vkey", "left").select("vec_id", F.coalesce("n", F.lit(0).cast("long")).alias("n_links"), F.coalesce("c", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def op8(spark, sf_dir: str) -> DataFrame:
    return link(table(spark, sf_dir, "embeddings"))


#: The contract as SQL: all pairs, then the smallest vec_id reachable.
OP8_SQL = """with recursive v as (select vec_id, embedding::DOUBLE[] as e from embeddings where embedding is not null and len(embedding) > 0 and len(list_filter(embedding, lambda x: x is null or isnan(x) or isinf(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0),
l as (select a.vec_id as a, b.vec_id as b from v a join v b on a.vec_id <> b.vec_id and len(a.e) = len(b.e) where list_dot_product(a.e, b.e) / sqrt(list_dot_product(a.e, a.e)) / sqrt(list_dot_product(b.e, b.e)) >= 0.95),
r as (select vec_id as id, vec_id as c from embeddings union select l.b, r.c from r join l on l.a = r.id and r.c < l.b)
select x.vec_id, coalesce(n.n, 0) as n_links, m.c as component_id, x.vec_id = m.c as kept from embeddings x left join (select a, count(*) as n from l group by 1) n on n.a = x.vec_id join (select id, min(c) as c from r group by 1) m on m.id = x.vec_id"""
