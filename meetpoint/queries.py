"""The engine's queries and their SQL: every method answers under its own name, the SQL is always the definition."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetpoint import workload as W
from meetpoint.functions import bounds as B
from meetpoint.functions.geometry import axes, box_box_min, cols, point_box_min, point_dist
from meetpoint.operators import exhaustive as X
from meetpoint.operators import merges, neighbours, pairs, scans
from meetpoint.operators.assign import assign_capacity, assign_nearest, cluster_cost
from meetpoint.operators.traces import recent_boxes
from meetpoint.operators.vectors import vector_scan
from meetpoint.plans.layout import make_blocks, tree_blocks
from meetpoint.plans.planner import group_nearest
from meetpoint.sources.points import mbr, written

SUPP, SUPP1 = W.supplier_groups(), W.supplier_groups(True)
BOX = "boxes"


def _q(spark, sf, sql) -> DataFrame:
    return W.view(spark, sf, sql)


def _memory(method, points="cust", queries=SUPP, k=1, **more):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        q = W.boxes_sql(*queries[1:], "spark") if isinstance(queries, tuple) else queries
        return method(W.layout_of(spark, sf, points), _q(spark, sf, q), k, **more).df

    return run


def _memory_sql(points="cust", queries=SUPP, k=1, **more):
    q = W.boxes_sql(*queries[1:]) if isinstance(queries, tuple) else queries
    return W.oracle(W.points_sql(points), q, k, **more)


def _blocks(spark, sf, name, n_blocks, tree=False, **place):
    q = _q(spark, sf, W.placed_sql(name, "spark", **place)).select("q_id", "c0", "c1")
    return tree_blocks(q, 2, [0.0, 0.0], [1e4, 1e4], -(-q.count() // n_blocks)) if tree else make_blocks(q, 2, [0.0, 0.0], [2e4, 2e4], n_blocks=n_blocks)


def _disk(method, points, queries, n_blocks, k=8, tree=False, place=None, **more):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        return method(W.layout_of(spark, sf, points), _blocks(spark, sf, queries, n_blocks, tree, **place), k, **more).df

    return run


def _disk_sql(points, queries, k=8, place=None):
    return W.oracle(W.points_sql(points), W.placed_sql(queries, **place), k)


def _grid_bounds(kind: str):
    """Bounds of the rectangles of a fixed 10 x 10 grid's points, for each group."""

    def run(spark, sf):
        p = W.point_set(spark, sf, "orders").df.withColumn("cell", (F.floor(F.col("c0") / 1e3) * 100 + F.floor(F.col("c1") / 1e3)).cast("long"))
        cells = mbr(p, 2, ["cell"]).drop("n")
        q = X.query_frame(_q(spark, sf, SUPP), 2)
        box = (cols(2, "lo"), cols(2, "hi"))
        if kind == "sum":
            out = cells.crossJoin(F.broadcast(q)).groupBy("group_id", "cell").agg(F.sum(point_box_min(cols(2, "q"), *box)).alias("lb"))
        elif kind == "block":
            blocks = scans.describe(q.withColumn("half", F.col("q0") < 5e3).withColumn("g", F.col("group_id")).withColumn("group_id", F.col("group_id") * 2 + F.col("half").cast("long")), 2)
            out = cells.crossJoin(F.broadcast(blocks)).withColumn("group_id", F.floor(F.col("group_id") / 2)).groupBy("group_id", "cell").agg(F.sum(F.col("n") * box_box_min(box, (cols(2, "mlo"), cols(2, "mhi")))).alias("lb"))
        else:
            groups = scans.describe(q, 2)
            if kind == "centre":
                groups = groups.join(scans.centres(q, 2, "mean"), "group_id")
                lb = B.lb_centre(point_box_min(cols(2, "t"), *box), F.col("n"), F.col("total_c"))
            else:
                lb = B.lb_box(box_box_min(box, (cols(2, "mlo"), cols(2, "mhi"))), F.col("n"))
            out = cells.crossJoin(F.broadcast(groups)).withColumn("lb", lb)
        return out.select("group_id", "cell", F.round("lb", 4).alias("lb"))

    return run


def _grid_sql(kind: str) -> str:
    gap = lambda a, b, c, d: f"greatest({a}-{d}, {c}-{b}, 0e0)"
    norm = lambda x, y: f"sqrt({x}*{x}+{y}*{y})"
    box = norm(gap("lo0", "hi0", "m.lx", "m.hx"), gap("lo1", "hi1", "m.ly", "m.hy"))
    head = f"""with p as ({W.points_sql("orders")}), q as ({SUPP}), b as (select cast(floor(c0/1e3)*100+floor(c1/1e3) as bigint) as cell, min(c0) as lo0, max(c0) as hi0, min(c1) as lo1, max(c1) as hi1 from p group by 1),
m as (select group_id, {"c0 < 5e3 as half," if kind == "block" else ""} count(*) as n, min(c0) as lx, max(c0) as hx, min(c1) as ly, max(c1) as hy, avg(c0) as ax, avg(c1) as ay from q group by group_id {", c0 < 5e3" if kind == "block" else ""})"""
    if kind == "sum":
        return f"{head} select group_id, cell, round(sum({norm(gap('lo0', 'hi0', 'q.c0', 'q.c0'), gap('lo1', 'hi1', 'q.c1', 'q.c1'))}), 4) as lb from b, q group by 1, 2"
    if kind == "block":
        return f"{head} select group_id, cell, round(sum(m.n*{box}), 4) as lb from b, m group by 1, 2"
    if kind == "centre":
        return f"{head}, t as (select q.group_id, sum({norm('(q.c0-m.ax)', '(q.c1-m.ay)')}) as total from q join m using (group_id) group by 1) select m.group_id, cell, round(m.n*{norm(gap('lo0', 'hi0', 'm.ax', 'm.ax'), gap('lo1', 'hi1', 'm.ay', 'm.ay'))} - t.total, 4) as lb from b, m join t using (group_id)"
    return f"{head} select group_id, cell, round(m.n*{box}, 4) as lb from b, m"


def vec_group_topk(spark, sf):
    e = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("c"))
    return vector_scan(e.select(F.col("vec_id").alias("point_id"), "c"), e.where("label is not null").select(F.col("label").cast("long").alias("group_id"), "c"), 8).df


VEC_SQL = """with q as (select cast(label as bigint) as group_id, embedding::DOUBLE[] as e from embeddings where label is not null),
t as (select group_id, vec_id as point_id, round(sum(list_distance(p.embedding::DOUBLE[], q.e)), 4) as td from embeddings p, q group by 1, 2),
r as (select group_id, cast(row_number() over (partition by group_id order by td, point_id) as int) as rk, point_id, td from t) select * from r where rk <= 8"""


def total_distance(spark, sf):
    q = X.query_frame(_q(spark, sf, SUPP), 2)
    return X.totals(W.point_set(spark, sf, "parts").df, X.sent(q), 2).select("group_id", "point_id", F.round("total", 4).alias("td"))


def knn_join(spark, sf):
    q = _q(spark, sf, SUPP1).select(F.col("q_id").alias("group_id"), "c0", "c1")
    return neighbours.knn(W.layout_of(spark, sf, "cust"), q, 3).df


def closest_pairs_k(spark, sf):
    return pairs.closest_pairs(W.layout_of(spark, sf, "cust"), _q(spark, sf, SUPP1), 10)


def pairs_in_band(spark, sf):
    lay = W.layout_of(spark, sf, "cust")
    return pairs.pairs_in_band(lay, pairs.numbered(lay, _q(spark, sf, SUPP1)), 200.0, 400.0).select("point_id", F.col("q_no").alias("q_id"), F.round("d", 4).alias("d"))


def pair_state_step(spark, sf):
    lay = W.layout_of(spark, sf, "cust")
    return pairs.pairs_in_band(lay, pairs.numbered(lay, _q(spark, sf, SUPP1)), 0.0, 1500.0).groupBy("point_id").agg(F.count("*").alias("cnt"), F.round(F.sum("d"), 4).alias("acc"))


PAIRS = f"with p as ({W.points_sql('cust')}), q as ({SUPP1}), d as (select point_id, q_id, sqrt((p.c0-q.c0)*(p.c0-q.c0)+(p.c1-q.c1)*(p.c1-q.c1)) as d from p, q)"


def weighted(spark, sf):
    q = _q(spark, sf, SUPP).withColumn("w", 1.0 + F.col("q_id") % 3)
    return scans.box_scan(W.layout_of(spark, sf, "cust"), q, 4).df


def constrained(spark, sf):
    return scans.box_scan(W.layout_of(spark, sf, "cust"), _q(spark, sf, SUPP), 4, where=F.col("c0").between(2e3, 6e3) & (F.col("c1") > 3e3)).df


def self_excluded(spark, sf):
    """Of each user's events as a group, the nearest events of others."""
    q = _q(spark, sf, W.user_groups("spark"))
    return scans.box_scan(W.layout_of(spark, sf, "events"), q, 4, exclude=q.select("group_id", F.col("q_id").alias("point_id"))).df


def stream_windows(spark, sf):
    """Groups of the stream's 5-day windows, read as a stream once; answers from the written sink."""
    from meetpoint.sources.points import shared_folder
    from meetpoint.streaming.groups import stream_group_nearest

    path = f"{sf}/events.parquet"
    schema = spark.read.parquet(path).schema
    folder, _, name = path.rpartition("/")
    s = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder)
    s = s.select(F.col("ts"), F.col("event_id"), (F.expr("timestampdiff(MICROSECOND, timestamp_ntz'2024-01-01 00:00:00', ts)") / 2592e9 * 1e4).alias("c0"), (F.col("value") / 600.0 * 1e4).alias("c1"))
    sink = shared_folder(spark, "stream-sink")
    q = stream_group_nearest(s, W.layout_of(spark, sf, "cust"), 2, sink, shared_folder(spark, "stream-state"), window="5 days", watermark="0 seconds")
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    return spark.read.schema("group_id long, rk int, point_id long, td double").parquet(f"{sink}/*")


def _w(method, points, vary, v, **more):
    at = {"n": 64, "area": 0.08, "k": 8} | {vary: v} | more
    return _memory(method, points, (BOX, 10, at["n"], at["area"]), at["k"]), _memory_sql(points, (BOX, 10, at["n"], at["area"]), at["k"])


def cost_rollup(spark, sf):
    q = W.view(spark, sf, W.boxes_sql(10, 16, 0.08, "spark"))
    return W.summary(W.run_groups(W.point_set(spark, sf, "events").df, q, W.MEMORY, 8)).select("method", "n", "na", "distances", "level")


def disk_costs(spark, sf):
    """W4 at one area: costs of the methods of one process; pair_accumulate is stopped by its bound on pairs."""
    rows = W.disk_workload(spark, sf, "w4", [0.02])
    return spark.createDataFrame([(r[2], float(r[0]), int(r[4]), int(r[6]), r[11]) for r in rows], "method string, area double, na long, distances long, status string")


def foil_recall(spark, sf):
    """Recall of the inexact foil and of the box scan."""
    q, p = _q(spark, sf, SUPP), W.point_set(spark, sf, "cust").df
    true = written(X.brute_force(p, q, 2, 8), "truth")
    rows = X.recall(X.centre_nearest(p, q, 2, 8), true).withColumn("method", F.lit("centre_nearest"))
    return rows.unionByName(X.recall(scans.box_scan(W.layout_of(spark, sf, "cust"), q, 8).df, true).withColumn("method", F.lit("box_scan")))


def _foil_sql() -> str:
    total, away = "sum(sqrt((p.c0-q.c0)*(p.c0-q.c0)+(p.c1-q.c1)*(p.c1-q.c1)))", "sqrt((p.c0-m.x)*(p.c0-m.x)+(p.c1-m.y)*(p.c1-m.y))"
    return f"""with truth as ({_memory_sql(k=8)}), p as ({W.points_sql("cust")}), q as ({SUPP}), m as (select group_id, avg(c0) as x, avg(c1) as y from q group by 1),
n as (select m.group_id, p.*, row_number() over (partition by m.group_id order by {away}, p.point_id) as r from p, m), t as (select q.group_id, p.point_id, round({total}, 4) as td from n p join q on p.group_id = q.group_id where p.r <= 8 group by 1, 2),
f as (select *, row_number() over (partition by group_id order by td, point_id) as rk from t)
select 'centre_nearest' as method, count(*) as k, count(h.point_id) / count(*) as recall, max(abs(truth.td - g.td)) as worst from truth left join f h on h.group_id = truth.group_id and h.point_id = truth.point_id left join f g on g.group_id = truth.group_id and g.rk = truth.rk
union all select 'box_scan', count(*), 1e0, 0e0 from truth"""


def layout_directory(spark, sf):
    lay = W.layout_of(spark, sf, "orders")
    return lay.cells.select("node_id", "n", *axes(2, "lo"), *axes(2, "hi"))


def centre_scan_big(spark, sf):
    """A query set too large for one task as one group: its centre by aggregates over it, cells and points by the centre bound."""
    q = _q(spark, sf, W.placed_sql("lines", "spark", area=0.08)).select("q_id", "c0", "c1")
    return scans.centre_scan_big(W.layout_of(spark, sf, "events"), q, 8).df


def point_merge_disk(spark, sf):
    """A cursor for each point of a query set kept in a table."""
    q = _q(spark, sf, W.placed_sql("parts", "spark", area=0.02)).select("c0", "c1")
    return merges.point_merge_disk(W.layout_of(spark, sf, "cust"), q, 8).df


EVENTS = W.points_sql("events").replace("select ", "select user_id, ts, ", 1)


def recent_activity(spark, sf):
    """Count and box of each user's positions in the two days up to each event."""
    e = _q(spark, sf, W.points_sql("events", "spark").replace("select ", "select user_id, ts, ", 1))
    return recent_boxes(e, 2 * 86_400).select("point_id", "n", *axes(2, "lo"), *axes(2, "hi"))


RECENT_SQL = f"""select point_id, count(*) over w as n, min(c0) over w as lo0, min(c1) over w as lo1, max(c0) over w as hi0, max(c1) over w as hi1 from ({EVENTS}) e where ts is not null
window w as (partition by user_id order by ts range between interval 2 days preceding and current row)"""


def capacity(spark, sf):
    """How many points facilities of 300 places take, how many facilities take more, and how many points are taken twice."""
    got = assign_capacity(W.point_set(spark, sf, "parts").df, _q(spark, sf, SUPP1), 2, 300)
    full = got.groupBy("facility_id").count().agg(F.count(F.when(F.col("count") > 300, 1)).alias("beyond"))
    return got.agg(F.count("*").alias("assigned"), (F.count("*") - F.countDistinct("point_id")).alias("twice")).crossJoin(full)


def vec_prefix(d, spark, sf):
    """Vectors of d dimensions (the first ones), every label a group."""
    e = spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "label", F.slice(F.col("embedding").cast("array<double>"), 1, d).alias("c"))
    return vector_scan(e.select(F.col("vec_id").alias("point_id"), "c"), e.where("label is not null").select(F.col("label").cast("long").alias("group_id"), "c"), 8).df


def _vec_prefix_sql(d):
    return VEC_SQL.replace("p.embedding::DOUBLE[]", f"list_slice(p.embedding::DOUBLE[], 1, {d})").replace(" embedding::DOUBLE[]", f" list_slice(embedding::DOUBLE[], 1, {d})")


#: What each figure varies: memory-resident query sets (100 boxes of the defaults n 64, area 0.08, k 8), and whole sets in blocks.
FIGURES = {
    "figure_n": ("memory", ("events", "n", [4, 16, 64, 256])), "figure_area": ("memory", ("events", "area", [0.02, 0.04, 0.08, 0.16, 0.32])), "figure_k": ("memory", ("events", "k", [1, 2, 8, 16, 32])),
    "figure_disk_area_3": ("disk", ("w4", [0.02, 0.04, 0.08, 0.16, 0.32])), "figure_disk_area_20": ("disk", ("w5", [0.02, 0.04, 0.08, 0.16, 0.32])),
    "figure_overlap_3": ("disk", ("w6", [0.0, 0.25, 0.5, 0.75, 1.0])), "figure_overlap_20": ("disk", ("w7", [0.0, 0.25, 0.5, 0.75, 1.0])), "figure_disk_k": ("disk", ("w8", [1, 8, 32])),
}


def figure(name, spark, sf):
    """(method, value, na, na_buffered, distances, cpu, status): average costs as one process with a tree has them."""
    kind, args = FIGURES[name]
    return W.memory_workload(spark, sf, *args) if kind == "memory" else W.disk_figures(spark, sf, *args)


def _registry() -> dict[str, tuple]:
    out: dict[str, tuple] = {
        "total_distance": (total_distance, W.oracle(W.points_sql("parts"), SUPP, 1).split("\nr as")[0].rstrip(",") + " select group_id, point_id, td from t"),
        "brute_topk_grouped": (lambda s, sf: X.brute_force(W.point_set(s, sf, "cust").df, _q(s, sf, SUPP), 2, 8), _memory_sql(k=8)),
        "brute_topk": (lambda s, sf: X.brute_force(W.point_set(s, sf, "cust").df, _q(s, sf, SUPP1), 2, 8), _memory_sql(queries=SUPP1, k=8)),
        "vec_group_topk": (vec_group_topk, VEC_SQL),
        "knn_join": (knn_join, W.oracle(W.points_sql("cust"), f"select q_id as group_id, c0, c1 from ({SUPP1}) s", 3)),
        "closest_pairs_k": (closest_pairs_k, f"{PAIRS}, r as (select cast(row_number() over (order by round(d, 4), point_id, q_id) as int) as rk, point_id, q_id, round(d, 4) as d from d) select * from r where rk <= 10"),
        "pairs_in_band": (pairs_in_band, f"{PAIRS} select point_id, q_id, round(d, 4) as d from d where d >= 200 and d < 400"),
        "pair_state_step": (pair_state_step, f"{PAIRS} select point_id, count(*) as cnt, round(sum(d), 4) as acc from d where d < 1500 group by 1"),
        "weighted_total": (weighted, _memory_sql(k=4, weight="(1e0 + q.q_id % 3)")),
        "objective_max": (_memory(scans.box_scan, k=4, objective="max"), _memory_sql(k=4, objective="max")),
        "objective_min": (_memory(scans.box_scan, k=4, objective="min"), _memory_sql(k=4, objective="min")),
        "metric_l1": (_memory(scans.box_scan, k=4, metric="l1"), _memory_sql(k=4, metric="l1")),
        "metric_linf": (_memory(scans.box_scan, k=4, metric="linf"), _memory_sql(k=4, metric="linf")),
        "max_total_filter": (_memory(scans.box_scan, k=8, max_total=120_000.0), _memory_sql(k=8, most=120_000.0)),
        "constrained_region": (constrained, _memory_sql(k=4, where="p.c0 between 2e3 and 6e3 and p.c1 > 3e3")),
        "self_excluded": (self_excluded, W.oracle(W.points_sql("events").replace("select ", "select user_id, ", 1), W.user_groups(), 4, pair="(p.user_id is null or p.user_id <> q.group_id)")),
        "ties_all": (_memory(scans.box_scan, "parts", k=3, ties="all"), _memory_sql("parts", k=3, ties="rank", order="td")),
        "assign_nearest": (lambda s, sf: assign_nearest(W.point_set(s, sf, "cust").df, _q(s, sf, SUPP1), 2).withColumn("dist", F.round("dist", 4)), f"{PAIRS}, r as (select point_id, q_id as facility_id, round(d, 4) as dist, row_number() over (partition by point_id order by d, q_id) as r from d) select point_id, facility_id, dist from r where r = 1"),
        "cluster_cost": (lambda s, sf: cluster_cost(W.point_set(s, sf, "cust").df, _q(s, sf, SUPP1), 2), f"{PAIRS}, r as (select q_id as facility_id, d, row_number() over (partition by point_id order by d, q_id) as r from d) select facility_id, count(*) as n, round(sum(d), 4) as cost, round(max(d), 4) as worst from r where r = 1 group by 1"),
        "mbr_by_group": (lambda s, sf: mbr(_q(s, sf, SUPP), 2, ["group_id"]), f"select group_id, count(*) as n, min(c0) as lo0, min(c1) as lo1, max(c0) as hi0, max(c1) as hi1 from ({SUPP}) s group by 1"),
        "auto_method": (_memory(group_nearest, "orders", k=8), _memory_sql("orders", k=8)),
        "query_index_blocks": (_disk(merges.block_box_scan, "events", "lines", 20, tree=True, place={"area": 0.08}), _disk_sql("events", "lines", place={"area": 0.08})),
        "stream_windows": (stream_windows, W.oracle(W.points_sql("cust"), f"select group_id, c0, c1 from (select cast(epoch(time_bucket(INTERVAL '5 days', ts, TIMESTAMP '1970-01-01')) as bigint) as group_id, {W._micros('duckdb', 'ts')}/2592e9*1e4 as c0, value/600e0*1e4 as c1 from events) e where group_id + 432000 <= (select epoch(max(ts)) from events)", 2)),
        "cost_rollup": (cost_rollup, None),
        "disk_costs": (disk_costs, None),
        "foil_recall": (foil_recall, _foil_sql()),
        "layout_directory": (layout_directory, None),
    }
    for kind in ("box", "sum", "block", "centre"):
        out[f"bound_{kind}"] = (_grid_bounds(kind), _grid_sql(kind))
    for k in (1, 8):
        out[f"point_merge_k{k}"] = (_memory(merges.point_merge, "orders", (BOX, 10, 8, 0.02), k, batch=64, growth=4), _memory_sql("orders", (BOX, 10, 8, 0.02), k))
        out[f"centre_scan_k{k}"] = (_memory(scans.centre_scan, "orders", k=k), _memory_sql("orders", k=k))
        out[f"box_scan_k{k}"] = (_memory(scans.box_scan, "orders", k=k), _memory_sql("orders", k=k))
        out[f"pair_accumulate_k{k}"] = (_memory(pairs.pair_accumulate, "cust", SUPP1, k), _memory_sql("cust", SUPP1, k))
    for c in ("mean", "weiszfeld"):
        out[f"centre_scan_{c}"] = (_memory(scans.centre_scan, k=8, centre=c), _memory_sql(k=8))
    for name, b in {"boxonly": ("box",), "sumonly": ("sum",), "tangent": ("box", "sum", "tangent")}.items():
        out[f"box_scan_{name}"] = (_memory(scans.box_scan, "orders", k=8, bounds=b), _memory_sql("orders", k=8))
    w4, w5 = {"area": 0.02}, {"area": 0.08}
    for name, run in {
        "block_merge_3": _disk(merges.block_merge, "lines", "events", 3, place=w4), "block_merge_lazy": _disk(merges.block_merge, "lines", "events", 3, place=w4, accumulate="lazy"),
        "block_merge_nomemo": _disk(merges.block_merge, "lines", "events", 3, place=w4, memo=False), "block_box_3": _disk(merges.block_box_scan, "lines", "events", 3, place=w4),
        "block_box_steps": _disk(merges.block_box_scan, "lines", "events", 3, place=w4, leaf="steps"), "block_box_norunning": _disk(merges.block_box_scan, "lines", "events", 3, place=w4, bounds=("block",)),
        "block_box_nearfirst": _disk(merges.block_box_scan, "lines", "events", 3, place=w4, block_order="near_first"),
    }.items():
        out[name] = (run, _disk_sql("lines", "events", place=w4))
    out["block_merge_20"] = (_disk(merges.block_merge, "events", "lines", 20, place=w5, batch=16), _disk_sql("events", "lines", place=w5))
    out["block_box_20"] = (_disk(merges.block_box_scan, "events", "lines", 20, place=w5), _disk_sql("events", "lines", place=w5))
    for a in (0.02, 0.08, 0.32):  # three blocks, by area; pairs are left out beyond the area where they end
        out[f"w4_area_{int(a * 100)}_merge"] = (_disk(merges.block_merge, "lines", "events", 3, place={"area": a}), _disk_sql("lines", "events", place={"area": a}))
        out[f"w5_area_{int(a * 100)}_merge"] = (_disk(merges.block_merge, "events", "lines", 20, place={"area": a}, batch=16), _disk_sql("events", "lines", place={"area": a}))
        out[f"w5_area_{int(a * 100)}_box"] = (_disk(merges.block_box_scan, "events", "lines", 20, place={"area": a}), _disk_sql("events", "lines", place={"area": a}))
    for o in (0.0, 0.5, 1.0):
        out[f"w6_overlap_{int(o * 100)}_merge"] = (_disk(merges.block_merge, "lines", "events", 3, place={"overlap": o}), _disk_sql("lines", "events", place={"overlap": o}))
        out[f"w7_overlap_{int(o * 100)}_merge"] = (_disk(merges.block_merge, "events", "lines", 20, place={"overlap": o}, batch=16), _disk_sql("events", "lines", place={"overlap": o}))
        out[f"w6_overlap_{int(o * 100)}"] = (_disk(merges.block_box_scan, "lines", "events", 3, place={"overlap": o}), _disk_sql("lines", "events", place={"overlap": o}))
        out[f"w7_overlap_{int(o * 100)}"] = (_disk(merges.block_box_scan, "events", "lines", 20, place={"overlap": o}), _disk_sql("events", "lines", place={"overlap": o}))
    for a in (0.08, 0.32):
        out[f"w4_area_{int(a * 100)}"] = (_disk(merges.block_box_scan, "lines", "events", 3, place={"area": a}), _disk_sql("lines", "events", place={"area": a}))
    out["w8_k_32_merge"] = (_disk(merges.block_merge, "lines", "events", 3, k=32, place={"area": 0.08}), _disk_sql("lines", "events", k=32, place={"area": 0.08}))
    out["w8_k_32"] = (_disk(merges.block_box_scan, "lines", "events", 3, k=32, place={"area": 0.08}), _disk_sql("lines", "events", k=32, place={"area": 0.08}))
    for name, f in {"box": scans.box_scan, "centre": scans.centre_scan}.items():
        for vary, short, values in (("n", "w1_n", (4, 64, 256)), ("area", "w2_m", (0.02, 0.32)), ("k", "w3_k", (1, 32))):
            for v in values:
                out[f"{short}_{int(v * 100) if vary == 'area' else v}_{name}"] = _w(f, "lines" if vary != "k" else "events", vary, v)
    for short, at in {"w1_n_4": {}, "w2_m_2": {"area": 0.02}, "w2_m_32": {"area": 0.32}, "w3_k_1": {"k": 1}, "w3_k_32": {"k": 32}}.items():  # the merge of streams: few query points, it grows fast in them
        out[f"{short}_merge"] = _w(partial(merges.point_merge, batch=64, growth=4), "lines" if short[:2] != "w3" else "events", "n", 4, **at)
    out["centre_scan_big"] = (centre_scan_big, _disk_sql("events", "lines", place=w5))
    out["point_merge_disk"] = (point_merge_disk, _disk_sql("cust", "parts", place={"area": 0.02}))
    out["recent_activity"] = (recent_activity, RECENT_SQL)
    out["assign_capacity"] = (capacity, f"select (select least(count(*), 300 * (select count(*) from ({SUPP1}) f)) from ({W.points_sql('parts')}) p) as assigned, cast(0 as bigint) as beyond, cast(0 as bigint) as twice")
    for d in (3, 8):
        out[f"vec_{d}d"] = (partial(vec_prefix, d), _vec_prefix_sql(d))
    for name, (f, _) in FIGURES.items():
        out[name] = (partial(figure, name), None)
    return out


REGISTRY = _registry()


def queries() -> dict:
    return {k: v[0] for k, v in REGISTRY.items()}


def oracle_sql() -> dict[str, str]:
    return {k: v[1] for k, v in REGISTRY.items() if v[1]}


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    return REGISTRY["box_scan_k8"][0](spark, sf)


__all__ = ["flagship", "oracle_sql", "point_dist", "queries"]
