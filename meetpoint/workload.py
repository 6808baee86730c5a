"""Experiment inputs on the given tables, as SQL text for Spark and for DuckDB, and the workloads W1 to W8.

Points are mapped by fixed constants into [0, 1e4]^2.  Fixed values below: column constants, multipliers, paper settings.
"""

from __future__ import annotations

import json
import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meetpoint.functions.geometry import axes
from meetpoint.operators import kernels
from meetpoint.plans.layout import Layout, build_layout
from meetpoint.sources.points import PointSet

TABLES = ("nation", "supplier", "part", "customer", "orders", "lineitem", "events", "embeddings")
SIDE = 1e4


def _days(dialect: str, col: str, day: str) -> str:
    return f"datediff(cast({col} as date), date'{day}')" if dialect == "spark" else f"date_diff('day', DATE '{day}', cast({col} as date))"


def _micros(dialect: str, col: str) -> str:
    start = "2024-01-01 00:00:00"
    return f"timestampdiff(MICROSECOND, timestamp_ntz'{start}', {col})" if dialect == "spark" else f"date_diff('microsecond', TIMESTAMP '{start}', {col})"


def points_sql(name: str, dialect: str = "duckdb") -> str:
    """SELECT of (point_id, c0, c1)."""
    return {
        "orders": f"select o_orderkey as point_id, {_days(dialect, 'o_orderdate', '1995-01-01')}/2404e0*1e4 as c0, (o_totalprice-1e3)/499e3*1e4 as c1 from orders",
        "lines": f"select l_orderkey*16+l_linenumber as point_id, {_days(dialect, 'min(l_shipdate)', '1995-01-02')}/2500e0*1e4 as c0, (min(l_extendedprice)-900e0)/104100e0*1e4 as c1 from lineitem group by l_orderkey, l_linenumber",
        "events": f"select event_id as point_id, {_micros(dialect, 'ts')}/2592e9*1e4 as c0, value/600e0*1e4 as c1 from events",
        "parts": "select p_partkey as point_id, p_size/50e0*1e4 as c0, (p_retailprice-900e0)/100e0*1e4 as c1 from part",
        "cust": "select c_custkey as point_id, (c_acctbal+1e3)/11e3*1e4 as c0, c_nationkey/24e0*1e4 as c1 from customer",
    }[name]


def supplier_groups(one: bool = False) -> str:
    """(group_id, q_id, c0, c1): suppliers by region, or as one group."""
    group = "0" if one else "n_regionkey"
    return f"select cast({group} as bigint) as group_id, s_suppkey as q_id, (s_acctbal+1e3)/11e3*1e4 as c0, s_nationkey/24e0*1e4 as c1 from supplier join nation on s_nationkey = n_nationkey"


def user_groups(dialect: str = "duckdb") -> str:
    """Every user's events as a group."""
    return f"select cast(user_id as bigint) as group_id, event_id as q_id, {_micros(dialect, 'ts')}/2592e9*1e4 as c0, value/600e0*1e4 as c1 from events where user_id is not null"


def boxes_sql(groups: int, n: int, area: float, dialect: str = "duckdb") -> str:
    """groups boxes of the given share of the workspace, n points spread evenly in each."""
    fr = lambda v: f"((({v}) % 16777216)/16777216e0)"
    s = repr(float(np.sqrt(area))) + "e0"
    g, i = ("cast(g.id as bigint)", "cast(i.id as bigint)") if dialect == "spark" else ("g.range", "i.range")
    rng = (lambda m: f"range({m})") if dialect == "spark" else (lambda m: f"range({m})")
    x = f"1e4*({fr(g + '*12664745+5000011')}*(1e0-{s}) + {s}*{fr('(' + i + '+' + g + '*104729)*12664745+7')})"
    y = f"1e4*({fr(g + '*9560333+3000017')}*(1e0-{s}) + {s}*{fr('(' + i + '+' + g + '*104729)*9560333+11')})"
    return f"select {g} as group_id, {g}*1000000+{i} as q_id, {x} as c0, {y} as c1 from {rng(groups)} g cross join {rng(n)} i"


def placed_sql(name: str, dialect: str = "duckdb", area: float | None = None, overlap: float | None = None) -> str:
    """A whole point set as one group of query points: scaled about the centre to an area, or shifted to an overlap."""
    u = lambda c: f"(p.{c} - m.lo{c[1]})/(m.hi{c[1]} - m.lo{c[1]})"
    if area is not None:
        f = repr(float(np.sqrt(area))) + "e0"
        at = lambda c: f"5e3 + ({u(c)} - 0.5e0)*1e4*{f}"
    else:
        f = repr(float(1 - np.sqrt(overlap))) + "e0"
        at = lambda c: f"1e4*({u(c)} + {f})"
    inner = points_sql(name, dialect)
    return f"select cast(0 as bigint) as group_id, p.point_id as q_id, {at('c0')} as c0, {at('c1')} as c1 from ({inner}) p cross join (select min(c0) as lo0, max(c0) as hi0, min(c1) as lo1, max(c1) as hi1 from ({inner}) t) m"


def oracle(points: str, queries: str, k: int, objective: str = "sum", weight: str = "1e0", where: str = "true", pair: str = "true", ties: str = "row_number", order: str = "td, point_id", metric: str = "l2", most: float | None = None) -> str:
    """The definition in SQL: all pairs, totals rounded to 4 decimals, ranked."""
    dx, dy = "(p.c0-q.c0)", "(p.c1-q.c1)"
    dist = {"l2": f"sqrt({dx}*{dx}+{dy}*{dy})", "l1": f"abs({dx})+abs({dy})", "linf": f"greatest(abs({dx}),abs({dy}))"}[metric]
    cap = f" where td <= {most}e0" if most is not None else ""
    return f"""with p as ({points}), q as ({queries}), t as (select q.group_id, p.point_id, round({objective}(({dist})*{weight}), 4) as td from p, q where {where} and {pair} group by 1, 2),
r as (select group_id, cast({ties}() over (partition by group_id order by {order}) as int) as rk, point_id, td from t{cap}) select group_id, rk, point_id, td from r where rk <= {k}"""


def view(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """The SELECT over the tables of sf_dir; only those it names are opened, as temporary views of this call."""
    from re import sub

    for t in TABLES:
        name = f"{t}_{abs(hash(sf_dir)) % 10**8}"
        new = sub(rf"\b(from|join) {t}\b", rf"\1 {name}", sql)
        if new != sql:
            spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(name)
            sql = new
    return spark.sql(sql)


def point_set(spark: SparkSession, sf_dir: str, name: str) -> PointSet:
    return PointSet.of(view(spark, sf_dir, points_sql(name, "spark")), "point_id", ["c0", "c1"], lo=0.0, hi=SIDE, on_bad="drop")


_layouts: dict[tuple, Layout] = {}


def layout_of(spark: SparkSession, sf_dir: str, name: str, cells: int = 40) -> Layout:
    """The set's layout, built once a session and folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name, cells)
    if key not in _layouts:
        _layouts[key] = build_layout(point_set(spark, sf_dir, name), cells=cells)
    return _layouts[key]


# ---- workloads: each query on its own, costs as one process with a tree has them ----

MEMORY = {"point_merge": kernels.point_merge, "centre_scan": kernels.centre_scan, "box_scan": kernels.box_scan}
COSTS = "group_id long, method string, n long, na long, na_buffered long, distances long, retrieved long, pairs long, blocks_loaded long, cpu double, status string, answer string"
#: A set of more points than this is not sent to tasks as one tree.
TREE_POINTS = 5_000_000


def tree_of(points: DataFrame, d: int = 2) -> kernels.Tree:
    if (n := points.count()) > TREE_POINTS:
        raise ValueError(f"{n} points are too many for one tree; use the distributed methods")
    rows = points.select("point_id", *axes(d)).toArrow()
    return kernels.Tree(np.asarray(rows.column("point_id")), np.stack([np.asarray(rows.column(a)) for a in axes(d)], 1))


def _row(group: int, name: str, n: int, rows, c: kernels.Counts, buffer: int) -> tuple:
    return (group, name, n, c.nodes, c.misses(buffer), c.distances, c.retrieved, c.pairs, c.blocks_loaded, c.cpu, c.status, json.dumps(rows))


def run_groups(points: DataFrame, queries: DataFrame, methods: dict, k: int, d: int = 2, buffer: int = 50) -> DataFrame:
    """A row of costs for each group and method; groups are spread over tasks. queries: (group_id, c0..)."""
    sent = queries.sparkSession.sparkContext.broadcast(tree_of(points, d))

    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        q = pdf[axes(d)].to_numpy()
        return pd.DataFrame([_row(int(key[0]), name, len(q), *f(sent.value, q, k), buffer) for name, f in methods.items()], columns=[c.split()[0] for c in COSTS.split(", ")])

    return queries.groupBy("group_id").applyInPandas(run, COSTS)


def run_blocks(points: DataFrame, q: DataFrame, n_blocks: int, methods: list[str], k: int, d: int = 2, buffer: int = 50, max_pairs: int = 1_000_000) -> list[tuple]:
    """A row of costs for each method of a query set in blocks: an experiment of one process, as the reference has it."""
    tree = tree_of(points, d)
    x = np.stack([np.asarray(c) for c in q.select(*axes(d)).toArrow().columns], 1)
    blocks = kernels.cut_blocks(x, n=n_blocks)
    out = []
    for m in methods:
        t = time.time()
        got = {"block_merge": lambda: kernels.block_merge(tree, blocks, k), "block_box_scan": lambda: kernels.block_box_scan(tree, blocks, k), "pair_accumulate": lambda: kernels.pair_accumulate(tree, x, k, max_pairs)}[m]()
        out.append((*_row(0, m, len(x), *got, buffer), time.time() - t))
    return out


def memory_workload(spark: SparkSession, sf_dir: str, name: str, vary: str, values: list, groups: int = 100, n: int = 64, area: float = 0.08, k: int = 8, methods: dict | None = None) -> DataFrame:
    """W1 (vary 'n'), W2 ('area'), W3 ('k'): average costs by method and value."""
    points, out = point_set(spark, sf_dir, name).df, None
    for v in values:
        at = {"n": n, "area": area, "k": k} | {vary: v}
        q = view(spark, sf_dir, boxes_sql(groups, at["n"], at["area"], "spark"))
        rows = run_groups(points, q, methods or MEMORY, at["k"]).withColumn("value", F.lit(float(v)))
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("method", "value").agg(*[F.avg(c).alias(c) for c in ("na", "na_buffered", "distances", "cpu")], F.max("status").alias("status"))


def disk_workload(spark: SparkSession, sf_dir: str, which: str, values: list, k: int = 8, methods: list[str] | None = None) -> list[tuple]:
    """W4 / W5 (areas), W6 / W7 (overlaps), W8 (k): costs by method; the value comes first."""
    p, q, blocks = ("lines", "events", 3) if which in ("w4", "w6", "w8") else ("events", "lines", 20)
    methods = methods or (["block_merge", "block_box_scan"] + (["pair_accumulate"] if which == "w4" else []))
    points, out = point_set(spark, sf_dir, p).df, []
    for v in values:
        place = {"overlap": v} if which in ("w6", "w7") else {"area": 0.08 if which == "w8" else v}
        out += [(v, *r) for r in run_blocks(points, view(spark, sf_dir, placed_sql(q, "spark", **place)), blocks, methods, int(v) if which == "w8" else k)]
    return out


def disk_figures(spark: SparkSession, sf_dir: str, which: str, values: list, k: int = 8, max_pairs: int = 1_000_000, buffer: int = 50) -> DataFrame:
    """disk_workload() with each value and method a task of its own: (method, value, na, na_buffered, distances, cpu, status)."""
    p, name, n_blocks = ("lines", "events", 3) if which in ("w4", "w6", "w8") else ("events", "lines", 20)
    methods = ["block_merge", "block_box_scan"] + (["pair_accumulate"] if which == "w4" else [])
    tree, sets = tree_of(point_set(spark, sf_dir, p).df), {}
    for v in values:
        place = {"overlap": v} if which in ("w6", "w7") else {"area": 0.08 if which == "w8" else v}
        if str(place) not in sets:
            q = view(spark, sf_dir, placed_sql(name, "spark", **place))
            if (n := q.count()) > TREE_POINTS:
                raise ValueError(f"{n} query points are too many for one process; use the distributed methods")
            sets[str(place)] = (v, np.stack([np.asarray(c) for c in q.select("c0", "c1").toArrow().columns], 1))
    sent = spark.sparkContext.broadcast((tree, {v: x for v, x in sets.values()}))
    only = next(iter(sets.values()))[0]

    def run(key, _):
        own, x_of = sent.value
        v, m = float(key[0]), key[1]
        x, kk = (x_of[only], int(v)) if which == "w8" else (next(x for w, x in x_of.items() if w == v), k)
        blocks = kernels.cut_blocks(x, n=n_blocks)
        rows, c = kernels.pair_accumulate(own, x, kk, max_pairs) if m == "pair_accumulate" else getattr(kernels, m)(own, blocks, kk)
        return pd.DataFrame([(m, v, float(c.nodes), float(c.misses(buffer)), float(c.distances), c.cpu, c.status)], columns=["method", "value", "na", "na_buffered", "distances", "cpu", "status"])

    tasks = spark.createDataFrame([(float(v), m) for v in values for m in methods], "value double, method string").repartition(len(values) * len(methods), "value", "method")
    return tasks.groupBy("value", "method").applyInPandas(run, "method string, value double, na double, na_buffered double, distances double, cpu double, status string")


def summary(rows: DataFrame) -> DataFrame:
    """Average costs by method, by n, by both and over all."""
    return rows.cube("method", "n").agg(F.avg("na").alias("na"), F.avg("distances").alias("distances"), F.avg("cpu").alias("cpu"), F.grouping_id().alias("level"))
