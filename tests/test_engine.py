"""Methods against the definition, worked examples, and the traps of the printed listings."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from meetpoint.functions import bounds as B
from meetpoint.functions.curves import np_hilbert
from meetpoint.functions.geometry import np_box_min, np_totals
from meetpoint.operators import kernels as K
from meetpoint.operators.scans import np_centre


def data(seed, n=400, m=12, d=2, spread=0.3):
    rng = np.random.default_rng(seed)
    p, q = rng.random((n, d)) * 1e4, (rng.random((m, d)) * spread + rng.random(d) * (1 - spread)) * 1e4
    return K.Tree(np.arange(n), p), q


def truth(tree, q, k):
    t = np_totals(tree.points, q)
    return sorted((round(float(x), 4), int(i)) for i, x in zip(tree.ids, t, strict=True))[:k]


# ---- worked examples: distances only, no coordinates are given ----


def test_threshold_merge_example():
    """Thresholds go 2+? -> 5 -> 6; the answer's total is 6, after three neighbours."""
    streams = [[(2.0, "p10"), (3.0, "p11")], [(3.0, "p11"), (5.0, "p10")]]
    total = {"p10": 7.0, "p11": 6.0}
    t, best, seen = [0.0, 0.0], float("inf"), 0
    for i, j in [(0, 0), (1, 0), (0, 1)]:
        t[i] = streams[i][j][0]
        best = min(best, total[streams[i][j][1]])
        seen += 1
        if B.merge_threshold(t) >= best and seen > 1:
            break
    assert (best, sum(t), seen) == (6.0, 6.0, 3)


def test_bound_examples():
    from meetpoint.operators.scans import radius_of

    assert radius_of([9.0], [3.0], [2]) == [6.0]
    assert B.lb_box(3.0, 2) == 6.0 > 5 and B.lb_box(2.0, 2) < 5
    assert B.lb_pairs(4.0, 2, 3, 5.0) == 9.0
    assert B.lb_running(8.0, 12.0) == 20.0
    assert B.np_lb_block(np.zeros((1, 2)), np.zeros((1, 2)), np.array([2.0, 3.0]), np.array([[4.0, 0], [4.0, 0]]), np.array([[5.0, 0], [5.0, 0]]))[0] == 20.0


def test_pair_accumulation_example():
    pairs = [(2, 1, 1), (2, 1, 2), (3, 2, 1), (3, 2, 3), (4, 3, 3), (5, 2, 2), (6.3, 1, 3)]
    c = K.Counts()
    rows = K.accumulate(iter([(float(d), p, q) for d, p, q in pairs] + [(9.0, 3, 1)]), 3, 1, c)
    assert rows == [(10.3, 1)]
    assert (2, 11.0) in c.trace and (3, "dropped") in c.trace and any(t[0] == "T" and 6.99 < t[1] < 7.01 for t in c.trace if isinstance(t, tuple))


def test_first_blocks_neighbour_may_be_the_answer():
    for seed in range(60):
        tree, q = data(seed, 40, 9)
        blocks = K.cut_blocks(q, n=3)
        assert K.block_merge(tree, blocks, 1)[0] == truth(tree, q, 1)


def test_running_bound_counts_a_block_once():
    for seed in range(40):
        tree, q = data(seed, 300, 60, spread=0.9)
        blocks = K.cut_blocks(q, size=7)
        for order in ("far_first", "near_first", "id"):
            assert K.block_box_scan(tree, blocks, 3, order=order)[0] == truth(tree, q, 3)


# ---- bounds ----


@pytest.mark.parametrize("seed", range(5))
def test_bounds_are_ordered(seed):
    rng = np.random.default_rng(seed)
    for _ in range(100):
        q = rng.random((9, 2)) * 100
        lo = rng.random(2) * 100
        hi = lo + rng.random(2) * 30
        inside = lo + rng.random((50, 2)) * (hi - lo)
        least = np_totals(inside, q).min()
        box = B.lb_box(np_box_min(lo, hi, q.min(axis=0), q.max(axis=0)), 9)
        parts = [q[:4], q[4:]]
        block = B.np_lb_block(lo[None], hi[None], np.array([4.0, 5.0]), np.array([x.min(axis=0) for x in parts]), np.array([x.max(axis=0) for x in parts]))[0]
        total = B.np_lb_sum(lo[None], hi[None], q)[0]
        any_point = rng.random(2) * 100
        centre = B.lb_centre(np_box_min(lo, hi, any_point, any_point), 9, np_totals(any_point[None], q)[0])
        tangent = B.np_lb_tangent(lo, hi, q, np_centre(q, np.ones(9)))
        eps = 1e-9
        assert box <= block + eps and block <= total + eps and total <= least + eps and centre <= total + eps and tangent <= least + eps


def test_tangent_prunes_where_sums_do_not():
    q = np.array([[0.0, 0], [10, 0], [5, 9]])
    lo, hi = np.array([0.0, 0]), np.array([10.0, 9])
    assert B.np_lb_sum(lo[None], hi[None], q)[0] == 0
    assert B.np_lb_tangent(lo, hi, q, np_centre(q, np.ones(3))) > 10


def test_hilbert_neighbours_touch():
    for d, bits in ((2, 4), (3, 3)):
        g = np.stack(np.meshgrid(*[np.arange(1 << bits)] * d, indexing="ij"), -1).reshape(-1, d)
        key = np_hilbert(g, bits)
        assert sorted(key) == list(range(len(g)))
        assert (np.abs(np.diff(g[np.argsort(key)], axis=0)).sum(axis=1) == 1).all()


# ---- kernels ----


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("k", [1, 5, 500])
def test_kernels_agree(seed, k):
    tree, q = data(seed)
    want = truth(tree, q, k)
    for how in ("best_first", "depth_first"):
        for b in (("box",), ("sum",), ("box", "sum"), ("box", "sum", "tangent")):
            assert K.box_scan(tree, q, k, b, how)[0] == want
        for c in ("gradient", "weiszfeld", "mean", (1.0, 2.0)):
            assert K.centre_scan(tree, q, k, c, how)[0] == want
    assert K.point_merge(tree, q, k)[0] == want
    assert K.block_merge(tree, K.cut_blocks(q, n=3), k)[0] == want
    if k < 500:
        assert K.pair_accumulate(tree, q, k)[0] == want
    assert K.exhaustive(tree, q, k)[0] == want


@pytest.mark.parametrize("q", [[[5, 5]], [[5, 5]] * 4, [[0, 5], [1, 5], [9, 5]], [[-9e3, 2e4], [3e4, -5]]])
def test_odd_groups(q):
    rng = np.random.default_rng(1)
    p = np.round(rng.random((300, 2)) * 10)  # many ties and copies
    tree, q = K.Tree(np.arange(300), p), np.array(q, float)
    for f in (K.box_scan, K.centre_scan, K.point_merge, K.pair_accumulate):
        assert f(tree, q, 7)[0] == truth(tree, q, 7), f


def test_one_and_many_dimensions():
    for d in (1, 3, 64):
        tree, q = data(3, 200, 5, d)
        for f in (K.box_scan, K.centre_scan):
            assert f(tree, q, 3)[0] == truth(tree, q, 3)


def test_pair_accumulation_gives_up():
    tree, q = data(1, 400, 40, spread=1.0)
    rows, c = K.pair_accumulate(tree, q, 8, max_pairs=500)
    assert rows == [] and c.status == "aborted"


def test_buffer_counts_misses():
    c = K.Counts(accesses=list("abcab"))
    assert (c.misses(0), c.misses(2), c.misses(3)) == (5, 5, 3)


# ---- the reported behaviour, as trends over averages ----


@pytest.fixture(scope="module")
def trend():
    from meetpoint.sources.boxes import box_points

    rng = np.random.default_rng(7)
    tree = K.Tree(np.arange(20_000), rng.random((20_000, 2)) * 1e4)

    def mean(f, n=64, area=0.08, k=8, groups=10, **more):
        return float(np.mean([f(tree, np.array(box_points(g, n, area)), k, **more)[1].nodes for g in range(groups)]))

    return mean


def test_ranking_and_ablation(trend):
    box, centre, only = trend(K.box_scan), trend(K.centre_scan), trend(K.box_scan, bounds=("box",))
    assert box < centre < only
    assert trend(K.point_merge, groups=3) > centre
    assert trend(K.box_scan, bounds=("sum",)) <= box + 1e-9
    assert trend(K.box_scan, traversal="depth_first") >= box
    assert trend(K.box_scan, bounds=("box", "sum", "tangent")) <= box


def test_effect_of_parameters(trend):
    for f in (K.box_scan, K.centre_scan):
        assert trend(f, area=0.02) < trend(f, area=0.32)
        assert abs(trend(f, k=1) - trend(f, k=32)) < 0.5 * trend(f, k=8)
        assert abs(trend(f, n=16) - trend(f, n=256)) < 0.3 * trend(f, n=64)
    assert trend(K.point_merge, n=4, groups=3) < trend(K.point_merge, n=64, groups=3)


def test_few_and_many_blocks():
    """With few blocks the merge computes less than with many, where the block box scan stays as it is."""
    rng = np.random.default_rng(5)
    tree = K.Tree(np.arange(5000), rng.random((5000, 2)) * 1e4)
    q = (rng.random((2000, 2)) * 0.28 + 0.36) * 1e4
    merge = {m: K.block_merge(tree, K.cut_blocks(q, n=m), 8)[1].nodes for m in (3, 20)}
    scan = {m: K.block_box_scan(tree, K.cut_blocks(q, n=m), 8)[1].nodes for m in (3, 20)}
    assert merge[20] > merge[3] and scan[20] <= scan[3] and scan[20] < merge[20]


# ---- distributed ----


def test_sources(spark, tmp_path):
    from meetpoint.sources.boxes import BoxQueries, box_points
    from meetpoint.sources.points import PointSet, parse_wkt, read_points

    spark.dataSource.register(BoxQueries)
    q = spark.read.format("box_queries").option("groups", 3).option("n", 4).load().collect()
    assert len(q) == 12 and (q[0].c0, q[0].c1) == box_points(0, 4, 0.08)[0]
    p = PointSet.from_rows(spark, [(1, 0.0, 1.0), (2, 3.0, float("nan"))], on_bad="drop")
    assert [r.point_id for r in p.df.collect()] == [1]
    with pytest.raises(Exception, match="null, NaN or infinite"):
        PointSet.from_rows(spark, [(2, 3.0, float("nan"))]).df.collect()
    for fmt in ("csv", "json", "orc", "parquet"):
        p.df.write.format(fmt).save(str(tmp_path / fmt))
        got = read_points(spark, str(tmp_path / fmt), "point_id", ["c0", "c1"], fmt, "point_id long, c0 double, c1 double")
        assert [tuple(r) for r in got.df.collect()] == [(1, 0.0, 1.0)]
    with pytest.raises(ValueError):
        read_points(spark, "x", "a", ["b"], "csv")
    w = spark.createDataFrame([("POINT(-1.5 2e3)",)], "w string").select(*parse_wkt("w")).first()
    assert tuple(w) == (-1.5, 2000.0)
    m = PointSet.of(spark.createDataFrame([(1, {"x": 1.0, "y": 2.0})], "id long, m map<string,double>"), "id", "m:x,y")
    assert tuple(m.df.first()) == (1, 1.0, 2.0)


def test_layout_round_trip(spark, sf, tmp_path):
    from meetpoint.operators.scans import box_scan
    from meetpoint.plans.layout import build_layout, load_layout
    from meetpoint.workload import point_set, supplier_groups, view

    p = point_set(spark, sf, "parts")
    lay = build_layout(p, cell_points=50, page_points=10)
    lay.save(str(tmp_path / "l"))
    back = load_layout(spark, str(tmp_path / "l"))
    n = p.df.count()
    assert back.leaf.count() == n and back.cells.agg(F.sum("n")).first()[0] == n
    assert back.leaf.groupBy("page_id").count().agg(F.max("count")).first()[0] == 10
    got = box_scan(back, view(spark, sf, supplier_groups()), 2)
    assert got.df.count() == 10 and got.cost.to_df(spark).count() == 1


def test_sql_surface(spark):
    from meetpoint.functions.sql import centre_of, register

    rng = np.random.default_rng(2)
    at = rng.random((50, 2)) * 10
    register(spark, (np.arange(50), at), 2)
    assert spark.sql("select pt_dist(0D,0D,3D,4D) as d, pt_box_dist(0D,0D,3D,4D,9D,9D) as b, box_box_dist(0D,0D,1D,1D,4D,5D,9D,9D) as c, total_dist(array(0D,0D), array(array(3D,4D), array(0D,1D))) as t").first() == (5.0, 5.0, 5.0, 6.0)
    q = spark.createDataFrame([(1, 1.0, 2.0), (1, 5.0, 5.0), (2, 9.0, 9.0)], "group_id long, c0 double, c1 double")
    q.createOrReplaceTempView("q_groups")
    rows = spark.sql("select * from group_nearest(TABLE(q_groups) PARTITION BY group_id)").collect()
    want = truth(K.Tree(np.arange(50), at), np.array([[1.0, 2], [5, 5]]), 2)
    assert sorted((r.td, r.point_id) for r in rows if r.group_id == 1) == want and len(rows) == 4
    assert len(q.groupBy("group_id").agg(centre_of("c0", "c1").alias("c")).collect()) == 2


def test_planner():
    from meetpoint.plans.planner import choose_method

    assert [choose_method(*a) for a in ((1,), (5, 5), (64,), (200_000, 1, 100_000), (10**6,))] == ["knn", "knn", "box_scan", "block_merge", "block_box_scan"]
    with pytest.raises(ValueError):
        choose_method(0)


def test_capacity(spark):
    from meetpoint.operators.assign import assign_capacity

    p = spark.createDataFrame([(i, float(i), 0.0) for i in range(10)], "point_id long, c0 double, c1 double")
    f = spark.createDataFrame([(1, 0.0, 0.0), (2, 1.0, 0.0), (3, 50.0, 0.0)], "q_id long, c0 double, c1 double")
    rows = assign_capacity(p, f, 2, 4).collect()
    n = {k: sum(r.facility_id == k for r in rows) for k in (1, 2, 3)}
    assert len(rows) == 10 and max(n.values()) <= 4


def test_methods_run_their_method(spark, sf):
    """Costs show that the answer was not the exhaustive one."""
    from meetpoint import workload as W
    from meetpoint.operators import merges, pairs, scans
    from meetpoint.operators.result import Unanswered

    lay = W.layout_of(spark, sf, "orders")
    q = W.view(spark, sf, W.boxes_sql(3, 16, 0.02, "spark"))
    box, centre = scans.box_scan(lay, q, 4).cost, scans.centre_scan(lay, q, 4).cost
    assert box.cells_read < 3 * box.cells_total and centre.cells_read < 3 * centre.cells_total and box.points_evaluated < 3 * 1500
    bad = pairs.pair_accumulate(lay, q.where("group_id = 0"), 4, max_pairs=5)
    assert bad.cost.status == "aborted"
    with pytest.raises(Unanswered):
        bad.df.count()
    assert merges.point_merge(lay, q.where("group_id = 0"), 2).cost.depth >= 8


def test_users_last_position(spark, tmp_path):
    from meetpoint.streaming.groups import last_positions

    rows = [(1, "2024-01-01 00:00:00", 1.0, 1.0), (1, "2024-01-01 02:00:00", 2.0, 2.0), (2, "2024-01-01 01:00:00", 5.0, 5.0), (1, "2024-01-01 01:00:00", 9.0, 9.0)]
    spark.createDataFrame(rows, "user_id long, ts string, c0 double, c1 double").withColumn("ts", F.to_timestamp_ntz("ts")).write.parquet(str(tmp_path / "in"))
    s = spark.readStream.schema(spark.read.parquet(str(tmp_path / "in")).schema).parquet(str(tmp_path / "in"))
    q = last_positions(s).writeStream.format("memory").queryName("last_pos").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert {(r.user_id, r.c0) for r in spark.sql("select * from last_pos").collect()} == {(1, 2.0), (2, 5.0)}


def test_entry_works_without_corpus_operators():
    import subprocess
    import sys

    code = "import sys; sys.modules['meetpoint.llm']=None; import importlib.abc\nclass F(importlib.abc.MetaPathFinder):\n  def find_spec(self,n,p,t=None):\n    if n in ('corpus_pipeline','meetpoint.llm'): raise ModuleNotFoundError(n,name=n)\nsys.modules.pop('meetpoint.llm'); sys.meta_path.insert(0,F()); import __spark_entry__ as e; q=e.queries(); assert 'box_scan_k8' in q and not any(k.startswith('op') for k in q); print(len(q))"
    assert subprocess.run([sys.executable, "-c", code], cwd=__file__.rsplit("/tests", 1)[0]).returncode == 0


def test_pair_accumulate_has_no_cap_by_default(spark):
    """More than 20 million pairs in the first band, in which no point is complete: one query point is far off."""
    from meetpoint.operators import pairs
    from meetpoint.plans.layout import build_layout
    from meetpoint.sources.points import PointSet

    p = spark.range(21_000).selectExpr("id as point_id", "double(id % 200) as c0", "double(id div 200) as c1")
    q = spark.range(1_000).selectExpr("0L as group_id", "id as q_id", "if(id = 0, 5000D, double(id % 40)) as c0", "double(id div 40) as c1")
    lay = build_layout(PointSet.of(p, "point_id", ["c0", "c1"], lo=0.0, hi=1e4, on_bad="drop"), cell_points=3000)
    got = pairs.pair_accumulate(lay, q, 1, first=300.0, band_growth=100.0)
    assert got.cost.status == "complete" and got.df.count() == 1
