"""Neighbours of many query points, bands of pairs, and the point merge on a table, against all pairs in numpy."""

import numpy as np
import pytest

from meetpoint.functions.geometry import np_norm
from meetpoint.operators import merges, neighbours, pairs
from meetpoint.operators.result import Unanswered
from meetpoint.plans.layout import build_layout
from meetpoint.plans.planner import pairs_suit
from meetpoint.sources.points import PointSet


def layout(spark, x):
    return build_layout(PointSet.from_rows(spark, [(i, *v) for i, v in enumerate(x.tolist())], lo=0.0, hi=1e3), cell_points=100, page_points=10)


def frame(spark, y, key="group_id"):
    return spark.createDataFrame([(i, *v) for i, v in enumerate(y.tolist())], f"{key} long, " + ", ".join(f"c{i} double" for i in range(y.shape[1])))


@pytest.mark.parametrize(("d", "k", "metric"), [(2, 3, "l2"), (2, 5, "linf"), (3, 4, "l1"), (2, 2000, "l2")])
def test_knn(spark, monkeypatch, d, k, metric):
    """Ties, far query points, more neighbours asked than there are, points dealt to several chunks and runs."""
    monkeypatch.setattr(neighbours, "CHUNK_POINTS", 40)
    monkeypatch.setattr(neighbours, "RUN_BLOCKS", 2)
    rng = np.random.default_rng(d + k)
    x = np.round(rng.random((600, d)) ** 2 * 1e3, -1)  # a coarse grid: many ties and repeated points
    y = np.concatenate([np.round(rng.random((37, d)) * 1e3, -1), [[5e4] * d]])
    got = neighbours.knn(layout(spark, x), frame(spark, y), k, metric, block_points=8)
    dist = np_norm(y[:, None] - x[None], metric)
    want = {(g, r + 1, p, t) for g in range(len(y)) for r, (t, p) in enumerate(sorted((round(float(t), 4), p) for p, t in enumerate(dist[g]))[:k])}
    assert {(r.group_id, r.rk, r.point_id, r.td) for r in got.df.collect()} == want
    assert got.cost.cells_read <= got.cost.cells_total


def test_knn_reads_near_cells_only(spark):
    x = np.random.default_rng(1).random((2000, 2)) * 1e3
    got = neighbours.knn(layout(spark, x), frame(spark, np.array([[10.0, 10.0], [12.0, 9.0]])), 3)
    assert got.cost.cells_read <= 4 and got.cost.pages_read < 20


def test_knn_of_nothing(spark):
    x = np.random.default_rng(1).random((50, 2)) * 1e3
    assert neighbours.knn(layout(spark, x), frame(spark, np.zeros((1, 2))).limit(0), 3).df.count() == 0


def test_bands_meet_no_pair_twice(spark):
    rng = np.random.default_rng(4)
    x, y = rng.random((300, 2)) * 1e3, rng.random((90, 2)) * 1e3
    lay = layout(spark, x)
    q = pairs.numbered(lay, frame(spark, y, "q_id"), block_points=8)
    dist = np_norm(y[:, None] - x[None])
    seen = [set(map(tuple, pairs.pairs_in_band(lay, q, a, b).select("q_no", "point_id").collect())) for a, b in ((0.0, 50.0), (50.0, 200.0), (200.0, 2e3))]
    assert sum(map(len, seen)) == dist.size and seen[1] == set(zip(*map(list, np.nonzero((dist >= 50) & (dist < 200))), strict=True))
    plan = pairs.pairs_in_band(lay, q, 0.0, 50.0)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("NestedLoop") + plan.count("CartesianProduct") <= 1  # of the two directories


def test_point_merge_on_a_table(spark):
    rng = np.random.default_rng(6)
    x, y = rng.random((400, 2)) * 1e3, rng.random((50, 2)) * 150 + 400
    lay = layout(spark, x)
    got = merges.point_merge_disk(lay, frame(spark, y, "q_id"), 3, batch=8)
    total = np_norm(y[:, None] - x[None]).sum(axis=0)
    assert [(r.point_id, r.td) for r in got.df.orderBy("rk").collect()] == [(p, t) for t, p in sorted((round(float(t), 4), p) for p, t in enumerate(total))[:3]]
    stopped = merges.point_merge_disk(lay, frame(spark, y, "q_id"), 3, batch=8, max_pairs=100)
    with pytest.raises(Unanswered):
        stopped.df.count()
    assert pairs_suit(lay, frame(spark, y * 0.5 + 200, "q_id")) and not pairs_suit(lay, frame(spark, y + 900, "q_id")) and not pairs_suit(lay, frame(spark, x, "q_id"))
