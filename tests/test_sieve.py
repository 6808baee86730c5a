"""The sieve, which large inputs go through, on the smallest tables: every method's rows against its SQL."""

import numpy as np
import pytest
from test_queries import test_query as same_as_sql

from meetpoint import workload as W
from meetpoint.operators import merges, scans, sieve
from meetpoint.operators.exhaustive import complete, query_frame
from meetpoint.queries import REGISTRY, SUPP1

SIFTED = ["block_merge_3", "pair_accumulate_k1", "stream_windows", "block_merge_lazy", "block_box_steps", "block_merge_20", "pair_accumulate_k8", "foil_recall"]


@pytest.mark.parametrize("name", SIFTED)
def test_sifted(spark, sf, name, monkeypatch):
    monkeypatch.setattr(sieve, "PAIRS", 0)
    assert name in REGISTRY
    same_as_sql(spark, sf, name)


def test_few_points_stay(spark, sf, monkeypatch):
    monkeypatch.setattr(sieve, "PAIRS", 0)
    layout = W.layout_of(spark, sf, "orders")
    q = query_frame(W.view(spark, sf, SUPP1), 2)
    left = sieve.sifted(layout, q, scans.describe(q, 2), 8)
    n = left.leaf.count()
    assert left.sifted and 8 <= n < layout.leaf.count() / 4
    assert left.cells.agg({"n": "sum"}).first()[0] == n and np.allclose(left.box(), layout.box())


def test_steps_do_not_hold_one_another(spark, sf):
    """The plan after many blocks is no longer than after one."""
    q = W.view(spark, sf, W.supplier_groups()).limit(60).selectExpr("q_id", "c0", "c1", "q_id % 8 as block_id")
    blocks = spark.createDataFrame(q.collect(), q.schema)
    points = W.layout_of(spark, sf, "cust").leaf
    asked = query_frame(blocks.selectExpr("block_id as group_id", "c0", "c1"), 2)
    got = merges._leaf_steps(points, blocks, scans.describe(asked, 2).orderBy("group_id").collect(), 2, float("inf"), True, "far_first")
    assert len(got._jdf.queryExecution().toString()) < 20_000
    want = {r.point_id: r.total for r in complete(points, blocks, 2).collect()}
    have = {r.point_id: r.total for r in got.collect()}
    assert have.keys() == want.keys() and all(abs(have[i] - want[i]) < 1e-6 for i in want)
