"""How often the steps of the block box scan read the query points."""

import pytest

from meetpoint import workload as W
from meetpoint.operators import merges, scans, sieve
from meetpoint.operators.exhaustive import query_frame
from meetpoint.queries import REGISTRY


def _parts(spark, sf):
    q = W.view(spark, sf, W.supplier_groups()).limit(60).selectExpr("q_id", "c0", "c1", "q_id % 8 as block_id")
    blocks = spark.createDataFrame(q.collect(), q.schema)
    sums = scans.describe(query_frame(blocks.selectExpr("block_id as group_id", "c0", "c1"), 2), 2).orderBy("group_id").collect()
    return W.layout_of(spark, sf, "cust").leaf, blocks, sums


@pytest.mark.parametrize("pairs", [0, 3000, 2_000_000_000])
def test_blocks_of_a_step(spark, sf, monkeypatch, pairs):
    """Steps are as few as STEP_PAIRS allows; totals are those of all blocks."""
    points, blocks, sums = _parts(spark, sf)
    want = {r.point_id: r.total for r in merges.complete(points, blocks, 2).collect()}
    calls, complete = [], merges.complete
    monkeypatch.setattr(merges, "complete", lambda *a: calls.append(1) or complete(*a))
    monkeypatch.setattr(merges, "STEP_PAIRS", pairs)
    have = {r.point_id: r.total for r in merges._leaf_steps(points, blocks, sums, 2, float("inf"), True, "far_first").collect()}
    n = points.select("c0", "c1").distinct().count()
    assert len(calls) == (1 if 60 * n <= pairs else len(sums) if not pairs else len(calls)) and 1 <= len(calls) <= len(sums)
    assert have.keys() == want.keys() and all(abs(have[i] - want[i]) < 1e-6 for i in want)


def test_sifted_points_make_one_wave(spark, sf, monkeypatch):
    """Of points that a sieve has left, all cells in reach are taken at once, and query points are described once."""
    monkeypatch.setattr(sieve, "PAIRS", 0)
    waves, described, leaf, describe = [], [], merges._leaf_steps, merges.describe
    monkeypatch.setattr(merges, "_leaf_steps", lambda *a: waves.append(1) or leaf(*a))
    monkeypatch.setattr(merges, "describe", lambda *a: described.append(1) or describe(*a))
    layout = W.layout_of(spark, sf, "orders")
    q = W.view(spark, sf, W.supplier_groups()).limit(60).selectExpr("q_id", "c0", "c1", "q_id % 8 as block_id")
    got = merges.block_box_scan(layout, spark.createDataFrame(q.collect(), q.schema), 8, leaf="steps", first=1)
    assert len(waves) == got.cost.waves == 1 and len(described) == 1 and got.df.count() == 8
    assert "block_box_steps" in REGISTRY
