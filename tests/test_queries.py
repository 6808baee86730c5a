"""Queries against their SQL in DuckDB, row by row, on the smallest tables."""

import duckdb
import pytest

from meetpoint.queries import REGISTRY

QUICK = ["total_distance", "brute_topk_grouped", "knn_join", "closest_pairs_k", "pairs_in_band", "pair_state_step", "ties_all", "bound_block", "bound_centre", "box_scan_k8", "centre_scan_k8", "box_scan_tangent", "point_merge_k8", "pair_accumulate_k8", "block_merge_3", "block_merge_lazy", "block_box_20", "block_box_steps", "vec_group_topk", "w1_n_256", "constrained_region", "stream_windows", "self_excluded", "centre_scan_big", "assign_capacity", "vec_3d", "point_merge_disk", "foil_recall", "recent_activity", "pair_accumulate_k1", "w1_n_4_merge", "w1_n_64_centre", "w5_area_32_merge", "w7_overlap_100_merge"]


@pytest.mark.parametrize("name", QUICK)
def test_query(spark, sf, name):
    run, sql = REGISTRY[name]
    c = duckdb.connect()
    for t in ("nation", "supplier", "part", "customer", "orders", "lineitem", "events", "embeddings"):
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = c.sql(sql)
    names = sorted(want.columns)
    key = lambda rows: sorted(tuple(x if isinstance(x, str) else round(float(x), 4) for x in r) for r in rows)
    got = run(spark, sf)
    assert sorted(got.columns) == names
    assert key(got.select(*names).collect()) == key(c.sql(f"select {', '.join(names)} from ({sql}) z").fetchall())


def costs(spark, sf, name):
    return {(r.method, r.value): r for r in REGISTRY[name][0](spark, sf).collect()}


def test_memory_figures(spark, sf):
    """The box scan reads least and the merge of streams most; its cost grows with n, and that of the scans does not; k matters little."""
    n, area, k = (costs(spark, sf, f"figure_{x}") for x in ("n", "area", "k"))
    for c in (n, area, k):
        for m, v in c:
            assert c["box_scan", v].na <= c["centre_scan", v].na <= c["point_merge", v].na
            assert c[m, v].status == "complete"
    assert n["point_merge", 256.0].na > 20 * n["point_merge", 4.0].na
    for m in ("box_scan", "centre_scan"):
        assert n[m, 256.0].na < 1.5 * n[m, 4.0].na
        assert area[m, 0.32].na > area[m, 0.02].na
        assert k[m, 32.0].na < 3 * k[m, 1.0].na


def test_disk_figures(spark, sf):
    """Pairs end at small areas only and cost most; costs grow with area and overlap; with 20 blocks the box scan reads least."""
    area, many, over = (costs(spark, sf, f"figure_{x}") for x in ("disk_area_3", "disk_area_20", "overlap_20"))
    assert area["pair_accumulate", 0.02].status == "complete" and area["pair_accumulate", 0.32].status == "aborted"
    assert area["pair_accumulate", 0.02].na > 10 * area["block_merge", 0.02].na
    for c, low, high in ((area, 0.02, 0.32), (many, 0.02, 0.32), (over, 0.0, 1.0)):
        for m in ("block_merge", "block_box_scan"):
            assert c[m, high].na > c[m, low].na and c[m, high].status == "complete"
    for c in (many, over):
        for m, v in c:
            assert c["block_box_scan", v].na < c["block_merge", v].na


def test_every_query_is_named_once():
    assert len(REGISTRY) > 55 and all(callable(v[0]) for v in REGISTRY.values())
