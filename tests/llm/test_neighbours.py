"""NN-descent and components against brute force."""

from collections import defaultdict

import numpy as np
import pytest

from meetpoint.llm import neighbours
from meetpoint.llm.components import components


def brute_components(ids, links):
    up = {i: i for i in ids}

    def root(i):
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {i: root(i) for i in ids}


@pytest.mark.parametrize("kind", ["chain", "random", "star", "none"])
def test_components(spark, kind):
    rng = np.random.default_rng(3)
    links = {"chain": [(i, i + 1) for i in range(120)], "random": [tuple(map(int, rng.integers(0, 300, 2))) for _ in range(200)], "star": [(7, i) for i in range(500)], "none": []}[kind]
    got = {r.id: r.component for r in components(spark.createDataFrame([*links, (None, 3)], "a long, b long")).collect()}
    ids = {x for a, b in links if a != b for x in (a, b)}
    assert got == {i: c for i, c in brute_components({x for e in links for x in e}, links).items() if i in ids}


def brute_links(vs, at=0.95):
    ok = {i: np.asarray(v, float) for i, v in vs if v and all(x is not None and np.isfinite(x) for x in v) and any(v)}
    by = defaultdict(list)
    for i, v in ok.items():
        by[len(v)].append(i)
    out = set()
    for own in by.values():
        m = np.stack([ok[i] for i in own])
        m /= np.linalg.norm(m, axis=1, keepdims=True)
        out |= {(own[p], own[q]) for p, q in zip(*np.nonzero(m @ m.T >= at), strict=True) if p != q}
    return out


def test_links(spark):
    rng = np.random.default_rng(4)
    vs = [(i, rng.normal(size=16).tolist()) for i in range(300)]
    vs += [(1000 + i, (np.asarray(vs[5][1]) + rng.normal(size=16) * 0.12).tolist()) for i in range(60)]
    vs += [(2000 + i, vs[9][1]) for i in range(30)] + [(2100, [2 * x for x in vs[9][1]])]
    vs += [(3000, None), (3001, []), (3002, [0.0] * 16), (3003, [None] + [1.0] * 15), (3004, [float("nan")] * 16), (3005, [float("inf")] + [1.0] * 15), (3006, [1.0, 2.0]), (3007, [2.0, 4.0])]
    df = spark.createDataFrame([(i, v, 0, 1) for i, v in vs], "vec_id long, embedding array<float>, v int, id int")
    vs = [(r.vec_id, r.embedding) for r in df.collect()]
    links = brute_links(vs)
    rows = {r.vec_id: r for r in neighbours.link(df).collect()}
    assert len(rows) == len(vs)
    comp = brute_components([i for i, _ in vs], links)
    n = defaultdict(int)
    for a, _ in links:
        n[a] += 1
    assert {i: (r.n_links, r.component_id, r.kept) for i, r in rows.items()} == {i: (n[i], comp[i], comp[i] == i) for i in comp}
    assert neighbours.link(df.limit(0)).count() == 0


def check_links(spark, vs):
    links, rows = brute_links(vs), {r.vec_id: r for r in neighbours.link(spark.createDataFrame(vs, "vec_id long, embedding array<double>")).collect()}
    comp, n = brute_components([i for i, _ in vs], links), defaultdict(int)
    for a, _ in links:
        n[a] += 1
    assert {i: (r.n_links, r.component_id) for i, r in rows.items()} == {i: (n[i], comp[i]) for i in comp}


def around(rng, v, n, cos):
    """n vectors at about this cosine to v."""
    e = rng.normal(size=(n, len(v)))
    e -= (e @ v)[:, None] * v
    return cos * v + np.sqrt(1 - cos * cos) * e / np.linalg.norm(e, axis=1, keepdims=True)


def unit(rng, d):
    v = rng.normal(size=d)
    return v / np.linalg.norm(v)


def test_tight_groups_that_link(spark):
    """All places of every list go to a node's own group; the groups link nevertheless, some in pairs and some in threes."""
    rng, vs = np.random.default_rng(5), []
    for g in range(4):
        centre = unit(rng, 32)
        for c in [centre, *around(rng, centre, 1 + g % 2, 0.97)]:
            vs += [(len(vs) + i, x.tolist()) for i, x in enumerate(around(rng, c, 14, 0.9995))]
    vs += [(len(vs) + i, unit(rng, 32).tolist()) for i in range(200)]
    check_links(spark, vs)


def test_a_large_group_does_not_outvote_pairs(spark, monkeypatch):
    """With one projection a try, half of the pairs are lost at first."""
    monkeypatch.setattr(neighbours, "TABLES", 1)
    monkeypatch.setattr(neighbours, "ROUNDS", 0)
    rng = np.random.default_rng(6)
    vs = [(i, x.tolist()) for i, x in enumerate(around(rng, unit(rng, 32), 300, 0.995))]
    for _ in range(250):
        v = unit(rng, 32)
        vs += [(len(vs), v.tolist()), (len(vs) + 1, around(rng, v, 1, 0.955)[0].tolist())]
    check_links(spark, vs)
