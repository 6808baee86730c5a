"""The metric-space join against brute force."""

import re

import numpy as np
import pytest

from meetpoint.llm import jaccard
from tests.llm.test_neighbours import brute_components


def brute_sets(text):
    w = [re.sub("[A-Z]", lambda m: chr(ord(m[0]) + 32), x) for x in re.findall(r"[^\x20\x09-\x0D]+", text or "")]
    if not w:
        return set()
    return {tuple(w)} if len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def brute(texts):
    """texts: list of (doc_id, text)."""
    sets, where, links = [(i, brute_sets(t)) for i, t in texts], {}, []
    for k, (_, s) in enumerate(sets):
        for x in s:
            where.setdefault(x, []).append(k)
    both = {}
    for ks in where.values():
        for p in range(len(ks)):
            for q in range(p):
                both[ks[p], ks[q]] = both.get((ks[p], ks[q]), 0) + 1
    for (p, q), n in both.items():
        if 100 * n >= 75 * (len(sets[p][1]) + len(sets[q][1]) - n):
            links.append((sets[p][0], sets[q][0]))
    return {i: len(s) for i, s in sets}, brute_components({i for i, _ in sets}, links)


def same(spark, texts):
    d = spark.createDataFrame([(i, t, 1, 2, "z") for i, t in texts], "doc_id long, text string, n long, token long, region string")
    rows = jaccard.join(d).collect()
    n, comp = brute(texts)
    assert len(rows) == len(texts)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in rows} == {i: (n[i], comp[i]) for i, _ in texts}


def test_odd(spark):
    same(spark, [(5, None), (6, ""), (7, " \n"), (8, "a b"), (9, "A  B"), (10, "a b c d e"), (11, "a b c d e f"), (12, "É b c d e"), (13, "é b c d e"), (14, "x " * 5000), (15, "x " * 9)])
    same(spark, [])


@pytest.mark.parametrize("seed", [1, 2])
def test_graded_copies(spark, seed):
    """Families whose members drift apart, so that links cross regions, with passages that many share."""
    rng = np.random.default_rng(seed)
    word = lambda: "w" + str(rng.integers(0, 30_000))
    passage, texts = [word() for _ in range(40)], []
    for _ in range(12):
        base = [word() for _ in range(int(rng.integers(20, 160)))]
        for k in range(int(rng.integers(1, 40))):
            t = list(base)
            for _ in range(int(rng.integers(0, 1 + len(t) // 14))):
                t[int(rng.integers(0, len(t)))] = word()
            if rng.random() < 0.3:
                t += passage[: int(rng.integers(5, 40))]
            texts.append((len(texts) * 3 + 1, " ".join(t)))
            if k % 5 == 0:
                base = t
    for _ in range(60):
        texts.append((len(texts) * 3 + 1, " ".join([*passage, *[word() for _ in range(int(rng.integers(1, 90)))]])))
    rng.shuffle(texts)
    same(spark, [(int(i), t) for i, t in texts])


def test_regions_divide(spark, monkeypatch):
    """A region with many loose points: tight clusters far from one another and from their pivot, with chains between them."""
    monkeypatch.setattr(jaccard, "BLOCK", 6)
    monkeypatch.setattr(jaccard, "PACKED", 500)
    monkeypatch.setattr(jaccard, "BUCKET", 50)
    monkeypatch.setattr(jaccard, "BROADCAST_ROWS", 3)
    rng = np.random.default_rng(7)
    word = lambda: "w" + str(rng.integers(0, 30_000))
    base, texts = [word() for _ in range(120)], []
    for _ in range(6):
        head = list(base)
        for at in rng.choice(120, 7, replace=False):
            head[at] = word()
        for k in range(9):
            t = list(head)
            for at in rng.choice(120, k % 4, replace=False):
                t[at] = word()
            texts.append((len(texts) * 7 % 997, " ".join(t)))
    texts += [(5000 + k, " ".join(base[k:] + [word()])) for k in range(12)]
    same(spark, texts)


def test_several_texts_of_an_id(spark):
    """A doc_id has the links of all its texts; repeated rows and rows without an id too."""
    a, b, c = ([f"{p}{i}" for i in range(40)] for p in "abc")
    near = lambda w, k: " ".join([*w[:-k], *[f"z{k}{i}" for i in range(k)]])
    rows = [(9, " ".join(a)), (9, " ".join(b)), (4, near(a, 1)), (7, near(a, 2)), (6, near(b, 1)), (3, " ".join(c)), (3, " ".join(c)), (None, " ".join(a)), (8, near(c, 3)), (12, near(b, 2))]
    got = {(r.doc_id, r.component_id) for r in jaccard.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(9, 4), (4, 4), (7, 4), (6, 4), (12, 4), (3, 3), (8, 3), (None, None)}


def test_whole_table(spark, sf):
    same(spark, [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()])


def test_keep_one(spark):
    d = spark.createDataFrame([(3, "a b c d e f g", "q"), (2, "a b c d e f g", "r"), (9, None, "s"), (9, None, "s")], "doc_id long, text string, source string")
    assert sorted(tuple(r)[::2] for r in jaccard.keep_one(d).collect()) == [(2, "r"), (9, "s"), (9, "s")]
