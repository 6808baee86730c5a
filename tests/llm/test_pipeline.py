"""The pipeline's stages against what each operator says, on a small table."""

import re
from collections import Counter

import corpus_pipeline
from meetpoint.llm import mixing, pieces, pii, quality
from tests.llm.test_corpus_small import ODD, brute_spans, docs_of
from tests.llm.test_jaccard import brute


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    at = docs
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        before = at.collect()
        at = corpus_pipeline.cut(stage(spark, at, sf), f"test-{k}")
        after = at.collect()
        assert at.columns == docs.columns
        if name == "quality":
            good = {r.doc_id for r in quality.classify(docs, labels).collect() if r.predicted}
            assert {r.doc_id for r in after} == good
            clean = {r.doc_id for r in labels.collect() if r.quality == 1}
            assert len(clean & good) > 0.95 * len(clean)
        if name == "near_duplicates":
            _, comp = brute([(r.doc_id, r.text) for r in before])
            assert sorted(r.doc_id for r in after) == sorted(set(comp.values()))
        if name == "personal_data":
            assert [r.doc_id for r in sorted(after)] == [r.doc_id for r in sorted(before)]
            assert not any(brute_spans(r.text) for r in after)
            old = {r.doc_id: r.text for r in before}
            assert all(r.text == old[r.doc_id] for r in after if not brute_spans(old[r.doc_id]))
        if name == "mixing":
            taken = {r.doc_id: r.taken // max(1, r.size) for r in mixing.mix(corpus_pipeline.cut(spark.createDataFrame(before, docs.schema), "again")).collect()}
            assert Counter(r.doc_id for r in after) == Counter({i: n for i, n in taken.items() if n})
    out = corpus_pipeline.STAGES[-1][1](spark, at, sf).collect()
    e = pieces.Encoder(pieces.default_model(), "viterbi")
    assert len(out) == at.count() and all(r.exact and r.n_tokens == len(r.ids) for r in out)
    text = {r.doc_id: r.text for r in at.collect()}
    assert all(e.decode(r.ids).decode() == text[r.doc_id] for r in out)


def test_odd_rows(spark):
    d = docs_of(spark, ODD, {3: None})
    twice = d.unionByName(d)
    assert mixing.copied(twice).columns == d.columns
    n = Counter(r.doc_id for r in mixing.copied(twice).collect())
    assert all(n[i] <= 4 for i in n) and set(n) <= set(range(len(ODD)))
    clean = {r.doc_id: r.text for r in pii.sanitise(d).collect()}
    assert len(clean) == len(ODD) and clean[0] is None and clean[4] == ODD[4] and not re.search("@[a-z]+[.]com", clean[11])
    assert pii.sanitise(d.limit(0)).count() == 0 and mixing.copied(d.limit(0)).count() == 0


def test_pieces_are_written_in_small_batches(spark):
    """The last stage has run, under the batches of cut(), when its table is returned: only a scan is left."""
    name, stage = corpus_pipeline.STAGES[-1]
    out = stage(spark, docs_of(spark, ODD), "")
    assert name == "pieces" and out.count() == len(ODD)
    assert "MapInArrow" not in out._jdf.queryExecution().executedPlan().toString()
