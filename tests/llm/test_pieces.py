"""Batched Viterbi and merging against the library and a plain search."""

import hashlib
import random
import zlib

import numpy as np
import sentencepiece
from pyspark.sql import functions as F
from sentencepiece import sentencepiece_model_pb2 as proto

from meetpoint.llm import pieces
from tests.llm.test_corpus_small import ODD, docs_of


def library(kind, path=None):
    """The library over the same pieces. For type 1, scores far below the others are raised first: it adds them in floats."""
    m = proto.ModelProto()
    m.ParseFromString(open(pieces.default_model(), "rb").read())
    m.trainer_spec.model_type = kind
    if path:
        for i, p in enumerate(m.pieces):
            p.score = max(p.score, -40000.0 - i)
        path.write_bytes(m.SerializeToString())
    return sentencepiece.SentencePieceProcessor(model_proto=m.SerializeToString())


def ids(raw):
    return np.frombuffer(raw, np.int32).tolist()


def slow(v, text):
    """The best total by a plain search over a whole text, in exact arithmetic."""
    s = pieces.SPACE + text.replace(" ", pieces.SPACE)
    table = {v.text[i].decode().replace(" ", pieces.SPACE): (float(x), int(i)) for i, x in zip(v.ids, v.scores, strict=True)}
    best = [(0.0, [])] + [None] * len(s)
    for j in range(1, len(s) + 1):
        for i in range(max(0, j - v.longest), j):
            p = table.get(s[i:j])
            if p is None and j - i == 1:
                p = (float(v.unknown), None)
            if p and (best[j] is None or best[i][0] + p[0] > best[j][0]):
                best[j] = (best[i][0] + p[0], best[i][1] + ([p[1]] if p[1] is not None else v.fallback(s[i])))
    return best[-1][1]


def samples(spark, sf):
    texts = [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").limit(40).collect()]
    return [w for t in texts for w in [" ".join(t.split()[k : k + 12]) for k in range(0, 200, 12)] if w]


def test_viterbi(spark, sf, tmp_path):
    lib = library(1, tmp_path / "m")
    e, near = pieces.Encoder(pieces.default_model(), "viterbi"), pieces.Encoder(str(tmp_path / "m"), "viterbi")
    for t in samples(spark, sf):
        assert ids(e.encode([t])[0]) == slow(e.v, t)
        assert ids(near.encode([t])[0]) == lib.encode(t)
    rng = random.Random(1)
    for _ in range(300):
        t = "".join(rng.choice("ab  theé😀\n1x") for _ in range(rng.randint(1, 20)))
        assert ids(e.encode([t])[0]) == slow(e.v, t), t


def test_merge(spark, sf):
    e, lib = pieces.Encoder(pieces.default_model(), "merge"), library(2)
    for t in [*samples(spark, sf), "x" * 200, "the" * 100 + " a"]:
        assert ids(e.encode([t])[0]) == lib.encode(t), t
    rng = random.Random(2)
    for _ in range(500):
        t = "".join(rng.choice("ab theé😀\n1x") for _ in range(rng.randint(1, 30)))
        assert ids(e.encode([t])[0]) == lib.encode(t), t


def test_round_trip(spark):
    d = docs_of(spark, ODD)
    for how in ("viterbi", "merge"):
        rows = pieces.decode(pieces.encode(d, ["doc_id"], algorithm=how), ["doc_id", "ids"]).collect()
        assert {r.doc_id: r.text for r in rows} == {i: t or "" for i, t in enumerate(ODD)}
        assert rows[0].ids == []
    assert pieces.encode(d.limit(0), ["doc_id"]).count() == 0


def test_encode_and_check(spark, monkeypatch):
    """One pass gives what encoding, decoding and digests apart do; null ids, repeated rows and U+2581 included."""
    monkeypatch.setattr(pieces, "KNOWN_BYTES", 2000)
    texts = [*ODD, *ODD, "a\u2581b", "y" * 300]
    d = docs_of(spark, texts).withColumn("doc_id", F.when(F.col("doc_id") != 3, F.col("doc_id")))
    apart = {(r.doc_id, r.text): r for r in pieces.encode(d, ["doc_id", "text"]).collect()}
    for r in pieces.encode_and_check(d, ["doc_id", "text"]).collect():
        assert r.ids == apart[r.doc_id, r.text].ids and r.n_tokens == len(r.ids)
        assert r.ids_crc32 == zlib.crc32(np.array(r.ids, "<i4").tobytes())
        back = (r.text or "").replace("\u2581", " ")
        assert r.decoded_sha256 == hashlib.sha256(back.encode()).hexdigest() and r.exact == (back == (r.text or ""))
    assert pieces.encode_and_check(d.limit(0), ["doc_id"], ids=False).count() == 0


def test_other_operators_tasks_find_the_worker_empty():
    """A worker that has encoded is used again for the quality of texts: the words known there go first."""
    from meetpoint.llm import quality

    first = pieces.encoder(pieces.default_model(), "viterbi")
    first.encode(["some words that are kept"])
    assert first.young and pieces.encoder(pieces.default_model(), "viterbi") is first
    assert list(quality._bags(iter(()))) == []
    assert pieces.encoder.cache_info().currsize == 0


def test_encoding_tasks_find_the_worker_empty():
    """A worker that has cut texts into shingles is used again for their pieces: the words known there go, the encoder stays."""
    from meetpoint.llm import jaccard

    first = pieces.encoder(pieces.default_model(), "viterbi")
    jaccard.shingles(b"some words that are kept in the worker")
    assert jaccard._words and pieces._ready(pieces.default_model(), "viterbi") is first
    assert not jaccard._words
    assert list(jaccard._points(5)(iter(()))) == []
    assert pieces.encoder.cache_info().currsize == 0
