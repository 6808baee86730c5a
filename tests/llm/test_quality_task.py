"""What the task that learns quality is sent, and the bags it makes of it."""

import numpy as np

from meetpoint.llm import quality
from meetpoint.llm.common import BATCH


def test_texts_are_sent_not_bags(spark, sf, monkeypatch):
    seen, kind = [], type(spark.range(0))
    real, collect = kind.mapInArrow, kind.collect
    monkeypatch.setattr(kind, "mapInArrow", lambda self, f, schema, *a, **b: seen.append(self.columns) or real(self, f, schema, *a, **b))
    monkeypatch.setattr(kind, "collect", lambda self: seen.append(int(spark.conf.get(BATCH))) or collect(self))
    got = quality.fit(*(spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels")))
    assert got.any() and seen == [["label", "doc_id", "text"], 200]


def test_bags():
    for text in (b"", b"one", b"a b a  c\n\xc3\xa9 a b", b"word " * 1000 + b"other"):
        x = quality.features(text.split())[0] if text.split() else np.zeros(0, np.int64)
        u, n = np.unique(x, return_counts=True)
        at, share = quality.bag(text)
        assert at.tolist() == u.tolist() and share.tolist() == (n / max(1, len(x))).astype("<f4").tolist()
