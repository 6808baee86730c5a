"""A quality classifier of supervised subword embeddings.

A document is the mean of the vectors of its words and of their character 3- to 5-grams, all hashed into BUCKETS rows
of one table that is learned with a softmax layer by stochastic gradient descent in numpy, on a bounded sample of
labelled rows (TRAIN_ROWS and TRAIN_CELLS, whole texts); one task learns, and only its numbers (2 MB) come to the driver.  A mean followed by a linear layer is linear, so scoring needs a number per
bucket only: words that a worker has met cost it one look-up.

Defined cases: a null or empty text has no features and gets the score of the bias; a null doc_id is not held out;
without labels of both classes every score is 0.5; repeated rows score alike; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meetpoint.llm.common import alone, frugal, table, text_bytes

BUCKETS = 1 << 18
DIM = 8
NGRAMS = (3, 4, 5)
#: Labelled rows that are learned from, at most; those of the smallest hash. Together they have so many features at most
#: (320 MB in the one task that learns): rows beyond that are not learned from.
TRAIN_ROWS = 6000
TRAIN_CELLS = 40_000_000
EPOCHS = 8
ACCEPT = 0.7
KNOWN = 500_000
_MIX = np.uint64(0x9E3779B97F4A7C15)


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 4 == 2


def features(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all words' features, and how many each word has: itself and the n-grams of <word>."""
    buf = np.frombuffer(b"<" + b"><".join(words) + b">", np.uint8).astype(np.uint64)
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    ends = np.cumsum(sizes)
    left = np.repeat(ends, sizes) - np.arange(len(buf))  # bytes from here to the word's end
    with np.errstate(over="ignore"):
        rows, where = [], []
        h = buf + np.uint64(1)
        for n in range(2, max(NGRAMS) + 1):
            h = h[:-1] * _MIX + buf[n - 1 :] + np.uint64(1)
            if n in NGRAMS:
                at = np.flatnonzero(left[: len(h)] >= n)
                rows.append(h[at])
                where.append(at)
        whole = (buf + np.uint64(7)) * (np.arange(len(buf), dtype=np.uint64) - np.repeat(ends - sizes, sizes).astype(np.uint64) + np.uint64(1)) * _MIX
        whole ^= whole >> np.uint64(29)
        rows.append(np.add.reduceat(whole * np.uint64(0xBF58476D1CE4E5B9), ends - sizes))
        where.append(ends - sizes)
        x, at = np.concatenate(rows), np.concatenate(where)
        x ^= x >> np.uint64(32)
        x = (x * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(64 - int(BUCKETS).bit_length() + 1)
    owner = np.repeat(np.arange(len(words)), sizes)[at]
    order = np.argsort(owner, kind="stable")
    return x[order].astype(np.int64), np.bincount(owner, minlength=len(words))


def bag(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """A text's distinct buckets and their shares. Each distinct word is cut once, however often the text has it."""
    words = Counter(text.split())
    if not words:
        return np.zeros(0, "<i4"), np.zeros(0, "<f4")
    x, n = features(list(words))
    u, at = np.unique(x, return_inverse=True)
    times = np.repeat(np.fromiter(words.values(), np.int64, len(words)), n)
    return u.astype("<i4"), (np.bincount(at.ravel(), times) / times.sum()).astype("<f4")


def _descent(epochs: int, seed: int):
    """One task's rows (label, text), in a lasting order -> the numbers learned from them, as one row."""

    def learned(batches) -> bytes:
        y, idx, share, cells = [], [], [], 0
        for b in batches:
            for label, text in zip(b.column("label").to_pylist(), b.column("text"), strict=True):
                if cells > TRAIN_CELLS:
                    break  # not this row, and none after it
                u, w = bag(text.as_py())
                cells += len(u)
                if cells <= TRAIN_CELLS:
                    y.append(label)
                    idx.append(u)
                    share.append(w)
        return _learned(np.array(y, np.int64), idx, share, epochs, seed).tobytes()

    def run(batches):
        alone()
        numbers = learned(batches)
        alone()  # what was learned from goes before the worker waits for its next task
        yield pa.RecordBatch.from_arrays([pa.array([numbers], pa.binary())], ["numbers"])

    return run


def _learned(y: np.ndarray, idx: list[np.ndarray], share: list[np.ndarray], epochs: int, seed: int) -> np.ndarray:
    out = np.zeros(BUCKETS + 1)
    if len(set(y.tolist())) < 2:
        return out
    weight = len(y) / (2.0 * np.bincount(y, minlength=2))
    rng = np.random.default_rng(seed)
    emb = rng.uniform(-1 / DIM, 1 / DIM, (BUCKETS, DIM)).astype(np.float32)
    soft, bias = rng.normal(0, 0.1, (DIM, 2)), np.zeros(2)
    steps, total = 0, epochs * len(y)
    for _ in range(epochs):
        for i in rng.permutation(len(y)):
            rate = 0.5 * (1 - steps / total)
            steps += 1
            ids, w = idx[i], share[i]
            rows_ = emb[ids]
            x = w @ rows_
            z = x @ soft + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[i]] -= 1
            p *= weight[y[i]]
            back = soft @ p
            soft -= rate * np.outer(x, p)
            bias -= rate * p
            emb[ids] = rows_ - (rate * 50 * w)[:, None] * back.astype(np.float32)  # shares are small: a step that moves the mean
    diff = soft[:, 1] - soft[:, 0]
    out[:-1], out[-1] = emb @ diff, bias[1] - bias[0]
    return out


def fit(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, epochs: int = EPOCHS, seed: int = 7) -> np.ndarray:
    """The number of each bucket, and the bias last. Learns from at most `rows` rows that aren't held out, in one task."""
    lab = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("label")).where(F.col("label").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    lab = lab.orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(rows)
    got = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_bytes().alias("text")).join(F.broadcast(lab), "doc_id").select("label", "doc_id", "text")
    # texts are sent to that task, not their bags, which are many times as long
    one = got.repartition(1).sortWithinPartitions(F.xxhash64("doc_id"), "doc_id", "label", F.xxhash64("text")).mapInArrow(_descent(epochs, seed), "numbers binary")
    with frugal(docs.sparkSession, 200):
        found = one.collect()
    return np.frombuffer(found[0]["numbers"], np.float64) if found else np.zeros(BUCKETS + 1)


class _Known:
    """Sums of the buckets' numbers and counts of features of the words met so far."""

    def __init__(self, numbers: np.ndarray):
        self.numbers, self.at = numbers, {}
        self.sums, self.counts, self.used = np.zeros(KNOWN), np.zeros(KNOWN, np.int64), 0

    def learn(self, new: list[bytes]) -> None:
        x, n = features(new)
        ends = np.cumsum(n)
        if self.used + len(new) > len(self.sums):
            self.sums, self.counts = (np.concatenate([a, np.zeros(max(len(new), len(a)), a.dtype)]) for a in (self.sums, self.counts))
        self.sums[self.used : self.used + len(new)] = np.add.reduceat(self.numbers[x], ends - n)
        self.counts[self.used : self.used + len(new)] = n
        self.at.update(zip(new, range(self.used, self.used + len(new)), strict=True))
        self.used += len(new)

    def score(self, texts: list[bytes]) -> list[float]:
        if self.used > KNOWN:
            self.at, self.used = {}, 0
        split = [t.split() for t in texts]
        new = sorted(set().union(*split).difference(self.at)) if split else []
        for i in range(0, len(new), 20_000):
            self.learn(new[i : i + 20_000])
        out = []
        for words in split:
            i = np.fromiter(map(self.at.__getitem__, words), np.int64, len(words))
            z = self.numbers[-1] + (self.sums[i].sum() / self.counts[i].sum() if len(i) else 0.0)
            out.append(float(1 / (1 + np.exp(-np.clip(z, -60, 60)))))
        return out


def score(docs: DataFrame, numbers: np.ndarray, keep: list[str]) -> DataFrame:
    """keep's columns and score."""
    sent = docs.sparkSession.sparkContext.broadcast(numbers)
    kept = docs.select(*keep, text_bytes().alias("__text"))
    schema = docs.select(*keep).schema.add("score", "double")

    def run(batches):
        alone()
        known = _Known(sent.value)
        for b in batches:
            got: list[float] = []
            part: list[bytes] = []
            for x in b.column("__text"):
                part.append(x.as_py())
                if len(part) >= 500:
                    got += known.score(part)
                    part = []
            got += known.score(part)
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in keep), pa.array(got, pa.float64())], [*keep, "score"])

    return kept.mapInArrow(run, schema)


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    got = score(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), fit(docs, labels), ["doc_id"])
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= ACCEPT).cast("int").alias("predicted"))


def op2(spark, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
