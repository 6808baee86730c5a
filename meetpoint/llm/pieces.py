"""SentencePiece encoding and decoding by batched Viterbi in numpy.

A text is words, each the spaces before it and what follows; no piece goes across words, so each distinct word is encoded
once a worker.  New words of one length advance together: rolling hashes of all their substrings of a length probe the
sorted hashes of the vocabulary, and at each end position the maximum over piece lengths gives score and backpointer.
Scores add up in doubles.  Of equal totals the longest last piece wins.  A character without a piece becomes bytes.

algorithm='viterbi' maximises the total score, as the library does with a model of type unigram; 'merge' joins the best
pair of neighbours until none is left, as it does with a model of type BPE, by the same probes.  The ids differ; either
decodes to the text.

Defined cases: a null text is empty and has no ids; U+2581, which stands for a space in the vocabulary, decodes as a
space; rows that repeat give their row each; an empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import sys
import zlib
from array import array
from collections import defaultdict
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from meetpoint.llm.common import alone, keeps, table, text_bytes

if sys.byteorder != "little":
    raise ImportError("ids are kept as little-endian")

SPACE = "▁"
WORD = re.compile(r" +[^ \n]*|\n|[^ \n]+")
UNKNOWN_PENALTY = 10.0
#: Bytes of known words and their ids in each of the two generations of a worker, and code points of a word that is kept.
KNOWN_BYTES, KEPT = 24 << 20, 200
#: What Python needs for an entry besides its letters and ids.
ENTRY = 200
#: Words longer than this are joined by a heap, one at a time.
LONG = 48
_P = np.uint64(0x9E3779B97F4A7C15)


def default_model() -> str:
    from meetpoint import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class Vocabulary:
    def __init__(self, path: str):
        from sentencepiece import sentencepiece_model_pb2 as proto

        m = proto.ModelProto()
        with open(path, "rb") as f:
            m.ParseFromString(f.read())
        if m.normalizer_spec.precompiled_charsmap or m.normalizer_spec.remove_extra_whitespaces:
            raise ValueError("only models with the identity normaliser are read")
        self.prefix = m.normalizer_spec.add_dummy_prefix
        kinds = m.SentencePiece
        normal = [(i, p.piece, p.score) for i, p in enumerate(m.pieces) if p.type in (kinds.NORMAL, kinds.USER_DEFINED)]
        if any(SPACE in p.lstrip(SPACE) or ("\n" in p and p != "\n") for _, p, _ in normal):
            raise ValueError("a piece goes across words")
        self.bytes_ = [0] * 256
        for i, p in enumerate(m.pieces):
            if p.type == kinds.BYTE:
                self.bytes_[int(p.piece[3:-1], 16)] = i
        self.longest = max(len(p) for _, p, _ in normal)
        with np.errstate(over="ignore"):
            keys = np.array([_hash(p) for _, p, _ in normal], np.uint64)
        order = np.argsort(keys)
        self.keys, self.ids = keys[order], np.array([i for i, _, _ in normal], np.int32)[order]
        self.scores = np.array([s for _, _, s in normal])[order]
        if (self.keys[1:] == self.keys[:-1]).any():
            raise ValueError("two pieces have one hash")
        self.unknown = self.scores.min() - UNKNOWN_PENALTY
        self.text = [bytes([int(p.piece[3:-1], 16)]) if p.type == kinds.BYTE else b"" if p.type == kinds.CONTROL else p.piece.replace(SPACE, " ").encode() for p in m.pieces]

    def probe(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place, found) of hashes in the sorted keys."""
        at = np.searchsorted(self.keys, h)
        at[at == len(self.keys)] = 0
        return at, self.keys[at] == h

    def fallback(self, char: str) -> list[int]:
        return [self.bytes_[b] for b in char.encode()]


def _hash(s: str) -> np.uint64:
    h = np.uint64(0)
    for c in s:
        h = h * _P + np.uint64(ord(c) + 1)
    return h


def _codes(words: list[str]) -> np.ndarray:
    return np.frombuffer("".join(words).encode("utf-32-le"), "<u4").reshape(len(words), -1).astype(np.uint64) + np.uint64(1)


def viterbi(v: Vocabulary, words: list[str]) -> list[list[int]]:
    """ids of words of one length."""
    c = _codes(words)
    m, n = c.shape
    best, step, piece = np.full((m, n + 1), -np.inf), np.zeros((m, n + 1), np.int32), np.full((m, n + 1), -1, np.int32)
    best[:, 0] = 0
    score, ids = {}, {}
    h = np.zeros((m, n + 1), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(1, min(v.longest, n) + 1):
            h = h[:, : n - k + 1] * _P + c[:, k - 1 :]
            at, found = v.probe(h)
            score[k] = np.where(found, v.scores[at], -np.inf)
            if k == 1:
                score[k][~found] = v.unknown
            ids[k] = np.where(found, v.ids[at], -1)
    for j in range(1, n + 1):
        for k in range(min(v.longest, j), 0, -1):  # the earliest start first: it stays where totals are equal
            total = best[:, j - k] + score[k][:, j - k]
            better = total > best[:, j]
            if better.any():
                best[better, j] = total[better]
                step[better, j] = k
                piece[better, j] = ids[k][better, j - k]
    out: list[list[int]] = [[] for _ in words]
    at, rows = np.full(m, n), np.arange(m)
    trail = []
    while (at > 0).any():
        k = np.where(at > 0, step[rows, at], 0)
        trail.append((np.where(at > 0, piece[rows, at], -2), at - k))
        at = at - k
    for p, start in reversed(trail):
        for i in np.flatnonzero(p >= -1):
            out[i] += [int(p[i])] if p[i] >= 0 else v.fallback(words[i][start[i]])
    return out


def merged(v: Vocabulary, words: list[str]) -> list[list[int]]:
    """ids of words of one length, by joining the best pair of neighbours again and again."""
    c = _codes(words)
    m, n = c.shape
    if n > LONG:
        return [_merged_long(v, w) for w in words]
    with np.errstate(over="ignore"):
        power = np.concatenate([[np.uint64(1)], np.cumprod(np.full(n, _P, np.uint64))])
        h, size = c.copy(), np.ones((m, n), np.int64)  # of the symbol that starts here; size 0: none does
        live = np.arange(m)
        while len(live) and n > 1:
            s, hh = size[live], h[live]
            # the next symbol's start, by position
            nxt = np.minimum(np.arange(n) + s, n)
            has = (s > 0) & (nxt < n)
            to = np.minimum(nxt, n - 1)
            joined = hh * power[np.take_along_axis(s, to, 1)] + np.take_along_axis(hh, to, 1)
            at, found = v.probe(joined)
            score = np.where(found & has, v.scores[at], -np.inf)
            i = score.argmax(axis=1)  # the leftmost of the best
            r = np.arange(len(live))
            go = score[r, i] > -np.inf
            r, i = r[go], i[go]
            j = to[r, i]
            rows = live[go]
            h[rows, i] = joined[r, i]
            size[rows, i] += size[rows, j]
            size[rows, j] = 0
            live = rows
        at, found = v.probe(h)
    out = []
    for i, w in enumerate(words):
        got: list[int] = []
        for k in np.flatnonzero(size[i] > 0):
            if found[i, k]:
                got.append(int(v.ids[at[i, k]]))
            else:
                got += v.fallback(w[k : k + size[i, k]])
        out.append(got)
    return out


def _merged_long(v: Vocabulary, word: str) -> list[int]:
    known = v.__dict__.setdefault("by_text", {})
    if not known:
        known.update({p.decode(): (s, i) for p, s, i in ((v.text[i], s, int(i)) for i, s in zip(v.ids, v.scores, strict=True))})
    sym, before, after = list(word.replace(SPACE, " ")), list(range(-1, len(word) - 1)), [*range(1, len(word)), -1]
    heap: list[tuple[float, int, int, str]] = []

    def offer(a: int, b: int) -> None:
        if a >= 0 and b >= 0 and (got := known.get(sym[a] + sym[b])):
            heapq.heappush(heap, (-got[0], a, b, sym[a] + sym[b]))

    for k in range(len(sym) - 1):
        offer(k, k + 1)
    while heap:
        _, a, b, both = heapq.heappop(heap)
        if sym[a] + sym[b] != both or not sym[a] or not sym[b] or after[a] != b:
            continue
        sym[a], sym[b], after[a] = both, "", after[b]
        if after[b] >= 0:
            before[after[b]] = a
        offer(before[a], a)
        offer(a, after[a])
    out: list[int] = []
    for s in sym:
        if s:
            out += [known[s][1]] if s in known else [x for ch in s for x in v.fallback(ch)]
    return out


class Encoder:
    """text -> ids as bytes of int32; known words in two generations."""

    def __init__(self, path: str, algorithm: str):
        self.v, self.how = Vocabulary(path), {"viterbi": viterbi, "merge": merged}[algorithm]
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.size = 0

    def _keep(self, word: str, ids: bytes) -> None:
        self.young[word] = ids
        self.size += ENTRY + len(word) + len(ids)

    def learn(self, words: set[str]) -> dict[str, bytes]:
        """Learns words; returns those that are too long to be kept."""
        by, long = defaultdict(list), {}
        for w in words:
            if w in self.old:
                self._keep(w, self.old[w])
            else:
                by[len(w)].append(w)
        for n, own in by.items():
            size = max(1, 400_000 // (n * self.v.longest))
            for i in range(0, len(own), size):
                part = own[i : i + size]
                for w, ids in zip(part, self.how(self.v, [w.replace(" ", SPACE) for w in part]), strict=True):
                    raw = array("i", ids).tobytes()
                    if n > KEPT:
                        long[w] = raw
                    else:
                        self._keep(w, raw)
        return long

    def encode(self, texts: list[str]) -> list[bytes]:
        if self.size > KNOWN_BYTES:
            self.old, self.young, self.size = self.young, {}, 0
        lead = " " if self.v.prefix else ""
        split = [WORD.findall(lead + t.replace(SPACE, " ")) if t else [] for t in texts]
        new = set().union(*split).difference(self.young)
        long = self.learn(new) if new else {}
        if long:
            return [b"".join([long.get(w) or self.young[w] for w in s]) for s in split]
        get = self.young
        return [b"".join([get[w] for w in s]) for s in split]

    def decode(self, ids) -> bytes:
        raw = b"".join(map(self.v.text.__getitem__, ids))
        return raw[1:] if self.v.prefix and raw[:1] == b" " else raw


@lru_cache(4)
def encoder(path: str, algorithm: str) -> Encoder:
    return Encoder(path, algorithm)


keeps("pieces", encoder.cache_clear)


def _ready(path: str, algorithm: str) -> Encoder:
    """A task's encoder, in a worker that holds nothing of other operators."""
    alone("pieces")
    return encoder(path, algorithm)


def _slices(b, text: str):
    """(from, to, texts) of a batch, half a million code points or one text at a time."""
    at, n, column = 0, b.num_rows, b.column(text)
    while at < n:
        texts, size, to = [], 0, at
        while to < n and (size < 1 << 19 or not texts):
            texts.append(column[to].as_py().decode("utf-8", "replace"))
            size += len(texts[-1])
            to += 1
        yield at, to, texts
        at = to


def _lists(raw: list[bytes]) -> pa.ListArray:
    offsets = np.concatenate([[0], np.cumsum([len(x) // 4 for x in raw])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(raw), np.int32)))


def encode(docs: DataFrame, keep: list[str], model: str | None = None, algorithm: str = "viterbi") -> DataFrame:
    """keep's columns and ids."""
    path = model or default_model()
    schema = docs.select(*keep).schema.add("ids", T.ArrayType(T.IntegerType()))

    def run(batches):
        e = _ready(path, algorithm)
        for b in batches:
            for at, to, texts in _slices(b, "__text"):
                yield pa.RecordBatch.from_arrays([*(b.column(c)[at:to] for c in keep), _lists(e.encode(texts))], [*keep, "ids"])

    return docs.select(*keep, text_bytes().alias("__text")).mapInArrow(run, schema)


def encode_and_check(docs: DataFrame, keep: list[str], model: str | None = None, algorithm: str = "viterbi", ids: bool = True) -> DataFrame:
    """keep's columns, ids (if asked for), n_tokens, ids_crc32, decoded_sha256 and exact, in one pass over the texts.

    ids_crc32 is of all ids as little-endian 32 bits; decoded_sha256 of what the ids decode to; exact: if that is the text.
    """
    path = model or default_model()
    schema = docs.select(*keep).schema
    if ids:
        schema = schema.add("ids", T.ArrayType(T.IntegerType()))
    schema = schema.add("n_tokens", "long").add("ids_crc32", "long").add("decoded_sha256", "string").add("exact", "boolean")

    def run(batches):
        e = _ready(path, algorithm)
        for b in batches:
            for at, to, texts in _slices(b, "__text"):
                raw = e.encode(texts)
                back = [e.decode(np.frombuffer(r, np.int32).tolist()).decode("utf-8", "replace").encode() for r in raw]
                same = [x == y.as_py() for x, y in zip(back, b.column("__text")[at:to], strict=True)]
                found = [pa.array([len(r) // 4 for r in raw], pa.int64()), pa.array([zlib.crc32(r) for r in raw], pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in back], pa.string()), pa.array(same, pa.bool_())]
                yield pa.RecordBatch.from_arrays([*(b.column(c)[at:to] for c in keep), *([_lists(raw)] if ids else []), *found], schema.names)

    return docs.select(*keep, text_bytes().alias("__text")).mapInArrow(run, schema)


def decode(rows: DataFrame, keep: list[str], model: str | None = None) -> DataFrame:
    """keep's columns and text, from ids."""
    path = model or default_model()
    schema = rows.select(*keep).schema.add("text", "string")

    def run(batches):
        e = _ready(path, "viterbi")
        for b in batches:
            ids = b.column("ids")
            at, flat = ids.offsets.to_numpy(), np.asarray(ids.values)
            text = [e.decode(flat[i:j].tolist()).decode("utf-8", "replace") for i, j in zip(at[:-1], at[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in keep), pa.array(text, pa.string())], [*keep, "text"])

    return rows.select(*dict.fromkeys([*keep, "ids"])).mapInArrow(run, schema)


def op9(spark, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_crc32, decoded_sha256, exact); exact is false for a text with U+2581."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return encode_and_check(docs, ["doc_id"], ids=False)
