"""Token ids as Parquet list columns.

Documents are dealt by ranges of doc_id, encoded, and written as (part, row, doc_id, n_tokens, ids): one range a file, rows
in ascending doc_id, ids dictionary-coded (a vocabulary fits a dictionary page; 16 bits an id) or delta-coded, with
small pages and page indexes, so that a reader of some documents or of the counts alone skips the other pages.

Defined cases: a null or empty text has the end id only; repeated doc_ids keep a row each, in the order of their text's
hash; an empty table gives an empty one; other columns are ignored; a null doc_id sorts first.
"""

from __future__ import annotations

import re
import sys
import zlib
from array import array
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from meetpoint.llm.common import cut, scratch, frugal, table, text_bytes

END_ID = 0
#: The characters of the Unicode property White_Space, which the vocabulary's word pattern goes by.
WHITE = "".join(map(chr, [9, 10, 11, 12, 13, 32, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]))
#: Cut before a single white space between two other characters: there the word pattern ends a word, whatever stands around.
IRREGULAR = f"[{WHITE.replace(chr(10), '').replace(' ', '')}]|[ \n][ \n]|^[ \n]|[ \n]$|^$"
PIECE = re.compile(f"(?:^[{WHITE}]+|[{WHITE}])?[^{WHITE}]+(?:[{WHITE}]{{2,}}[^{WHITE}]+)*(?:[{WHITE}]+$)?|^[{WHITE}]+$")
#: Letters that every Unicode version has, and a word of them with marks after it; the word pattern parts it just so.
LETTERS = "[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u017f]+"
MARKED = f"^(?P<word>{LETTERS})(?P<marks>[.,;:!?%&$#*]+)$"
#: Known pieces in a worker, and bytes of text that are encoded at a time.
CACHE, SLICE = 500_000, 8 << 20


if sys.byteorder != "little":
    raise ImportError("ids are kept as little-endian")


def default_tokenizer() -> str:
    from meetpoint import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[int, int]:
    """The byte-level alphabet: printable Latin-1 bytes are themselves, the others are numbered from 256."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(own)]
    return {b: b for b in own} | {b: 256 + i for i, b in enumerate(rest)}


class _Pieces:
    """Stretches of text that start and end at word boundaries (lead, if any, not written out), and their ids.

    Both are Arrow arrays, of which a look-up makes no Python objects; past CACHE entries they start anew.
    """

    def __init__(self, tokenizer, lead: str, marks: _Pieces | None = None):
        self.marks = marks
        self.pre, self.model, self.lead, self.letters = tokenizer.pre_tokenizer.pre_tokenize_str, tokenizer.model.tokenize, lead, _byte_letters()
        self.clear()

    def clear(self) -> None:
        self.known, self.ids = pa.array([], pa.string()), pa.array([], pa.list_(pa.uint32()))

    def look(self, pieces: pa.StringArray) -> pa.ListArray:
        """ids of each of the pieces."""
        if len(self.known) > CACHE:
            self.clear()
        coded = pieces.dictionary_encode()
        return self._ids(coded.dictionary).take(coded.indices)

    def _ids(self, pieces: pa.StringArray) -> pa.ListArray:
        """ids of each of the pieces, none of which comes twice."""
        at = pc.fill_null(pc.index_in(pieces, value_set=self.known), -1).to_numpy().copy()
        missing = np.flatnonzero(at < 0)
        if len(missing):
            new = pieces.take(pa.array(missing))
            parts = pc.extract_regex(new, MARKED)
            marked = parts.is_valid().to_numpy(zero_copy_only=False)
            lone = new.filter(pa.array(~marked))
            at[missing[~marked]] = self._add(lone, self._spelt(lone))
            if marked.any():  # ids of the word, then of the marks after it
                both = parts.filter(pa.array(marked))
                words, marks = both.field("word").dictionary_encode(), both.field("marks").dictionary_encode()
                order = np.arange(2 * len(both)).reshape(2, -1).T.ravel()
                pairs = pa.concat_arrays([self._ids(words.dictionary).take(words.indices), (self.marks or self)._ids(marks.dictionary).take(marks.indices)]).take(pa.array(order))
                at[missing[marked]] = self._add(new.filter(pa.array(marked)), pa.ListArray.from_arrays(pa.array(pairs.offsets.to_numpy()[::2]), pairs.values))
        return self.ids.take(pa.array(at))

    def _add(self, pieces: pa.StringArray, ids: pa.ListArray) -> np.ndarray:
        """Makes pieces known; their places."""
        self.known, self.ids = pa.concat_arrays([self.known, pieces]), pa.concat_arrays([self.ids, ids])
        return np.arange(len(self.known) - len(pieces), len(self.known))

    def _spelt(self, pieces: pa.StringArray) -> pa.ListArray:
        """ids from the library; words of letters are put into the alphabet all at once."""
        plain = pc.match_substring_regex(pieces, f"^{LETTERS}$")
        text = "".join([f"\0{self.lead}{x}" for x in pieces.filter(plain).to_pylist()])
        spelt = iter(text.encode().decode("latin-1").translate(self.letters).split(chr(self.letters[0]))[1:])
        flat, ends, model = [], [0], self.model
        for x, letters in zip(pieces.to_pylist(), plain.to_pylist(), strict=True):
            for w in [next(spelt)] if letters else [w for w, _ in self.pre(x if x[:1] == "\n" else self.lead + x)]:
                flat += [t.id for t in model(w)]
            ends.append(len(flat))
        return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.uint32()))


@lru_cache(2)
def _encoder(path: str):
    """texts -> ids of each, 4 bytes an id. Words come from the library's own pre-tokeniser and model; known ones are kept.

    A text that holds an added token's content is encoded whole by the library.
    """
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    if t.normalizer is not None:
        raise ValueError("a vocabulary with a normaliser needs whole texts")
    bare = _Pieces(t, "")
    spaced = _Pieces(t, " ", bare)
    added = [a.content for a in t.get_added_tokens_decoder().values()]

    def regular(texts: pa.StringArray) -> tuple[np.ndarray, np.ndarray]:
        """ids of all texts in a row, and where each text's end: distinct words are looked up once, and dealt out by Arrow."""
        words = pc.split_pattern(pc.replace_substring(texts, "\n", " \n"), " ")
        coded = words.flatten().dictionary_encode()
        at, ends = coded.indices.to_numpy().copy(), words.offsets.to_numpy()
        ends = ends - ends[0]
        firsts = coded.dictionary.take(pa.array(at[ends[:-1]]))  # nothing stands before a text's first word
        at[ends[:-1]] = len(coded.dictionary) + np.arange(len(firsts))
        got = pa.concat_arrays([spaced.look(coded.dictionary), bare.look(firsts)]).take(pa.array(at))
        return got.values.to_numpy(), got.offsets.to_numpy()[ends[1:]]

    def encode(texts: list[str] | pa.Array) -> list[bytes]:
        texts = texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string())
        special = np.zeros(len(texts), bool)
        for a in added:
            special |= pc.match_substring(texts, a).to_numpy(zero_copy_only=False)
        odd = pc.match_substring_regex(texts, IRREGULAR).to_numpy(zero_copy_only=False)
        plain = np.flatnonzero(~special & ~odd)
        out: list[bytes] = [b""] * len(texts)
        if len(plain):
            flat, ends = regular(texts.take(pa.array(plain)) if len(plain) < len(texts) else texts)
            for i, x, y in zip(plain.tolist(), [0, *ends[:-1].tolist()], ends.tolist(), strict=True):
                out[i] = flat[x:y].tobytes()
        for i in np.flatnonzero(special).tolist():
            out[i] = array("I", t.encode(texts[i].as_py(), add_special_tokens=False).ids).tobytes()
        for i in np.flatnonzero(odd & ~special).tolist():
            if parts := PIECE.findall(texts[i].as_py()):
                out[i] = bare.look(pa.array(parts, pa.string())).flatten().to_numpy().tobytes()
        return out

    return encode


def _strings(column) -> pa.StringArray:
    try:
        return column.cast(pa.string())
    except pa.ArrowInvalid:
        return pa.array([x.as_py().decode("utf-8", "replace") for x in column], pa.string())


def _encode_batches(path: str):
    import os

    def run(batches):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        encode, end, row = _encoder(path), np.asarray([END_ID], "<u4").tobytes(), 0
        for b in batches:
            sizes = np.cumsum(pc.binary_length(b.column("text")).to_numpy().astype(np.int64))
            at = 0
            while at < b.num_rows:  # some MB of text at a time
                to = max(at + 1, int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + SLICE, "right")))
                raw = [x + end for x in encode(_strings(b.column("text")[at:to]))]
                offsets = np.concatenate([[0], np.cumsum([len(x) // 4 for x in raw])]).astype("int32")
                ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(raw), "<i4")))
                yield pa.RecordBatch.from_arrays([b.column("part")[at:to], pa.array(np.arange(row, row + to - at)), b.column("doc_id")[at:to], pa.array(np.diff(offsets).astype("int32")), ids], ["part", "row", "doc_id", "n_tokens", "ids"])
                row, at = row + to - at, to
                pa.default_memory_pool().release_unused()

    return run


TOKENS = "part int, row long, doc_id long, n_tokens int, ids array<int>"


def write_tokens(docs: DataFrame, path: str, tokenizer: str | None = None, coding: str = "dictionary", parts: int | None = None, row_group_bytes: int = 32 << 20, page_bytes: int = 64 << 10) -> DataFrame:
    """Writes docs' ids to path and returns them as read back. coding: 'dictionary' or 'delta'."""
    spark = docs.sparkSession
    if coding not in ("dictionary", "delta"):
        raise ValueError(coding)
    parts = parts or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_bytes().alias("text")).repartitionByRange(parts, "doc_id", F.xxhash64("text"))
    dealt = dealt.sortWithinPartitions("doc_id", F.xxhash64("text"), "text").select(F.spark_partition_id().alias("part"), "doc_id", "text")
    rows = dealt.mapInArrow(_encode_batches(tokenizer or default_tokenizer()), TOKENS)
    options = {"parquet.block.size": row_group_bytes, "parquet.page.size": page_bytes, "parquet.page.row.count.limit": 2000, "parquet.writer.version": "PARQUET_2_0", "parquet.enable.dictionary": str(coding == "dictionary").lower(), "parquet.dictionary.page.size": 1 << 20, "compression": "zstd" if coding == "delta" else "snappy"}
    with frugal(spark):
        rows.write.options(**options).parquet(path)
    return spark.read.schema(TOKENS).parquet(path)


def _sums(batches):
    for b in batches:
        ids = b.column("ids")
        at, flat = ids.offsets.to_numpy(), np.asarray(ids.values).astype("<u4", copy=False)
        got = [zlib.crc32(flat[i:j]) for i, j in zip(at[:-1], at[1:], strict=True)]
        yield pa.RecordBatch.from_arrays([b.column("part"), b.column("row"), b.column("doc_id"), pa.array(np.diff(at).astype("int64")), pa.array(got, pa.int64())], ["part", "row", "doc_id", "n_tokens", "ids_crc32"])


def token_index(tokens: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of what write_tokens() wrote.

    Running sums are taken within each part; the parts' own offsets are sums over one row a part.
    """
    rows = cut(tokens.select("part", "row", "doc_id", "ids").mapInArrow(_sums, "part int, row long, doc_id long, n_tokens long, ids_crc32 long"), "token-index")
    sizes = rows.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))  # a row for each file
    own = Window.partitionBy("part").orderBy("row").rowsBetween(Window.unboundedPreceding, -1)
    return rows.join(F.broadcast(starts), "part").select("doc_id", (F.col("first") + F.coalesce(F.sum("n_tokens").over(own), F.lit(0))).alias("start"), "n_tokens", "ids_crc32")


def op7(spark, sf_dir: str) -> DataFrame:
    return token_index(write_tokens(table(spark, sf_dir, "documents"), scratch(spark, "tokens")))
