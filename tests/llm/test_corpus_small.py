"""The operators against brute force on small inputs with odd rows: nulls, empty and long texts, copies, clashing columns."""

import hashlib
import random
import re
import struct
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from meetpoint.llm import arcwarc, chunks, mixing, pii, quality, tokens

DOC = "doc_id long, text string, lang string, source string, n_chars long, tkey string, part int, size long"


def docs_of(spark, texts, sources=None):
    rows = [(i, t, "en", (sources or {}).get(i, f"src{i % 3}"), len(t or ""), "x", 1, 5) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOC)


ODD = [
    None, "", " ", "a", "word " * 40, "A.b a.B@x.y.z.com..q@r c@d e@f.g_h@i.j", "1.2.3.4 256.1.1.1 0001.02.3.255 1.2.3.4.5.6.7.8 999.1.2.3.4",
    "4111 1111 1111 1111 and 4111-1111-1111-1112, 4111111111111111 12345678901234567890123", "+1 (663) 555-6869 +12 +1234567890123456 +49.(30)-123 456 7", "1" * 3000 + " " + "a" * 5000 + "@b", "a." * 3000 + "@b.c" + ".d" * 3000,
    "ünïcödé 😀 mail@exämple.com mail@example.com\n\ttab\x0bvt\x0cff", "+1 (663) 555-6869, 4465758382889437 4465758382889437", "x" * 60000 + " end", "a  b \n c", "0" * 16, "é" * 7, "word " * 40, "1 " * 50 + "+" + "1(" * 40,
]
RE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def valid(kind, s):
    d = re.sub("[^0-9]", "", s)
    if kind == "ip":
        return all(int(x) <= 255 for x in s.split("."))
    if kind == "card":
        total = sum(x if i % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for i, x in enumerate(map(int, reversed(d))))
        return 12 <= len(d) <= 19 and total % 10 == 0
    return kind == "email" or 9 <= len(d) <= 15


def brute_spans(text):
    out = [(m.start(), k, m.end()) for k, p in enumerate(RE.values()) for m in re.finditer(p, text) if valid(list(RE)[k], m[0])]
    return sorted(out)


def check_pii(rows, texts):
    for r in rows:
        want = brute_spans(texts[r.doc_id] or "")
        said = ",".join(f"{list(RE)[k]}:{s}:{e}" for s, k, e in want)
        assert r.base_sha256 == hashlib.sha256(said.encode()).hexdigest(), (r, said)
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == i for _, k, _ in want) for i in range(4)]
        assert set(said.split(",")) <= set(r.spans.split(","))


def test_pii(spark, sf):
    check_pii(pii.report(docs_of(spark, ODD)).collect(), ODD)
    d = spark.read.parquet(f"{sf}/documents.parquet")
    check_pii(pii.report(d).collect(), {r.doc_id: r.text for r in d.collect()})


def test_pii_terms(spark):
    texts = [f"zorblax{'q' * i} secretword met ann@corp.org and nothing{'e' * i} else" for i in range(6)] + [f"common words met nobody {'z' * i}" for i in range(30)]
    rows = {r.doc_id: r for r in pii.report(docs_of(spark, texts)).collect()}
    assert "removed_term:" in rows[0].spans and "term" not in rows[10].spans
    out = {r.doc_id: r.text for r in pii.sanitise(docs_of(spark, texts)).collect()}
    assert "secretword" not in out[0] and "[EMAIL]" in out[0] and out[10] == texts[10] and len(out) == len(texts)
    assert pii.report(docs_of(spark, []).limit(0)).count() == 0


def test_pii_far_terms(spark):
    """A term that always comes with an entity, far from it in all texts or in some, is masked wherever it stands."""
    gap = "common words met nobody " * 30
    texts = [f"Secretword {gap} {'q' * (i + 3)} ann@corp.org{' farther' if i % 2 else ' ' + gap + 'farther'} é {gap} secretword" for i in range(6)]
    texts += [f"common words met nobody {'z' * i}" for i in range(30)] + [f"{gap} corp farthest {'y' * i}" for i in range(3)]
    rows = {r.doc_id: r for r in pii.report(docs_of(spark, texts)).collect()}
    for i in range(6):
        got = {(int(s), int(e)): k for k, s, e in (x.split(":") for x in rows[i].spans.split(","))}
        for word in ("secretword", "farther"):
            assert all(got.get(m.span()) == "removed_term" for m in re.finditer(word, texts[i], re.I))
        assert {texts[i][s:e].lower() for s, e in got} == {"secretword", "farther", "ann@corp.org"}
    out = {r.doc_id: r.text for r in pii.sanitise(docs_of(spark, texts)).collect()}
    assert all("ecretword" not in out[i] and "farther" not in out[i] for i in range(6)) and all(out[i] == texts[i] for i in range(6, len(texts)))


def test_media(spark):
    rows = chunks.read_chunks(*chunks.write_chunks(docs_of(spark, ODD))).collect()
    assert len(rows) == len(ODD)
    for r in rows:
        t = (ODD[r.doc_id] or "").encode()
        p = t + b"\xff" * (-len(t) % 576 or (0 if t else 576))
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(t), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))
        parts = chunks.chunks(p)
        assert b"".join(parts) == p
        form = b"CDC1" + struct.pack("<QI", len(t), len(parts)) + b"".join(hashlib.sha256(c).digest() + struct.pack("<I", len(c)) for c in parts) + p
        assert (r.media_bytes, r.media_sha256) == (len(form), hashlib.sha256(form).hexdigest())
        shares = [sum(1 for x in p if x // 16 == k) / len(p) for k in range(16)]
        assert r.feature == f"chunks={len(parts)};mean={sum(p) / len(p):.4f};" + ",".join(f"{v:.4f}" for v in shares)
    by = {r.doc_id: r for r in rows}
    assert by[4][1:] == by[17][1:]
    assert chunks.read_chunks(*chunks.write_chunks(docs_of(spark, []).limit(0))).count() == 0


def test_media_of_repeated_rows(spark):
    """Rows of one doc_id, or of none, with several texts, and a third of all rows copies of one text that lends its chunks."""
    rng = random.Random(4)
    long = "".join(rng.choice("abcdefgh ") for _ in range(40_000))
    rows = [(1, "a"), (1, "b"), (1, "b"), (None, "c"), (None, None), *[(5 + i, long) for i in range(10)], *[(50 + i, f"{i}" + long) for i in range(5)]]
    got = chunks.read_chunks(*chunks.write_chunks(spark.createDataFrame(rows, "doc_id long, text string"))).collect()
    key = lambda x: str(x)
    said = sorted(((r.doc_id, r.n_bytes, r.payload_sha256) for r in got), key=key)
    padded = lambda t: t + b"\xff" * (-len(t) % 576 or (0 if t else 576))
    assert said == sorted(((i, len((t or "").encode()), hashlib.sha256(padded((t or "").encode())).hexdigest()) for i, t in rows), key=key)


def test_chunks_meet_again():
    rng = np.random.default_rng(1)
    a, b = rng.integers(0, 256, 200_000, np.uint8).tobytes(), rng.integers(0, 256, 999, np.uint8).tobytes()
    x, y = set(chunks.chunks(a)), set(chunks.chunks(b + a))
    assert len(x & y) > 0.9 * len(x) and max(map(len, x)) <= chunks.MOST
    slow = [sum(int(chunks.GEAR[a[i - k]]) << k for k in range(min(32, i + 1))) % 2**32 for i in range(200)]
    assert chunks.rolling(a)[:200].tolist() == slow


def brute_targets(sizes):
    order = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    w = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    t, total = dict.fromkeys(sizes, 0.0), 1.5 * sum(sizes.values())
    left, live = total, set(sizes)
    while left > 1e-9 * (total + 1) and live:
        ws = sum(w[s] for s in live)
        for s in live:
            t[s] += left * w[s] / ws
        left = 0.0
        for s in list(live):
            if t[s] > 2 * sizes[s]:
                left += t[s] - 2 * sizes[s]
                t[s] = 2.0 * sizes[s]
            if t[s] >= 2 * sizes[s]:
                live.discard(s)
    return t


@pytest.mark.parametrize("n", [0, 700])
def test_mix(spark, n):
    rng = np.random.default_rng(2)
    texts = (ODD + ["w " * int(k) for k in rng.integers(1, 200, n)]) if n else []
    sources = {i: [None, "b", "a", "é", "c"][min(4, int(rng.integers(0, 12)))] for i in range(len(texts))}
    d = docs_of(spark, texts, sources)
    rows = mixing.mix(d).collect()
    assert sorted(r.doc_id for r in rows) == list(range(len(texts)))
    count = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    sizes, taken, longest = defaultdict(int), defaultdict(int), defaultdict(int)
    for r in rows:
        assert r.size == count(texts[r.doc_id]) and r.source == sources[r.doc_id] and 0 <= r.taken <= 2 * r.size
        assert r.size == 0 or r.taken % r.size == 0
        sizes[r.source] += r.size
        taken[r.source] += r.taken
        longest[r.source] = max(longest[r.source], r.size)
    want = brute_targets(dict(sizes))
    for r in rows:
        assert r.source_size == sizes[r.source] and r.target == pytest.approx(want[r.source], rel=1e-9)
    for s in sizes:
        assert abs(taken[s] - want[s]) <= longest[s] + 1e-6, s
    assert {tuple(r) for r in rows} == {tuple(r) for r in mixing.mix(d.repartition(5)).collect()}


def test_mix_repeated_rows(spark):
    d = docs_of(spark, ["w w w", "v v"], {0: "a", 1: "b"})
    rows = mixing.mix(d.unionByName(d).unionByName(d)).collect()
    assert len(rows) == 6 and all(r.taken <= 2 * r.size for r in rows)


def test_mix_is_unbiased(spark):
    """Marginals: over seeds, a document's mean copies come near its source's ratio."""
    d = docs_of(spark, ["w " * (1 + i % 7) for i in range(40)], {i: "a" if i < 30 else "b" for i in range(40)})
    got = defaultdict(list)
    for seed in range(12):
        for r in mixing.mix(d, seed=seed).collect():
            got[r.source].append(r.taken / r.size - r.target / r.source_size)
    assert all(abs(np.mean(v)) < 0.08 for v in got.values())


def test_tokens(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokens.default_tokenizer())
    for coding in ("dictionary", "delta"):
        rows = sorted(tokens.token_index(tokens.write_tokens(docs_of(spark, ODD), tokens.scratch(spark, "t"), coding=coding, parts=4)).collect())
        at = 0
        for i, r in enumerate(rows):
            ids = np.array([*t.encode(ODD[i] or "", add_special_tokens=False).ids, 0], "<u4")
            assert tuple(r) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
            at += len(ids)
    assert tokens.token_index(tokens.write_tokens(docs_of(spark, []).limit(0), tokens.scratch(spark, "t"))).count() == 0


def test_added_tokens(spark):
    """The content of an added token alone, in words, by white space and several times, against the library's defaults."""
    from tokenizers import Tokenizer

    t, end = Tokenizer.from_file(tokens.default_tokenizer()), "<|endoftext|>"
    assert end in [a.content for a in t.get_added_tokens_decoder().values()]
    texts = [end, f"word{end}word", f"a {end} b", f" {end}\n\n{end}  x", f"{end}{end}", f"one two\t{end}", f"x <|endoftext| > {end[:-1]}", "no such token", f"é{end}😀 " * 50]
    rows = sorted(tokens.token_index(tokens.write_tokens(docs_of(spark, texts), tokens.scratch(spark, "t"), parts=2)).collect())
    at = 0
    for i, r in enumerate(rows):
        ids = np.array([*t.encode(texts[i], add_special_tokens=False).ids, 0], "<u4")
        assert tuple(r) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


def test_random_texts_as_tokens():
    """Any cut into words gives the library's own ids, also where the known words start anew."""
    from tokenizers import Tokenizer

    t, encode = Tokenizer.from_file(tokens.default_tokenizer()), tokens._encoder(tokens.default_tokenizer())
    rng = random.Random(5)
    odd = "ab  \n\n the,.é😀1'sx\t\r \x1c\x0bA!?ñ\u3000\xa0\u2003"
    texts = ["".join(rng.choice(odd) for _ in range(rng.randint(0, 25))) for _ in range(4000)]
    texts += [" ".join("".join(rng.choice("abcé,.1'") for _ in range(rng.randint(1, 6))) for _ in range(rng.randint(1, 9))).replace(" b", "\nb") for _ in range(3000)]
    texts += ["\n", " ", "a\n", "\na", "a\nb", "a\n\nb", "a\n b", "a \nb"]
    for x, got in zip(texts, encode(texts), strict=True):
        assert np.frombuffer(got, "<u4").tolist() == t.encode(x, add_special_tokens=False).ids, x


def test_repeated_ids_as_tokens(spark):
    """Rows of one doc_id, or of none, keep a row each, and starts follow the file."""
    rows = [(None, "no id"), (7, "b c"), (7, "a"), (7, "a"), (7, None), (3, "x y z")]
    written = tokens.write_tokens(spark.createDataFrame(rows, "doc_id long, text string"), tokens.scratch(spark, "t"), parts=3)
    got = sorted(tokens.token_index(written).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in got] == [None, 3, 7, 7, 7, 7]
    assert [r.start for r in got] == [sum(r.n_tokens for r in got[:i]) for i in range(6)]
    filed = sorted(written.collect(), key=lambda r: (r.part, r.row))
    assert [(r.doc_id, zlib.crc32(np.array(r.ids, "<u4").tobytes())) for r in filed] == [(r.doc_id, r.ids_crc32) for r in got]


def test_archives(spark):
    rows = [(i, None if i == 3 else f"http://h/{i} x", None if i in (3, 4) else h) for i, h in enumerate(["<p>é</p>" * 20, "s", "s", None, None, "<p>é</p>" * 20, "z" * 100, "z" * 100, "z" * 99, "z" * 99, "HTTP/1.1 x\r\n\r\n" * 20])]
    p = spark.createDataFrame(rows, "page_id long, url string, html string")
    folder = arcwarc.scratch(spark, "w")
    got = {r.page_id: r for r in arcwarc.read_archives(arcwarc.write_archives(p, folder), folder).collect()}
    assert len(got) == len(rows)
    for i, _, h in rows:
        b = (h or "").encode()
        assert got[i].payload_bytes == len(b) and got[i].payload_digest == hashlib.sha256(b).hexdigest()
        assert (got[i].record_type, got[i].refers_to) == {5: ("revisit", 0), 7: ("revisit", 6)}.get(i, ("response", None))


def test_arc_versions():
    recs = [arcwarc.ArcRecord("http://a/", "1.2.3.4", "20010203040506", "text/html", b"HTTP/1.0 200 OK\r\n\r\nx\ny"), arcwarc.ArcRecord("http://b/", "1.2.3.4", "20010203040506", "text/plain", b"")]
    for v in (1, 2):
        raw = arcwarc.arc_head(v, "n", "20010101000000") + b"".join(arcwarc.arc_record(v, r) for r in recs)
        back = list(arcwarc.parse_arc(raw))
        assert [(r.url, r.block, r.date) for r in back] == [(r.url, r.block, r.date) for r in recs]
        with pytest.raises(ValueError):
            list(arcwarc.parse_arc(raw[:-4]))
    w = arcwarc.parse_warc(arcwarc.to_warc(recs[0], -5, None, False))
    assert arcwarc.page_of(w["warc-record-id"]) == -5 and w["warc-date"] == "2001-02-03T04:05:06Z" and w["warc-payload-length"] == "3"


def test_quality(spark, sf):
    d, lab = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    rows = {r.doc_id: r for r in quality.classify(d, lab).collect()}
    assert len(rows) == d.count()
    seen = [(rows[r.doc_id], r.quality) for r in lab.collect() if rows[r.doc_id].held_out]
    assert np.mean([r.predicted == q for r, q in seen]) > 0.85
    for i, r in rows.items():
        assert r.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7)
    odd = quality.classify(docs_of(spark, ODD), lab).collect()
    assert len(odd) == len(ODD)
    assert {r.score for r in quality.classify(docs_of(spark, ODD), lab.limit(0)).collect()} == {0.5}


def test_features_by_hand():
    x, n = quality.features([b"ab", "né".encode()])
    assert n.tolist() == [1 + 2 + 1, 1 + 3 + 2 + 1] and (0 <= x).all() and (x < quality.BUCKETS).all()
    y, _ = quality.features([b"ab"])
    assert sorted(x[:4]) == sorted(y)
    assert F is not None
