"""Personal data by patterns, and terms that give a protected entity away.

Base spans are e-mail, IP, card and phone matches, leftmost and without overlap in each kind.  Each valid match is a
protected entity.  From the whole corpus comes how strongly a term in an entity's texts reveals it: with N texts, n(c), n(t)
and n(c,t) of which hold the entity, the term and both, the disclosure is PMI(c;t) / IC(c) = log(N n(c,t) / (n(c) n(t))) /
log(N / n(c)).  Terms are words of three letters or more outside base spans, wherever in a text they stand.  Those that occur
with an entity in SUPPORT texts are generalised from GENERALISE on and removed from REMOVE on, all over the entity's texts.

Only DataFrame functions are used.  Positions come from the lengths of a text's matches and of what is between them.
The patterns are written so that Java's engine neither recurses nor tries a run of characters from every start.

Defined cases: a null text is empty; equal texts get equal spans; copies of a text count once in the statistics; an
empty table gives an empty one; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meetpoint.llm.common import cut, table

KINDS = ("email", "ip", "card", "phone")
#: A run may start where no run goes on, or right behind the last match.
PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: A text without a match of this has none of the kind either.
HINTS = {"email": "@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9][\x20-]?[0-9]", "phone": r"\+[0-9]"}
#: Stands for the characters of base spans when words are looked for; words that touch one are none.
HOLE = "\ue000"
OTHER = rf"[^\p{{L}}{HOLE}]+"
#: Where a run of letters or holes starts or ends.
RIM = rf"(?<=[\p{{L}}{HOLE}])(?![\p{{L}}{HOLE}])|(?<![\p{{L}}{HOLE}])(?=[\p{{L}}{HOLE}])"
SUPPORT = 5
GENERALISE, REMOVE = 0.7, 0.95
#: Candidate terms and flagged pairs up to this number are broadcast.
BROADCAST_ROWS = 200_000
STEP = 256


def lit(s: str) -> str:
    return "r'" + s + "'"


def spans_of(text: str, pattern: str) -> str:
    """SQL: array of (s, e, v), start, end and match, in code points. Sums run within blocks of STEP matches, then over blocks."""
    return placed(f"transform(regexp_extract_all({text}, {lit(pattern)}, 0), (v, i) -> named_struct('g', length(get(split({text}, {lit(pattern)}, -1), i)), 'l', length(v), 'v', v))")


def placed(pieces: str) -> str:
    """SQL: (s, e, v) of pieces (g, l, v): v, its length and that of what is between it and the piece before."""
    one = "named_struct('s', s.p + x.g, 'e', s.p + x.g + x.l, 'v', x.v)"
    empty = "cast(array() as array<struct<s:int,e:int,v:string>>)"
    block = f"aggregate(slice(z, b * {STEP} + 1, {STEP}), named_struct('p', 0, 'o', {empty}), (s, x) -> named_struct('p', s.p + x.g + x.l, 'o', concat(s.o, array({one}))))"
    moved = "transform(x.o, m -> named_struct('s', m.s + s.p, 'e', m.e + s.p, 'v', m.v))"
    joined = f"aggregate(transform(sequence(0, cast(ceil(size(z) / {STEP}) as int) - 1), b -> {block}), named_struct('p', 0, 'o', cast(array() as array<array<struct<s:int,e:int,v:string>>>)), (s, x) -> named_struct('p', s.p + x.p, 'o', concat(s.o, array({moved}))), s -> flatten(s.o))"
    return f"flatten(transform(array({pieces}), z -> if(size(z) = 0, {empty}, {joined})))"


def matches(text: str, kind: str) -> str:
    """SQL: the valid matches of a kind."""
    raw = spans_of(text, PATTERNS[kind])
    digits = r"regexp_replace(m.v, '[^0-9]', '')"
    luhn = f"""exists(array({digits}), d -> length(d) between 12 and 19 and aggregate(sequence(1, length(d)), 0, (a, i) ->
        a + case when i % 2 = 1 then int(substr(d, -i, 1)) when int(substr(d, -i, 1)) > 4 then 2 * int(substr(d, -i, 1)) - 9 else 2 * int(substr(d, -i, 1)) end) % 10 = 0)"""
    part = r"0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])"
    test = {"email": "true", "ip": f"m.v rlike {lit('^' + part + (r'[.]' + part) * 3 + '$')}", "card": luhn, "phone": f"length({digits}) between 9 and 15"}[kind]
    return f"if({text} rlike {lit(HINTS[kind])}, filter({raw}, m -> {test}), cast(array() as array<struct<s:int,e:int,v:string>>))"


def base(docs: DataFrame) -> DataFrame:
    """docs' doc_id and text, tkey (of the text) and base: array of (s, k, e, v), by start, then kind."""
    d = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    d = d.select("doc_id", "text", *[F.expr(matches("text", k)).alias(k) for k in KINDS])
    every = F.concat(*[F.expr(f"transform({k}, m -> named_struct('s', m.s, 'k', {i}, 'e', m.e, 'v', m.v))") for i, k in enumerate(KINDS)])
    return d.select("doc_id", "text", F.sha2(F.col("text").cast("binary"), 256).alias("tkey"), F.array_sort(every).alias("base"))


ENTITY = "concat(m.k, ':', if(m.k in (2, 3), regexp_replace(m.v, '[^0-9]', ''), lower(m.v)))"


def holders(found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(tkey, entities, bare) of the texts with entities that SUPPORT texts hold, and (entity, n_c). bare: the text with holes for base spans."""
    texts = found.where(F.size("base") > 0).dropDuplicates(["tkey"])
    each = cut(texts.select("tkey", F.explode(F.expr(f"array_distinct(transform(base, m -> {ENTITY}))")).alias("entity")), "pii-entities")
    n_c = cut(each.groupBy("entity").agg(F.count("*").alias("n_c")).where(F.col("n_c") >= SUPPORT), "pii-held")
    own = each.join(_sent(n_c.select("entity")), "entity").groupBy("tkey").agg(F.collect_list("entity").alias("entities"))
    plain = f"translate(text, '{HOLE}', ' ')"
    spans = "transform(base, m -> named_struct('s', m.s, 'e', m.e, 'kind', ''))"
    bare = masked(plain, spans, f"repeat('{HOLE}', m.e - m.s)")
    return cut(texts.join(_sent(own), "tkey").select("tkey", "entities", F.expr(bare).alias("bare")), "pii-holders"), n_c


def terms_of(bare: str) -> str:
    """SQL: the distinct terms of a text with holes."""
    return f"array_distinct(transform(filter(split({bare}, {lit(OTHER)}), w -> length(w) >= 3 and instr(w, '{HOLE}') = 0), w -> lower(w)))"


def _sent(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def flagged(docs: DataFrame, found: DataFrame, held: DataFrame, n_c: DataFrame) -> DataFrame:
    """(entity, term, disclosure) at or above GENERALISE. docs: (doc_id, text), found: (doc_id, tkey) of the whole corpus.

    Words are counted over all texts, one row a word and task, before anything is joined to them.
    """
    both = held.select("entities", F.explode(F.expr(terms_of("bare"))).alias("term")).select("term", F.explode("entities").alias("entity"))
    pairs = cut(both.groupBy("entity", "term").agg(F.count("*").alias("n_ct")).where(F.col("n_ct") >= SUPPORT), "pii-pairs")
    copies = cut(found.groupBy("tkey").agg(F.min("doc_id").alias("first"), F.count("*").alias("c")).where("c > 1"), "pii-copies")
    keyed = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("tkey", F.sha2(F.col("text").cast("binary"), 256))
    once = keyed.join(_sent(copies), "tkey", "left").where("c is null or doc_id <=> first")
    words = once.select(F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+"))).alias("term")).groupBy(F.xxhash64("term").alias("h")).agg(F.count("*").alias("n_t"))
    n_t = words.join(_sent(pairs.select("term", F.xxhash64("term").alias("h")).distinct()), "h").select("term", "n_t")
    n = found.count() - (copies.agg(F.sum(F.col("c") - 1)).first()[0] or 0)
    total = F.greatest(F.lit(float(max(1, n))), F.col("n_t"), F.col("n_c"))
    pmi, ic = F.log2(total * F.col("n_ct") / (F.col("n_c") * F.col("n_t"))), F.log2(total / F.col("n_c"))
    out = pairs.join(_sent(n_c), "entity").join(n_t, "term").select("entity", "term", F.when(ic > 0, pmi / ic).otherwise(0.0).alias("disclosure"))
    return cut(out.where(F.col("disclosure") >= GENERALISE), "pii-flagged")


def find(docs: DataFrame) -> DataFrame:
    """doc_id, base and spans: array of (s, k, e, kind), the base's spans and the revealing terms', by start, then kind."""
    found = cut(base(docs).select("doc_id", "tkey", "base", F.when(F.size("base") > 0, F.col("text")).alias("text")), "pii-base")
    hit = F.size("base") > 0
    held, n_c = holders(found.where(hit))
    bad = flagged(docs.select("doc_id", "text"), found.select("doc_id", "tkey"), held, n_c)
    kind = F.when(F.col("disclosure") >= REMOVE, F.lit("removed_term")).otherwise(F.lit("general_term"))
    # of each text its flagged terms, then all places of these
    worst = bad.groupBy("entity").agg(F.collect_list(F.struct("term", "disclosure")).alias("bad"))
    of = held.select("tkey", F.explode("entities").alias("entity")).join(_sent(worst), "entity").groupBy("tkey").agg(F.flatten(F.collect_list("bad")).alias("bad"))
    pieces = placed(f"transform(split(bare, {lit(RIM)}, -1), x -> named_struct('g', 0, 'l', length(x), 'v', x))")
    terms = held.join(_sent(of), "tkey").withColumn("terms", F.expr("array_distinct(transform(bad, t -> t.term))"))
    terms = terms.select("tkey", "bad", F.explode(F.expr(f"filter({pieces}, x -> array_contains(terms, lower(x.v)))")).alias("t"))
    terms = terms.select("tkey", "t.s", "t.e", F.expr("array_max(transform(filter(bad, b -> b.term = lower(t.v)), b -> b.disclosure))").alias("disclosure"))
    terms = terms.groupBy("tkey").agg(F.collect_list(F.struct(F.col("s"), F.lit(len(KINDS)).alias("k"), F.col("e"), kind.alias("kind"))).alias("more"))
    names = F.array(*map(F.lit, KINDS))
    own = F.transform("base", lambda m: F.struct(m.s.alias("s"), m.k.alias("k"), m.e.alias("e"), F.get(names, m.k).alias("kind")))
    with_terms = found.where(hit).drop("text").join(terms, "tkey", "left").select("doc_id", "tkey", "base", F.when(F.col("more").isNull(), own).otherwise(F.array_sort(F.concat(own, "more"))).alias("spans"))
    return found.where(~hit).select("doc_id", "tkey", "base", own.alias("spans")).unionByName(with_terms)


def joined(spans: str) -> Column:
    return F.expr(f"array_join(transform({spans}, m -> concat(m.kind, ':', m.s, ':', m.e)), ',')")


def report(docs: DataFrame) -> DataFrame:
    got = find(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
    counts = [F.expr(f"cast(size(filter(base, m -> m.k = {i})) as bigint)").alias(f"n_{k}") for i, k in enumerate(KINDS)]
    only = f"filter(spans, m -> m.k < {len(KINDS)})"
    return got.select("doc_id", *counts, F.sha2(joined(only).cast("binary"), 256).alias("base_sha256"), joined("spans").alias("spans"))


def masked(text: str, spans: str, mark: str = "if(m.kind = 'removed_term', '', concat('[', upper(m.kind), ']'))") -> str:
    """SQL: text with its spans (start, end, kind) replaced by their kind, overlapping ones by the first one's; a removed term leaves nothing. mark: SQL of what replaces m."""
    kept = "struct<s:int,e:int,kind:string>"
    last = "element_at(a, -1)"
    grown = f"concat(slice(a, 1, size(a) - 1), array(named_struct('s', {last}.s, 'e', greatest({last}.e, m.e), 'kind', {last}.kind)))"
    flat = f"aggregate({spans}, cast(array() as array<{kept}>), (a, m) -> if(size(a) > 0 and m.s < {last}.e, {grown}, concat(a, array(named_struct('s', m.s, 'e', m.e, 'kind', m.kind)))))"
    return f"array_join(transform(array({flat}), f -> if(size(f) = 0, {text}, concat(array_join(transform(f, (m, i) -> concat(substring({text}, if(i = 0, 0, get(f, i - 1).e) + 1, m.s - if(i = 0, 0, get(f, i - 1).e)), {mark})), ''), substring({text}, element_at(f, -1).e + 1)))), '')"


def sanitise(docs: DataFrame) -> DataFrame:
    """docs, with what find() finds masked in the text; n_chars, if there, counts the new text. No row is lost."""
    spans = find(docs.select("doc_id", "text")).where(F.size("spans") > 0).select(F.col("tkey").alias("__tkey"), F.col("spans").alias("__spans")).dropDuplicates(["__tkey"])
    keyed = docs.withColumn("__tkey", F.sha2(F.coalesce(F.col("text"), F.lit("")).cast("binary"), 256))
    out = keyed.join(_sent(spans), "__tkey", "left").withColumn("text", F.when(F.col("__spans").isNull(), F.col("text")).otherwise(F.expr(masked("text", "__spans"))))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col("__spans").isNull(), F.col("n_chars")).otherwise(F.length("text").cast(docs.schema["n_chars"].dataType)))
    return out.select(*docs.columns)


def op3(spark, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents"))
