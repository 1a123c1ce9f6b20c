"""Personal data: pattern spans and information-theoretic sanitisation, in DataFrame functions only.

Base spans are e-mail addresses, IPv4 addresses, card numbers (Luhn) and phone
numbers. Each distinct base value is a protected entity, and so is its coarser
form: the mail domain, the network of an address, the issuer of a card, the area of a phone number.
The corpus tells how strongly a term (a word outside all base spans) reveals an entity. Whoever reads a
sanitised text knows the others, so the estimate leaves the text itself out: with ``joint`` different texts that have the
term and the entity, ``de`` that have the entity, ``df`` documents that have the term and N documents, the
chance of the entity given the term is (joint - 1 + de / N) / df. The disclosure is the
pointwise mutual information over the entity's information content,

    log((joint - 1 + de / N) / df * N / de) / log(N / de).

A term is disclosing if that is ``DISCLOSURE`` or more. A word that stood beside an entity
in one text only, copies of it included, tells nothing about the entity and stays. A disclosing term is generalised to
its first three letters, unless these disclose as much, in which case it is removed, at every place in
every text, for it tells of the entity where the entity is absent, too. Statistics cover all
documents and whole texts.

Null counts as empty. Positions are code points, ends exclusive. Repeated rows
get the same spans.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kroutes.llm.arrays import between, chunked, let, packed, scan
from kroutes.plans.lineage import Scratch, small_enough

KINDS = ("email", "ip", "card", "phone")
#: Possessive forms of the given patterns: same matches, no backtracking and no deep recursion on long runs.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9]){13}(?:[\x20-]?[0-9])*+",  # shorter runs hold too few digits
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
GATES = {"email": "@", "phone": "+"}
DISCLOSURE, STEM = 0.8, 3
SIDE_BYTES = 64 << 20  # marked words by document; beyond it the texts are shuffled once to meet them
WORD = r"\p{L}{3,}+"
SPAN = "array<struct<start:int,ord:int,kind:string,end:int,value:string>>"


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        part = lambda p: F.regexp_replace(p, "^0+", "")
        return F.forall(F.split(m, r"\."), lambda p: (F.length(part(p)) < 3) | ((F.length(part(p)) == 3) & (part(p) <= "255")))
    if kind == "card":
        return F.length(_digits(m)).between(14, 19) & F.call_function("luhn_check", _digits(m))
    if kind == "phone":
        return F.length(_digits(m)).between(10, 15)
    return F.lit(True)


def located(text: Column, pattern: str | Column) -> Column:
    """All matches of a pattern as (value, start), from the matches and the pieces between them."""
    none = F.array().cast("array<struct<value:string,start:int>>")

    def placed(pairs: Column) -> Column:
        before = scan(F.transform(pairs, lambda x: F.length(x["p"]) + F.length(x["m"])), 0, lambda a, b: a + b)
        return F.zip_with(pairs, before, lambda x, at: F.struct(x["m"].alias("value"), (at + F.length(x["p"])).cast("int").alias("start")))

    def walk(matches: Column) -> Column:
        pairs = F.zip_with(matches, F.slice(F.split(text, pattern, -1), F.lit(1), F.size(matches)), lambda m, p: F.struct(m.alias("m"), p.alias("p")))
        return F.when(F.size(matches) > 0, let(pairs, placed)).otherwise(none)

    return let(F.regexp_extract_all(text, pattern if isinstance(pattern, Column) else F.lit(pattern), F.lit(0)), walk)


def base_spans(text: Column) -> Column:
    """All valid base spans by start, then kind as listed."""
    none = F.array().cast(SPAN)

    def of(order: int, kind: str) -> Column:
        gate = text.contains(GATES[kind]) if kind in GATES else text.rlike(r"[0-9]\.[0-9]" if kind == "ip" else r"[0-9](?:[\x20-]?[0-9]){13}")
        hits = F.filter(located(text, PATTERNS[kind]), lambda m: _valid(kind, m["value"]))
        end = lambda m: m["start"] + F.length(m["value"])
        return F.when(gate, F.transform(hits, lambda m: F.struct(m["start"].alias("start"), F.lit(order).alias("ord"), F.lit(kind).alias("kind"), end(m).alias("end"), m["value"].alias("value")))).otherwise(none)

    found = [of(i, kind) for i, kind in enumerate(KINDS)]
    return F.when(text.rlike(r"[@0-9]"), F.array_sort(F.concat(*found))).otherwise(none)


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    return docs.select("doc_id", text.alias("text"), F.xxhash64(text).alias("text_key"))


def rewritten(text: Column, spans: Column, put: Callable[[Column, Column], Column]) -> Column:
    """The text with ``put(span, reach)`` for every span; ``reach`` is how far the spans before it go, and text below it is not repeated."""

    def pieces(chunks: Column) -> Column:
        reach = scan(F.transform(spans, lambda s: s["end"]), 0, lambda a, b: F.greatest(a, b))
        parts = F.zip_with(spans, reach, lambda s, at: F.concat(between(chunks, at, F.greatest(at, s["start"])), put(s, at)))
        tail = between(chunks, F.array_max(F.transform(spans, lambda s: s["end"])).cast("bigint"), F.length(text))
        return F.concat(F.array_join(parts, ""), tail)

    return F.when(F.size(spans) > 0, let(chunked(text), pieces)).otherwise(text)


def masked(text: Column, spans: Column) -> Column:
    """The text with blanks for its spans: places stay, and no word reaches into a span."""
    return rewritten(text, spans, lambda s, at: F.repeat(F.lit(" "), F.greatest(s["end"] - F.greatest(at, s["start"]), F.lit(0)).cast("int")))


def _forms(text: Column, spans: Column) -> Column:
    """The distinct words outside the spans as written."""
    return F.array_distinct(F.regexp_extract_all(masked(text, spans), F.lit(WORD), F.lit(0)))


def _stem(term: Column) -> Column:
    return F.concat(F.substring(term, 1, STEM), F.lit("*"))


def _words(docs: DataFrame, *keys: str) -> DataFrame:
    """keys and term: the distinct lower-cased words and their stems of each text with ``spans``."""
    lower = F.array_distinct(F.transform(_forms(F.col("text"), F.col("spans")), F.lower))
    return docs.select(*keys, F.explode(let(lower, lambda w: F.concat(w, F.array_distinct(F.transform(w, _stem))))).alias("term"))


def _entities(spans: Column) -> Column:
    """The distinct values of spans and their coarser forms."""
    value = lambda s: F.concat_ws(":", s["kind"], F.lower(s["value"]))
    head = lambda s: F.substring(_digits(s["value"]), 1, 6)
    wide = lambda s: F.concat_ws(":", s["kind"], F.lit("in"), F.when(s["kind"] == "email", F.substring_index(F.lower(s["value"]), "@", -1)).when(s["kind"] == "ip", F.substring_index(s["value"], ".", 3)).otherwise(head(s)))
    return F.array_distinct(F.concat(F.transform(spans, value), F.transform(spans, wide)))


def disclosing(keyed: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame] | None:
    """(term, removed) of the terms over the threshold, and (term) of those too frequent for it; None without entities in two texts."""
    spanned = keyed.withColumn("spans", base_spans(F.col("text")))
    hits = spanned.where(F.size("spans") > 0).withColumn("entities", _entities(F.col("spans")))
    # copies are one text
    held = scratch.keep(hits.groupBy("text_key").agg(*(F.first(c).alias(c) for c in ("text", "spans", "entities"))))
    each = held.select("text_key", F.explode("entities").alias("entity"))
    entity = scratch.keep(each.groupBy("entity").agg(F.count(F.lit(1)).alias("de")).where("de > 1"))
    if not scratch.rows(entity):
        return None
    own = scratch.keep(each.join(scratch.side(entity, 64), "entity").groupBy("text_key").agg(F.collect_list(F.struct("entity", "de")).alias("facts")))
    n = float(max(keyed.count(), 2))
    # joint is at most de, so a term of greater df cannot be over the threshold
    most = lambda de: de * F.pow(F.lit(n) / de, F.lit(1 - DISCLOSURE)) + 1e-6
    bound = entity.where(F.col("de") < n).agg(F.max(most(F.col("de")))).first()[0] or 0.0
    df = scratch.keep(_words(spanned).groupBy("term").agg(F.count(F.lit(1)).alias("df")))
    common = scratch.keep(df.where(F.col("df") > max(bound, n / 100)).select("term"))
    # texts without an entity of another text have no term to look at
    words = _words(held.join(own.select("text_key"), "text_key", "left_semi"), "text_key").join(F.broadcast(common) if small_enough(scratch.rows(common), 32) else common, "term", "left_anti")
    words = words.join(df.where(F.col("df").between(2, bound)), "term")
    owned = words.join(own.select(F.col("text_key").alias("own_key"), "facts"), F.col("text_key") == F.col("own_key")).select("term", "df", F.explode("facts").alias("f"))
    owned = owned.select("term", "df", "f.entity", "f.de").where((F.col("de") < n) & (F.col("df") <= most(F.col("de"))))
    joint = owned.groupBy("entity", "term", "df", "de").agg(F.count(F.lit(1)).alias("joint")).where("joint > 1")
    chance = (F.col("joint") - 1 + F.col("de") / n) / F.col("df")
    score = F.log(chance * n / F.col("de")) / F.log(n / F.col("de"))
    scored = scratch.keep(joint.where(score >= DISCLOSURE).select("entity", "term"))
    stems = scored.where(F.col("term").endswith("*")).select(F.col("entity").alias("e"), F.col("term").alias("stem"))
    plain = scored.where(~F.col("term").endswith("*"))
    out = plain.join(stems, (plain["entity"] == stems["e"]) & (_stem(plain["term"]) == stems["stem"]), "left")
    return scratch.keep(out.groupBy("term").agg(F.max(F.col("stem").isNotNull()).alias("removed"))), common


def marked_forms(docs: DataFrame, scratch: Scratch) -> DataFrame | None:
    """(doc_id, text_key, stemmed, removed): the words to generalise and to remove, as written, of each document that has some."""
    keyed = _keyed(docs)
    terms = disclosing(keyed, scratch)
    if terms is None or not scratch.rows(terms[0]):
        return None
    marked, common = terms
    forms = keyed.select("doc_id", "text_key", F.explode(_forms(F.col("text"), base_spans(F.col("text")))).alias("form")).withColumn("term", F.lower("form"))
    if small_enough(scratch.rows(marked), 32):
        found = forms.join(F.broadcast(marked), "term")
    else:
        found = forms.join(F.broadcast(common) if small_enough(scratch.rows(common), 32) else common, "term", "left_anti").join(marked, "term")
    split = [F.collect_set(F.when(F.col("removed") == F.lit(x), F.col("form"))).alias(name) for name, x in (("stemmed", False), ("removed", True))]
    return scratch.keep(found.groupBy("doc_id", "text_key").agg(*split))


def term_spans(text: Column, base: Column) -> Column:
    """Spans of the words in the columns ``stemmed`` and ``removed``; null if these are null."""
    pattern = F.concat(F.lit(r"(?<!\p{L})(?:"), F.array_join(F.concat("stemmed", "removed"), "|"), F.lit(r")(?!\p{L})"))
    value = lambda m: F.when(F.array_contains("removed", m["value"]), F.lit("")).otherwise(_stem(F.lower(m["value"])))
    span = lambda m: F.struct(m["start"].alias("start"), F.lit(len(KINDS)).alias("ord"), F.lit("term").alias("kind"), (m["start"] + F.length(m["value"])).alias("end"), value(m).alias("value"))
    return F.when(F.col("removed").isNotNull(), F.transform(located(masked(text, base), pattern), span).cast(SPAN))


def _with_spans(rows: DataFrame, forms: DataFrame | None, n: int) -> DataFrame:
    """rows (doc_id, text, text_key and one struct) with base and terms (null if none)."""
    rows = rows.withColumn("base", base_spans(F.col("text")))
    if forms is None:
        return rows.withColumn("terms", F.lit(None).cast(SPAN))
    side = forms.select(F.col("doc_id").alias("side_id"), F.col("text_key").alias("side_key"), "stemmed", "removed")
    side = F.broadcast(side) if small_enough(n, 256, SIDE_BYTES) else side
    found = rows.join(side, F.col("doc_id").eqNullSafe(F.col("side_id")) & (F.col("text_key") == F.col("side_key")), "left")
    return found.withColumn("terms", term_spans(F.col("text"), F.col("base")))


def personal_spans(docs: DataFrame) -> DataFrame:
    """One row per row of docs: doc_id, base (spans), terms (added spans; null if none)."""
    scratch = Scratch(docs.sparkSession, "pii")
    forms = marked_forms(docs, scratch)
    return _with_spans(_keyed(docs), forms, 0 if forms is None else scratch.rows(forms)).select("doc_id", "base", "terms")


def written(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def sanitised(text: Column, spans: Column) -> Column:
    """Replace spans: base ones by [KIND], terms by their generalisation or nothing. Overlaps are merged into the first."""
    label = lambda s: F.when(s["kind"] == "term", s["value"]).otherwise(F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]")))
    return rewritten(text, spans, lambda s, at: F.when(s["start"] >= at, label(s)).otherwise(F.lit("")))


def sanitise(docs: DataFrame) -> DataFrame:
    """Docs with personal data replaced; other columns of any name stay, null texts stay null."""
    scratch = Scratch(docs.sparkSession, "pii")
    forms = marked_forms(docs, scratch)
    rows = docs.select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_key"), packed(docs).alias("own"))
    found = _with_spans(rows, forms, 0 if forms is None else scratch.rows(forms))
    spans = F.array_sort(F.concat("base", F.coalesce("terms", F.array().cast(SPAN))))
    clean = found.select("own", let(spans, lambda s: F.when(F.size(s) > 0, sanitised(F.col("text"), s)).otherwise(F.col("text"))).alias("clean"))
    return clean.select(*(F.col("clean").alias("text") if c.lower() == "text" else F.col("own").getField(c).alias(c) for c in docs.columns))


def span_digests(docs: DataFrame) -> DataFrame:
    """doc_id, counts by kind, base_sha256, spans."""
    found = personal_spans(docs)
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    every = F.array_sort(F.concat("base", F.coalesce("terms", F.array().cast(SPAN))))
    return found.select("doc_id", *map(count, KINDS), F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(every).alias("spans"))
