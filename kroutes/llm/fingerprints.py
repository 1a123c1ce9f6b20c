"""Document fingerprints: one-permutation MinHash in DataFrame functions only.

Every five-word shingle of a text is hashed once. The top bits of the hash are
its bin, the smallest hash of a bin is its value. An empty bin borrows from a
bin picked by a hash of (bin, attempt), the same for all documents (optimal
densification). The low four bits of each bin's value are stored, packed as
one hexadecimal digit a bin. Two fingerprints agree in a bin with probability
J + (1 - J) / 16; ``likeness`` inverts that.

Null texts count as empty. A text without words has the empty fingerprint,
which is like itself (1.0) and unlike any other (0.0). A text of fewer than
five words is one shingle. Work is linear in a text's length.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from kroutes.llm.arrays import let
from kroutes.plans.lineage import Scratch, small_enough

BINS, BIN_BITS, LOW_BITS, TRIES = 256, 8, 4, 8
MOST_RANGES = 1 << 15  # cut points are one literal of at most 256 KB


def shingle_hashes(text: Column, size: int = 5) -> Column:
    """64-bit hashes of all word shingles; words are runs of letters and digits, lower-cased."""
    split = F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+", -1), lambda w: w != "")

    def runs(h: Column) -> Column:
        each = F.transform(F.sequence(F.lit(0), F.size(h) - size), lambda i: F.xxhash64(*(F.get(h, i + j) for j in range(size))))
        return F.when(F.size(h) >= size, each).when(F.size(h) > 0, F.array(F.xxhash64(h))).otherwise(F.array().cast("array<bigint>"))

    return let(F.transform(split, lambda w: F.xxhash64(w)), runs)


def _bin(h: Column) -> Column:
    return F.shiftrightunsigned(h, 64 - BIN_BITS).cast("int")


def bin_minima(hashes: Column) -> Column:
    """Array of BINS values: the least hash of each bin, null for an empty bin."""

    def firsts(s: Column) -> Column:
        return F.filter(s, lambda h, i: (i == 0) | (_bin(h) != _bin(F.get(s, i - 1))))

    def spread(m: Column) -> Column:
        gap = lambda n: F.array_repeat(F.lit(None).cast("bigint"), n)
        filled = F.flatten(F.transform(m, lambda h, i: F.concat(gap(_bin(h) - F.when(i == 0, F.lit(0)).otherwise(_bin(F.get(m, i - 1)) + 1)), F.array(h))))
        return F.concat(filled, gap(BINS - F.size(filled)))

    # unsigned order by bin is not the signed order of the hash: the sign half is moved to the end
    ordered = let(F.sort_array(hashes), lambda s: F.concat(F.filter(s, lambda h: h >= 0), F.filter(s, lambda h: h < 0)))
    return let(let(ordered, firsts), spread)


def densify(bins: Column) -> Column:
    """Fill empty bins: up to TRIES hashed picks, then the filled bin of least rank for that bin."""
    pick = lambda j, t: F.pmod(F.xxhash64(j, F.lit(t)), F.lit(BINS)).cast("int")

    def fill(b: Column) -> Column:
        ranked = lambda j: F.array_min(F.transform(F.filter(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda i: F.get(b, i).isNotNull()), lambda i: F.struct(F.xxhash64(j, i, F.lit(-1)).alias("r"), F.get(b, i).alias("v"))))["v"]
        return F.transform(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda j: F.coalesce(F.get(b, j), *(F.get(b, pick(j, t)) for t in range(TRIES)), ranked(j)))

    return let(bins, fill)


def fingerprint(text: Column) -> Column:
    """The packed fingerprint of a text: BINS hexadecimal digits, or '' without words."""
    low = lambda v: F.lower(F.hex(F.pmod(v, F.lit(1 << LOW_BITS))))
    digits = lambda h: F.when(F.size(h) == 0, F.lit("")).otherwise(F.array_join(F.transform(densify(bin_minima(h)), low), ""))
    return let(shingle_hashes(F.coalesce(text, F.lit(""))), digits)


def likeness(a: Column, b: Column) -> Column:
    """Estimated Jaccard likeness of two fingerprints, corrected for chance agreement of the stored bits."""
    chance = 1.0 / (1 << LOW_BITS)
    same = F.size(F.filter(F.arrays_zip(F.split(a, "").alias("x"), F.split(b, "").alias("y")), lambda p: p["x"] == p["y"]))
    share = same / F.lit(float(BINS))
    return F.when(a == b, F.lit(1.0)).when((a == "") | (b == ""), F.lit(0.0)).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), (share - chance) / (1 - chance)))).cast("double")


def with_fingerprint(df: DataFrame, text: str = "text", out: str = "fingerprint") -> DataFrame:
    """General form: add the fingerprint of a text column; other columns stay."""
    return df.withColumn(out, fingerprint(F.col(text)))


def _range_of(value: Column, cuts: list[int]) -> Column:
    """How many cut points are at most the value (-1 for null), in two steps of about the root of their number."""
    if not cuts:
        return F.when(value.isNull(), F.lit(-1)).otherwise(F.lit(0)).cast("long")
    step = math.isqrt(len(cuts) - 1) + 1
    literal = lambda x: F.from_json(F.lit(str(x)), "array<bigint>")
    at_most = lambda x: F.size(F.filter(x, lambda c: c <= value))
    within = lambda g: F.when(g == 0, F.lit(0)).otherwise((g - 1) * step + at_most(F.slice(literal(cuts), (g - 1) * step + 1, F.lit(step))))
    return F.when(value.isNull(), F.lit(-1)).otherwise(let(at_most(literal(cuts[::step])), within)).cast("long")


def edited_fingerprints(docs: DataFrame, rows_per_range: int = 2000) -> DataFrame:
    """Fingerprint every text and its edited text, which takes its second half from the next document.

    The next document is the one before it in id order; the one after the least
    id is the greatest. Documents are dealt by ranges of ids of about
    ``rows_per_range`` documents, cut at quantiles of the ids, so outlying ids or gaps do
    not fill a range; each text is shuffled once, and only the first document
    of each range once more. Equal ids follow each other by text; a null id is least.
    """
    scratch = Scratch(docs.sparkSession, "fingerprints")
    base = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    n = base.count()
    parts = max(1, min(-(-n // rows_per_range), MOST_RANGES))
    cuts = base.agg(F.percentile_approx("doc_id", [i / parts for i in range(1, parts)], max(10_000, 4 * parts))).first()[0] if parts > 1 else None
    part = _range_of(F.col("doc_id"), sorted(set(cuts or [])))
    base = base.withColumn("part", part)
    within = Window.partitionBy("part").orderBy(F.col("doc_id").desc_nulls_last(), F.col("text").desc())
    made = base.withColumn("fingerprint", fingerprint(F.col("text")))
    seen = made.repartition(parts, "part").withColumn("next", F.lead(F.struct("text", "fingerprint")).over(within))

    # the first document of a range follows the last one of the next higher range, and the greatest follows the least
    firsts = scratch.keep(docs.select("doc_id", part.alias("part")).groupBy("part").agg(F.max("doc_id").alias("head_id")))
    order = Window.orderBy("part")  # a row for each range, not for each document
    linked = firsts.select("head_id", F.coalesce(F.lead("part").over(order), F.first("part").over(order)).alias("to_part"))
    linked = F.broadcast(linked) if small_enough(scratch.rows(firsts), 24) else linked
    heads = base.join(linked, F.col("doc_id").eqNullSafe(F.col("head_id"))).groupBy(F.col("to_part").alias("part")).agg(F.max("text").alias("head_text"))
    heads = scratch.keep(heads.withColumn("head_fingerprint", fingerprint(F.col("head_text"))))
    joined = seen.join(heads, "part", "left")
    after_text = F.coalesce(F.col("next.text"), F.col("head_text"))
    after = F.coalesce(F.col("next.fingerprint"), F.col("head_fingerprint"))
    half = F.floor(F.length("text") / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), F.length("text") - half), F.substring(after_text, F.lit(1), half))
    out = joined.select("doc_id", F.length("text").cast("long").alias("n_chars"), edited.alias("edited"), "fingerprint", after.alias("after"))
    out = out.withColumn("edited_fingerprint", fingerprint(F.col("edited"))).withColumn("edited_sha256", F.sha2("edited", 256)).drop("edited")
    return out.select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"), likeness(F.col("fingerprint"), F.col("after")).alias("near_next"))
