"""Exact deduplication by progressive refinement.

Level 1 groups by length, level 2 by length and a hash of the first
characters, level 3 by a full hash. Only rows whose group still has another
member go on to the next level, so full content is read for surviving groups
alone. Groups are counted by partial aggregation (a hot group is one row a
task), and texts are never shuffled.

Null counts as empty; A-Z are lower-cased, nothing else. Of equal texts the
greatest doc_id stays; a null doc_id is least. Repeated rows of one doc_id count in
``group_size`` and share the answer; ``drop_copies`` leaves one of them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kroutes.llm.arrays import packed, unpacked
from kroutes.plans.lineage import Scratch, small_enough

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
PREFIX_CHARS = 64


def normalised(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def duplicate_groups(docs: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """Groups of two rows or more: (len, head, digest, keep_id, group_size, rows_of_keep)."""
    scratch = scratch or Scratch(docs.sparkSession, "exact-dedup")
    text = normalised(F.col("text"))
    probe = docs.select(F.octet_length(text).alias("len"), F.xxhash64(F.substring(text, 1, PREFIX_CHARS)).alias("head"))
    levels = probe.groupBy("len", "head").agg(F.count(F.lit(1)).alias("n"))  # both levels from one small aggregate
    alike = levels.groupBy("len").agg(F.sum("n").alias("same_len")).where("same_len > 1").select("len")
    narrow = scratch.keep(levels.join(alike, "len", "left_semi").where("n > 1").select("len", "head"))
    survivors = F.broadcast(narrow) if small_enough(scratch.rows(narrow), 24) else narrow
    full = docs.select("doc_id", F.octet_length(text).alias("len"), F.xxhash64(F.substring(text, 1, PREFIX_CHARS)).alias("head"), text.alias("body"))
    if survivors is narrow:
        # too many groups to broadcast: the digest is made at the scan, so that it is shuffled and not the text
        full = full.withColumn("digest", F.sha2("body", 256)).drop("body").join(survivors, ["len", "head"], "left_semi")
    else:
        full = full.join(survivors, ["len", "head"], "left_semi").withColumn("digest", F.sha2("body", 256)).drop("body")
    by_id = full.groupBy("len", "head", "digest", "doc_id").agg(F.count(F.lit(1)).alias("c"))
    groups = by_id.groupBy("len", "head", "digest").agg(F.max(F.struct("doc_id", "c")).alias("top"), F.sum("c").alias("group_size"))
    return groups.where("group_size > 1").select("len", "head", "digest", F.col("top.doc_id").alias("keep_id"), "group_size", F.col("top.c").alias("rows_of_keep"))


def _answered(rows: DataFrame, groups: DataFrame, scratch: Scratch) -> DataFrame:
    """rows (with ``sha``) left-joined with groups (with ``digest``, ``group_size``).

    Beyond the broadcast bound rows are shuffled by digest. A group of over a thousandth of the grouped rows
    would then fill one task; there are a thousand of these at most, so they are joined by broadcast and
    their rows are kept out of the shuffle's groups by a key of their own.
    """
    if small_enough(scratch.rows(groups), 96):
        return rows.join(F.broadcast(groups), F.col("sha") == F.col("digest"), "left")
    share = groups.agg(F.sum("group_size")).first()[0] // 1000
    names = [c for c in groups.columns if c != "digest"]
    hot = groups.where(F.col("group_size") > share).select(F.col("digest").alias("hot"), *(F.col(c).alias(f"hot_{c}") for c in names))
    marked = rows.join(F.broadcast(hot), F.col("sha") == F.col("hot"), "left")
    spread = F.when(F.col("hot").isNull(), F.col("sha")).otherwise(F.concat(F.lit("hot:"), F.xxhash64("doc_id").cast("string")))
    rest = groups.where(F.col("group_size") <= share)
    joined = marked.withColumn("key", spread).join(rest, F.col("key") == F.col("digest"), "left").withColumn("digest", F.coalesce("digest", "hot"))
    return joined.select(*rows.columns, "digest", *(F.coalesce(c, f"hot_{c}").alias(c) for c in names))


def exact_duplicates(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    scratch = Scratch(docs.sparkSession, "exact-dedup")
    groups = scratch.keep(duplicate_groups(docs, scratch).select("digest", "keep_id", "group_size"))
    rows = docs.select("doc_id", F.sha2(normalised(F.col("text")), 256).alias("sha"))
    joined = _answered(rows, groups, scratch)
    keep = F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id"))
    return joined.select("doc_id", keep.alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"), keep.eqNullSafe(F.col("doc_id")).alias("kept"), F.col("sha").alias("text_sha256"))


def drop_copies(docs: DataFrame) -> DataFrame:
    """The documents that stay, with all their columns. Texts are shuffled only for repeated rows of a kept doc_id.

    Columns of any name are carried inside one struct, so none can clash. Of repeated rows of a kept
    doc_id with equal texts one stays, whichever; all other columns are that row's.
    """
    scratch = Scratch(docs.sparkSession, "exact-dedup")
    groups = scratch.keep(duplicate_groups(docs, scratch).select("digest", "keep_id", "rows_of_keep", "group_size"))
    if not scratch.rows(groups):
        return docs
    rows = docs.select("doc_id", packed(docs).alias("own"), F.sha2(normalised(F.col("text")), 256).alias("sha"))
    joined = _answered(rows, groups, scratch)
    kept = joined.where(F.col("digest").isNull() | F.col("doc_id").eqNullSafe(F.col("keep_id")))
    out = kept
    if not groups.where("rows_of_keep > 1").isEmpty():
        once = kept.where(F.col("rows_of_keep").isNull() | (F.col("rows_of_keep") == 1))
        out = once.unionByName(kept.where(F.col("rows_of_keep") > 1).dropDuplicates(["doc_id", "sha"]))
    return unpacked(out, "own", docs.columns)
