"""URL filters: exact membership of URL keys by a cascade of Bloom filters.

A list of keys and the complete universe of keys that the corpus can ask about
are known when the filter is built. Level 1 encodes the listed keys; level 2
encodes the corpus keys that level 1 accepts wrongly; level 3 the listed keys
that level 2 accepts wrongly; and so on until a level has no false positive.
The first level that refuses a key decides it, so every key of the universe is
decided exactly, without a join. Only DataFrame functions are used.

A level is one literal of at most ``most_bits``. A longer list is decided by
joins over the distinct keys of the corpus instead, with the same answers.

Null or malformed urls have an empty host and path, fit no rule and get the
default verdict. An empty table gives an empty result; an empty list accepts
nothing. Repeated rows and null page_ids are each judged. Extra columns are ignored by ``judge``.
"""

from __future__ import annotations

import json
import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kroutes.llm.arrays import let
from kroutes.plans.lineage import Scratch, small_enough

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
MOST_BITS = 1 << 22


def host_path(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null or a url without ``://``."""
    parts = r"^(?s).*?://([^/?#]*)([^?#]*)"
    text = F.coalesce(url, F.lit(""))
    return F.translate(F.regexp_extract(text, parts, 1), UPPER, LOWER), F.regexp_extract(text, parts, 2)


@dataclass(frozen=True)
class Level:
    words: tuple[int, ...]
    hashes: int
    seed: int

    def holds(self, key: Column) -> Column:
        """Whether every probed bit of the key is set."""
        bits = 64 * len(self.words)
        table = F.from_json(F.lit(str(list(self.words))), "array<bigint>")  # folded to one literal by the optimizer

        def probes(held: Column) -> Column:
            answer = F.lit(True)
            for i in range(self.hashes):
                at = F.pmod(F.xxhash64(key, F.lit(self.seed * 64 + i)), F.lit(bits))
                word = F.get(held, F.shiftright(at, 6).cast("int"))
                answer = answer & (F.call_function("shiftright", word, F.pmod(at, F.lit(64)).cast("int")).bitwiseAND(F.lit(1)) == 1)
            return answer

        return let(table, probes)


@dataclass(frozen=True)
class Cascade:
    levels: tuple[Level, ...]

    def contains(self, key: Column) -> Column:
        """Exact for every key of the universe that the cascade was built over."""
        answer = F.lit(len(self.levels) % 2 == 1)
        for depth in range(len(self.levels) - 1, -1, -1):
            answer = F.when(~self.levels[depth].holds(key), F.lit(depth % 2 == 1)).otherwise(answer)
        return F.when(key.isNull(), False).otherwise(answer)

    @property
    def bits(self) -> int:
        return sum(64 * len(x.words) for x in self.levels)


class TooLong(ValueError):
    """A list whose level would be over the bound of a literal."""


def build_level(keys: DataFrame, n: int, rate: float, seed: int, most_bits: int) -> Level:
    """One Bloom filter over the column ``key``. Its size is computed from the counted keys and checked."""
    bits = max(64, 64 * math.ceil(-n * math.log(rate) / math.log(2) ** 2 / 64))
    if bits > most_bits:
        raise TooLong(f"a level of {bits} bits is over the bound of {most_bits}")
    hashes = max(1, min(16, round(bits / max(n, 1) * math.log(2))))
    probes = F.array(*(F.pmod(F.xxhash64("key", F.lit(seed * 64 + i)), F.lit(bits)) for i in range(hashes)))
    set_bits = keys.select(F.explode(probes).alias("at")).select(F.shiftright("at", 6).alias("word"), F.pmod("at", F.lit(64)).alias("b"))
    found = set_bits.groupBy("word").agg(F.bit_or(F.expr("shiftleft(1L, cast(b as int))")).alias("bits")).collect()  # at most bits/64 rows
    words = [0] * (bits // 64)
    for r in found:
        words[r["word"]] = r["bits"]
    return Level(tuple(words), hashes, seed)


def build_cascade(listed: DataFrame, universe: DataFrame, universe_rows: int, most_bits: int = MOST_BITS, scratch=None) -> Cascade:
    """A cascade for the keys ``listed.key``, exact over ``universe.key``.

    The first level's error rate is the list's share of the universe, so the
    second level holds about as many keys as the list and the deeper ones
    shrink geometrically. ``scratch`` keeps the one table of false positives.
    """
    scratch = scratch or Scratch(universe.sparkSession, "cascade")
    listed = scratch.keep(listed.select("key").where("key is not null").distinct())
    n = scratch.rows(listed)
    if not n:
        return Cascade(())
    rate = min(0.5, max(1e-6, n / (math.sqrt(2) * max(universe_rows, n + 1))))
    levels = [build_level(listed, n, rate, 0, most_bits)]
    wrong = universe.select("key").where("key is not null").where(levels[0].holds(F.col("key"))).distinct().join(listed, "key", "left_anti")
    sides = [listed, scratch.keep(wrong)]  # the keys a level must refuse next: corpus keys, then listed ones, in turns
    while (n := scratch.rows(sides[1])) and len(levels) < 64:
        levels.append(build_level(sides[1], n, 0.5, len(levels), most_bits))
        passed = scratch.keep(sides[0].where(levels[-1].holds(F.col("key"))))
        sides = [sides[1], passed]
    if n:
        raise RuntimeError("the cascade did not close")
    return Cascade(tuple(levels))


def listed_by_join(rows: DataFrame, listed: DataFrame, keys: str, out: str, scratch: Scratch) -> DataFrame:
    """The way for lists over the bound: add ``out``, the first of the array column ``keys`` that is listed.

    The corpus's distinct keys meet the list once. The distinct key arrays get their answers there, and the
    rows get theirs by array: arrays of over a thousandth of the rows (a thousand at most) by broadcast,
    the others by a shuffled join, so one frequent host does not fill a task.
    """
    seen = scratch.keep(rows.groupBy(keys).agg(F.count(F.lit(1)).alias("n")))
    hits = seen.select(F.explode(keys).alias("key")).distinct().join(listed.select("key").distinct(), "key", "left_semi")
    each = seen.select(keys, "n", F.posexplode(keys).alias("at", "key")).join(hits, "key")
    known = scratch.keep(each.groupBy(keys).agg(F.min(F.struct("at", "key"))["key"].alias(out), F.max("n").alias("n")))
    if small_enough(scratch.rows(known), 256):
        return rows.join(F.broadcast(known.drop("n")), keys, "left")
    share = seen.agg(F.sum("n")).first()[0] // 1000
    hot = seen.where(F.col("n") > share).join(known.drop("n"), keys, "left").select(F.col(keys).alias("hot_keys"), F.col(out).alias("hot_out"))
    marked = rows.join(F.broadcast(hot), F.col(keys) == F.col("hot_keys"), "left")
    own = F.when(F.col("hot_keys").isNull(), F.col(keys)).otherwise(F.array(F.concat(F.lit("hot:"), F.uuid())))
    rest = known.where(F.col("n") <= share).select(F.col(keys).alias("rest_keys"), out)
    joined = marked.withColumn("own_keys", own).join(rest, F.col("own_keys") == F.col("rest_keys"), "left")
    return joined.select(*rows.columns, F.coalesce(out, "hot_out").alias(out))


def candidate_keys(host: Column, path: Column, labels: list[int], lengths: list[int]) -> Column:
    """Keys ``suffix + path prefix`` that a rule could have, longest first.

    Only suffixes of as many labels, and prefixes as long, as some rule has.
    """
    parts = F.split(host, r"\.", -1)
    keys = []
    for k in labels:
        suffix = F.when(F.size(parts) >= k, F.array_join(F.slice(parts, -k, k), "."))
        keys += [F.when(F.length(path) >= n, F.concat(suffix, F.substring(path, 1, n))) for n in lengths]
    found = F.array_compact(F.array_distinct(F.array(*keys)))
    return F.array_sort(found, lambda a, b: F.when(F.length(a) != F.length(b), F.length(b) - F.length(a)).when(a < b, F.lit(-1)).when(a > b, F.lit(1)).otherwise(F.lit(0)))


def listing(spark: SparkSession, names: list[str] | DataFrame) -> DataFrame:
    """The distinct listed keys as a table; a Python list becomes one literal."""
    if isinstance(names, DataFrame):
        return names.select("key").where("key is not null").distinct()
    return spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(names)), "array<string>")).alias("key")).distinct()


def judge(spark: SparkSession, pages: DataFrame, rules: list[tuple[str, str]], blocked_hosts: list[str] | DataFrame, default: str = "allow", most_bits: int = MOST_BITS) -> DataFrame:
    """Judge every page url: (page_id, host, path, rule, verdict, listed_key).

    ``rules`` are (verdict, host + path prefix); the longest that fits a url
    decides. Other urls are blocked if their host or a parent domain is in
    ``blocked_hosts`` (names, or a table with a column ``key``), and get ``default`` otherwise. The lists
    are held in cascades over all keys that the pages' urls have, or joined if a level would be over ``most_bits``.
    """
    scratch = Scratch(spark, "url-filters")
    host, path = host_path(F.col("url"))
    cut = pages.select("page_id", host.alias("host"), path.alias("path"))
    shapes = [(r.split("/")[0].count(".") + 1, len(r) - len(r.split("/")[0])) for _, r in rules]
    labels, lengths = sorted({x for x, _ in shapes}, reverse=True), sorted({x for _, x in shapes}, reverse=True)
    hosts = listing(spark, blocked_hosts)
    if isinstance(blocked_hosts, DataFrame):
        depth = F.size(F.split("key", r"\."))
        host_labels = sorted((r[0] for r in hosts.select(depth).distinct().collect()), reverse=True)  # a row for each number of labels
    else:
        host_labels = sorted({h.count(".") + 1 for h in blocked_hosts}, reverse=True)
    none = F.array().cast("array<string>")
    keyed = cut.withColumn("rule_keys", candidate_keys(F.col("host"), F.col("path"), labels, lengths) if rules else none)
    keyed = keyed.withColumn("host_keys", candidate_keys(F.col("host"), F.lit(""), host_labels, [0]) if host_labels else none)
    rows = pages.count()

    def first_listed(frame: DataFrame, listed: DataFrame, column: str, out: str) -> DataFrame:
        """The longest key of ``column`` that is listed."""
        try:
            cascade = build_cascade(listed, keyed.select(F.explode(column).alias("key")), rows, most_bits, scratch)
        except TooLong:
            return listed_by_join(frame, listed, column, out, scratch)
        return frame.withColumn(out, F.get(F.filter(column, cascade.contains), F.lit(0)))

    fits = keyed
    for verdict, out in (("block", "b"), ("allow", "a")):
        fits = first_listed(fits, listing(spark, [r for v, r in rules if v == verdict]), "rule_keys", out)
    fits = first_listed(fits, hosts, "host_keys", "listed_key")
    ruled_by_allow = F.coalesce(F.length("a") > F.length("b"), F.col("b").isNull())
    return fits.select(
        "page_id", "host", "path",
        F.when(ruled_by_allow, F.col("a")).otherwise(F.col("b")).alias("rule"),
        F.when(F.col("a").isNotNull() & ruled_by_allow, F.lit("allow")).when(F.col("b").isNotNull(), F.lit("block")).when(F.col("listed_key").isNotNull(), F.lit("block")).otherwise(F.lit(default)).alias("verdict"),
        "listed_key",
    )
