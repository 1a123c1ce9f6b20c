"""Column helpers of the native operators: shared values, scans over arrays, pieces of long texts, whole rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLOCK, CHUNK = 256, 4096


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluate ``value`` once and use it many times inside ``body``."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def packed(df: DataFrame) -> Column:
    """All columns of a frame as one struct, so that an operator's own columns cannot clash with them."""
    return F.struct(*(F.col(quoted(c)) for c in df.columns))


def unpacked(df: DataFrame, column: str, names: list[str]) -> DataFrame:
    return df.select(*(F.col(column).getField(c).alias(c) for c in names))


def scan(values: Column, zero: int, op: Callable[[Column, Column], Column]) -> Column:
    """Exclusive scan of an array of longs: element i is ``op`` over ``zero`` and all values before i.

    An array that a fold extends is copied at each step, so the fold runs inside blocks; ``op`` must be
    associative with ``zero`` as its neutral element. Null for a null array, empty for an empty one.
    """
    start = F.lit(zero).cast("bigint")
    none = F.array().cast("array<bigint>")

    def run(items: Column, first: Column) -> Column:
        held = F.struct(first.alias("at"), none.alias("out"))
        return F.aggregate(items, held, lambda acc, x: F.struct(op(acc["at"], x).alias("at"), F.array_append(acc["out"], acc["at"]).alias("out")))["out"]

    def blocked(v: Column) -> Column:
        last = F.floor((F.size(v) - 1) / BLOCK).cast("int")
        parts = F.transform(F.sequence(F.lit(0), last), lambda b: F.slice(v, b * BLOCK + 1, F.lit(BLOCK)))
        totals = lambda p: F.transform(p, lambda x: F.aggregate(x, start, op))
        many = let(parts, lambda p: F.flatten(F.zip_with(p, run(totals(p), start), run)))
        return F.when(F.size(v) == 0, none).when(F.size(v) <= BLOCK, run(v, start)).otherwise(many)

    return let(F.transform(values, lambda x: x.cast("bigint")), blocked)


def chunked(text: Column) -> Column:
    """The text in pieces of CHUNK code points, found in one pass."""
    return F.when(F.length(text) <= CHUNK, F.array(text)).otherwise(F.regexp_extract_all(text, F.lit(rf"(?s).{{1,{CHUNK}}}"), F.lit(0)))


def between(chunks: Column, start: Column, end: Column) -> Column:
    """Code points [start, end) of a chunked text; reads only the chunks that hold them."""
    first, last = F.floor(start / CHUNK).cast("int"), F.floor((end - 1) / CHUNK).cast("int")
    held = F.array_join(F.slice(chunks, first + 1, last - first + 1), "")
    return F.when(end > start, F.substring(held, (start - first * CHUNK + 1).cast("int"), (end - start).cast("int"))).otherwise(F.lit(""))
