"""Column expressions used by the route operators; all stay inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def sample_key(tag: str, node: Column) -> Column:
    """A sampling order that every SQL engine computes alike."""
    return F.md5(F.concat(F.lit(f"{tag}:"), node.cast("string")).cast("binary"))


def route_text(path: Column) -> Column:
    return F.array_join(F.transform(path, lambda x: x.cast("string")), ">")


def pair_floor(to_vector: Column, from_vector: Column) -> Column:
    """Largest landmark difference ``to - from``, at least 0; unreachable entries (null) say nothing.

    Valid for any landmark table of distances *from* landmarks: the triangle
    inequality bounds the distance between the two nodes from below.
    """
    return F.aggregate(F.zip_with(to_vector, from_vector, lambda a, b: a - b), F.lit(0).cast("long"), lambda acc, x: F.greatest(acc, F.coalesce(x, F.lit(0).cast("long"))))


def allowed(prefix: Column, banned: Column, dst: Column) -> Column:
    """Admissible next node of a slice: not on the prefix and not banned."""
    return ~F.array_contains(prefix, dst) & ~F.array_contains(banned, dst)


def canonical(length: Column, hops: Column, path: Column) -> Column:
    """The total order of routes: length, hops, then nodes."""
    return F.struct(length.alias("length"), hops.alias("hops"), path.alias("path"))
