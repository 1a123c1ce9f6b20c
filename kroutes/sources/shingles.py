"""Classes of shared shingles: the digests of all texts are packed and dealt by value, once."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

WIDTH, DIGEST = 5, 6  # words of a shingle, bytes of its digest
PACK, PART = 1_000_000, 1_000_000  # digests packed at a time, and for a task of the deal
CHARS = 6  # of a word and the space after it, to size the deal
NO_ID = np.iinfo(np.int64).min
PACKED = "part int, total boolean, first long, wide int, ids binary, digests binary"
FOUND = "doc_id long, class long, hub long, both long"


def digests(text: bytes) -> np.ndarray:
    """The different digests of a text's shingles, rising. Words are parted as by the pattern ``\\s+``, so a space at an end leaves an empty word there."""
    words = text.split()
    if text[:1].isspace():
        words.insert(0, b"")
    if text[-1:].isspace():
        words.append(b"")
    if len(words) < WIDTH:
        return np.empty(0, np.int64)
    line, md5 = b" ".join(words), hashlib.md5
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    begins = np.append(0, ends[:-1] + 1)
    made = b"".join([md5(line[a:b]).digest() for a, b in zip(begins[: 1 - WIDTH].tolist(), ends[WIDTH - 1 :].tolist(), strict=True)])
    return np.unique(_value(np.frombuffer(made, np.uint8).reshape(-1, 16)[:, :DIGEST]))


def _value(raw: np.ndarray) -> np.ndarray:
    """Numbers of big-endian digests (rows of bytes)."""
    full = np.zeros((len(raw), 8), np.uint8)
    full[:, 8 - DIGEST :] = raw
    return full.view(">i8").ravel().astype(np.int64)


def _bytes(values: np.ndarray) -> bytes:
    return values.astype(">i8").view(np.uint8).reshape(-1, 8)[:, 8 - DIGEST :].tobytes()


def _pack(part: int, total: bool, ids: np.ndarray, values: bytes) -> dict:
    """``ids`` rise, so their steps are small."""
    steps = np.diff(ids, prepend=ids[:1])
    wide = next(w for w in (1, 2, 4, 8) if w == 8 or int(steps.max()) < 1 << 8 * w and int(steps.min()) >= 0)
    return {"part": part, "total": total, "first": int(ids[0]), "wide": wide, "ids": steps.astype(f"u{wide}").tobytes(), "digests": values}


def _ids(first: int, wide: int, ids: bytes) -> np.ndarray:
    return first + np.cumsum(np.frombuffer(ids, f"u{wide}").astype(np.int64))


def _mixed(x: np.ndarray) -> np.ndarray:
    """Hashes of 64-bit numbers."""
    x = x.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15)
    for shift, by in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(by)
    return x ^ (x >> np.uint64(31))


def _dealt(ids: list[int], values: list[np.ndarray], parts: int) -> Iterator[dict]:
    """Digests of some texts by part, and how many each text has."""
    order = np.argsort(np.array(ids, np.int64), kind="stable")
    size = np.array([len(values[i]) for i in order], np.int64)
    own = np.array(ids, np.int64)[order]
    yield _pack(int(_mixed(own[:1])[0] % np.uint64(parts)), True, own, size.tobytes())
    value, held = np.concatenate([values[i] for i in order]), np.repeat(own, size)
    part = value % parts
    by = np.argsort(part, kind="stable")
    value, held, part = value[by], held[by], part[by]
    at = np.flatnonzero(np.diff(part, prepend=-1))
    for a, b in zip(at, np.append(at[1:], len(part)), strict=True):
        yield _pack(int(part[a]), False, held[a:b], _bytes(value[a:b]))


def classed(value: np.ndarray, held: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(id, class, least digest, number of digests) of the digests ``value`` that several rows of ``held`` have; those held by the same rows are one class.

    A class is named by its number of rows and a sum of their hashes.
    """
    by = np.argsort(value, kind="stable")
    value, held = value[by], held[by]
    at = np.flatnonzero(np.diff(value, prepend=-1))
    count = np.diff(np.append(at, len(value)))
    name = _mixed(np.add.reduceat(_mixed(held), at) + _mixed(count)) if len(at) else np.empty(0, np.uint64)
    shared = np.repeat(count > 1, count)
    value, held, name = value[shared], held[shared], np.repeat(name, count)[shared].view(np.int64)
    by = np.lexsort((value, name, held))
    value, held, name = value[by], held[by], name[by]
    new = np.flatnonzero((np.diff(held, prepend=0) != 0) | (np.diff(name, prepend=0) != 0) | (np.arange(len(held)) == 0))
    return held[new], name[new], value[new], np.diff(np.append(new, len(held)))


def shared_classes(docs: DataFrame) -> DataFrame:
    """(doc_id, n, hub, both): the classes of shingles that the same documents share, named by their least digest. ``docs``: doc_id, text.

    ``n`` is the number of a document's different shingles, ``both`` of those in the class. All shingles of a class are held by each of its
    documents, so a document's least digest of a class is the class's. A shingle is hashed once and shuffled as a digest and a step of ids.
    """
    spark = docs.sparkSession
    chars = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    parts = max(spark.sparkContext.defaultParallelism, chars // CHARS // PART + 1)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, values, size = [], [], 0
        for b in batches:
            for i, text in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()), strict=True):
                found = digests(text.as_py())
                if len(found):
                    ids.append(i)
                    values.append(found)
                    size += len(found)
                if size >= PACK:
                    yield pa.RecordBatch.from_pylist(list(_dealt(ids, values, parts)), schema)
                    ids, values, size = [], [], 0
        if ids:
            yield pa.RecordBatch.from_pylist(list(_dealt(ids, values, parts)), schema)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        value, held = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for b in batches:
            for r in b.to_pylist():
                ids = _ids(r["first"], r["wide"], r["ids"])
                if r["total"]:
                    none = pa.nulls(len(ids), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(ids), none, none, pa.array(np.frombuffer(r["digests"], np.int64))], names=["doc_id", "class", "hub", "both"])
                else:
                    value.append(_value(np.frombuffer(r["digests"], np.uint8).reshape(-1, DIGEST)))
                    held.append(ids)
        found = classed(np.concatenate(value), np.concatenate(held))
        for i in range(0, len(found[0]), 20_000):
            yield pa.RecordBatch.from_arrays([pa.array(x[i : i + 20_000]) for x in found], names=["doc_id", "class", "hub", "both"])

    schema = pa.schema([("part", pa.int32()), ("total", pa.bool_()), ("first", pa.int64()), ("wide", pa.int32()), ("ids", pa.binary()), ("digests", pa.binary())])
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(int(NO_ID))).alias("doc_id"), F.lower(F.coalesce("text", F.lit(""))).alias("text"))
    met = rows.mapInArrow(pack, PACKED).repartition(parts, "part").mapInArrow(meet, FOUND).where(F.col("doc_id") != int(NO_ID))
    each = met.repartition("doc_id").groupBy("doc_id", "class").agg(F.min("hub").alias("hub"), F.sum("both").alias("both"))
    total = F.max(F.when(F.col("class").isNull(), F.col("both"))).over(Window.partitionBy("doc_id"))
    return each.withColumn("n", total).where("class is not null").select("doc_id", "n", "hub", "both")
