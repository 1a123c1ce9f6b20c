"""Numpy kernels over the UTF-8 buffer of an Arrow string column.

All kernels work on whole texts, a few megabytes at a time, so a Python
worker's memory is bounded by the largest single text and not by the batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

MASK64 = np.uint64(0xFFFFFFFFFFFFFFFF)
BASE = 0x9E3779B97F4A7C15 | 1
BASE_INVERSE = pow(BASE, -1, 1 << 64)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x7FB5D329728EA185)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


class Powers:
    """Growing tables of BASE**i and BASE**-i modulo 2**64."""

    up = np.ones(1, np.uint64)
    down = np.ones(1, np.uint64)

    @classmethod
    def upto(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = max(n, 1 << 16)
            step = np.full(size, BASE & int(MASK64), np.uint64)
            step[0] = 1
            back = np.full(size, BASE_INVERSE, np.uint64)
            back[0] = 1
            cls.up, cls.down = np.cumprod(step, dtype=np.uint64), np.cumprod(back, dtype=np.uint64)
        return cls.up[:n], cls.down[:n]


BATCH_BYTES, BATCH_ROWS = 8 << 20, 2000


def bounded_batches(spark) -> None:
    """Keep the session's Arrow batches small: whole texts differ in length by orders of magnitude.

    These are runtime settings; a session that already has smaller ones keeps them.
    """
    for name, most in (("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES), ("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)):
        now = spark.conf.get(name, None)
        digits = "".join(c for c in now or "" if c.isdigit())
        if not digits or not 0 < int(digits) <= most:
            spark.conf.set(name, str(most))


def blocks(column: pa.Array, most_bytes: int = 1 << 19) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Cut a string column into runs of rows of about ``most_bytes``.

    Yields (first row, end row, bytes, offsets of the rows in those bytes).
    Nulls count as empty.
    """
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    if not n:
        return
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    first = 0
    while first < n:
        end = int(np.searchsorted(offsets, offsets[first] + most_bytes, "right")) - 1
        end = min(max(end, first + 1), n)
        yield first, end, data[offsets[first] : offsets[end]], offsets[first : end + 1] - offsets[first]
        first = end


#: Bytes of words: ASCII letters and digits, and every byte of a non-ASCII character.
WORD = np.zeros(256, bool)
WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


def window_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of data[start:end] for many ranges, from one prefix sum."""
    up, down = Powers.upto(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[:-1], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts])


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, row of each word); words never cross rows."""
    if not len(data):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    inside = WORD[data]
    edges = offsets[1:-1][(offsets[1:-1] > 0) & (offsets[1:-1] < len(data))]
    before = np.zeros(len(data), bool)
    before[1:] = inside[:-1]
    before[edges] = False
    after = np.zeros(len(data), bool)
    after[:-1] = inside[1:]
    after[edges - 1] = False
    starts, ends = np.flatnonzero(inside & ~before), np.flatnonzero(inside & ~after) + 1
    return window_hash(data, starts, ends), np.searchsorted(offsets, starts, "right") - 1


def shingles(data: np.ndarray, offsets: np.ndarray, size: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(hash, row) of every run of ``size`` words; a shorter row is one shingle of all its words."""
    h, row = words(data, offsets)
    if not len(h):
        return h, row
    count = np.bincount(row, minlength=len(offsets) - 1)
    first = np.concatenate([[0], np.cumsum(count)[:-1]])
    have = np.minimum(count, size)
    at = np.flatnonzero(np.arange(len(h)) + have[row] <= (first + count)[row])
    at = at[(count[row[at]] >= size) | (at == first[row[at]])]
    total = np.zeros(len(at), np.uint64)
    for j in range(size):
        there = have[row[at]] > j
        total[there] = mix(total[there] + h[at[there] + j] + np.uint64(j + 1))
    return total, row[at]


def gram_sums(data: np.ndarray, offsets: np.ndarray, sizes: tuple[int, ...], bits: int, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sum of ``table`` rows over the hashed byte n-grams of each row, and the number of n-grams."""
    rows, width = len(offsets) - 1, table.shape[1]
    total, n = np.zeros((rows, width)), np.zeros(rows)
    for size in sizes:
        bucket, starts, counts = grams(data, offsets, size, bits)
        live = counts > 0
        if not live.any():
            continue
        picked = table[bucket]
        at = starts[live]
        total[live] += np.add.reduceat(picked, at, axis=0, dtype=np.float64)
        n += counts
    return total, n


def grams(data: np.ndarray, offsets: np.ndarray, size: int, bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash buckets of all byte n-grams inside rows, with each row's start and count among them."""
    counts = np.maximum(np.diff(offsets) - size + 1, 0)
    starts = np.cumsum(counts) - counts
    if len(data) < size:
        return np.zeros(0, np.int64), starts, np.zeros_like(counts)
    value = np.zeros(len(data) - size + 1, np.uint32)
    for j in range(size):
        value = value * np.uint32(257) + data[j : len(data) - size + 1 + j]
    value = (value + np.uint32(size)) * np.uint32(0x9E3779B1)
    value ^= value >> np.uint32(15)
    value *= np.uint32(0x85EBCA77)
    bucket = (value >> np.uint32(32 - bits)).astype(np.int64)
    if counts.sum() != len(bucket):
        inside = np.zeros(len(bucket) + 1, np.int32)
        live = counts > 0
        np.add.at(inside, offsets[:-1][live], 1)
        np.add.at(inside, offsets[:-1][live] + counts[live], -1)
        bucket = bucket[np.cumsum(inside[:-1]) > 0]
    return bucket, starts, counts
