"""BPE encoding and decoding with content-defined chunk reuse.

A text is cut where a rolling hash of its last bytes hits a mask, be it inside a
word. Equal passages of different documents so give equal chunks, which are
encoded once and then taken from a store. The store lives in the Python worker, is
shared by all documents of all tasks that the worker runs, and is bounded by
``STORE_BYTES`` (two generations).

A blank before an ASCII letter always begins a new word of the vocabulary's split
pattern, whatever stands around it. The ids between the first and the last such
place of a chunk are therefore the same in every text. What lies between the last
one of a chunk and the first one of a later chunk is a join: its parts were encoded
apart, and if encoding it whole gives other ids, it is repaired by these. A join
grows until both its ends are such places, so every join agrees exactly with the
text as a whole.

The result is the one of the tokenizers library for the same vocabulary. The
rank file of the vocabulary is used, with the special token recognised in
texts, as that library does by default. Null counts as empty (no ids). Texts
of any length are encoded whole. Repeated rows and rows of a null key are each
encoded; other columns are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kroutes.llm.textkit import bounded_batches, Powers, blocks, mix

SPECIAL = "<|endoftext|>"
WINDOW, MASK = 24, 127  # a hit each 128 places on average
STORE_BYTES = 48 << 20
LETTER = np.zeros(256, bool)
LETTER[[*range(65, 91), *range(97, 123)]] = True


def cuts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Chunk boundaries inside ``data``: the first character boundary at or after each rolling-hash hit."""
    if len(data) <= WINDOW + 1:
        return np.zeros(0, np.int64)
    up, down = Powers.upto(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[:-1], out=sums[1:])
    rolling = mix((sums[WINDOW:] - sums[:-WINDOW]) * down[: len(data) + 1 - WINDOW])
    hits = np.flatnonzero((rolling & np.uint64(MASK)) == 0) + WINDOW
    heads = np.flatnonzero((data & 0xC0) != 0x80)
    at = np.searchsorted(heads, hits)
    found = np.unique(heads[at[at < len(heads)]])
    return found[~np.isin(found, offsets)]


def word_starts(data: np.ndarray) -> np.ndarray:
    """Places where a word begins in any context: blanks before an ASCII letter."""
    return np.flatnonzero((data[:-1] == 32) & LETTER[data[1:]])


class Chunk:
    """Ids of a chunk: those before its first sure word start (head), after its last one (tail), and between.

    A chunk without such a place is all head. ``text`` and ids of head and tail are what joins are made of.
    """

    __slots__ = ("head", "head_ids", "core_ids", "tail", "tail_ids")

    def __init__(self, head: bytes, head_ids: list[int], core_ids: list[int] | None, tail: bytes, tail_ids: list[int]):
        self.head, self.head_ids, self.core_ids, self.tail, self.tail_ids = head, head_ids, core_ids, tail, tail_ids

    def __len__(self) -> int:
        return len(self.head_ids) + len(self.core_ids or ()) + len(self.tail_ids)


class Store:
    """Chunk -> value, bounded: when the young generation is full, the old one goes."""

    def __init__(self, most: int):
        self.most, self.size, self.young, self.old = most, 0, {}, {}

    def get(self, key: bytes):
        found = self.young.get(key)
        if found is None and (found := self.old.get(key)) is not None:
            self.put(key, found)
        return found

    def put(self, key: bytes, value: list[int] | Chunk) -> None:
        if self.size > self.most // 2:
            self.old, self.young, self.size = self.young, {}, 0
        self.young[key] = value
        self.size += 400 + 2 * len(key) + 8 * len(value)


class Codec:
    def __init__(self, ranks_path: str):
        from kroutes import _tokenizer_assets
        import tiktoken

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.raw = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={SPECIAL: len(ranks)})
        self.store, self.joined = Store(STORE_BYTES), Store(STORE_BYTES // 4)
        self.encoded_bytes = self.reused_bytes = self.joins = self.repairs = 0

    def plain(self, text: str) -> list[int]:
        return self.raw.encode(text, allowed_special="all")

    def chunk(self, raw: bytes, first: int, last: int) -> Chunk:
        """The chunk's ids; its sure word starts lie from ``first`` to ``last`` (first < 0: it has none)."""
        found = self.store.get(raw)
        if found is not None:
            self.reused_bytes += len(raw)
            return found
        self.encoded_bytes += len(raw)
        if first < 0:
            found = Chunk(raw, self.plain(raw.decode()), None, b"", [])
        else:
            head, tail = raw[:first], raw[last:]
            found = Chunk(head, self.plain(head.decode()) if head else [], self.plain(raw[first:last].decode()) if last > first else [], tail, self.plain(tail.decode()))
        self.store.put(raw, found)
        return found

    def join(self, parts: list[tuple[bytes, list[int]]]) -> list[int]:
        """Ids of parts that stand side by side between two sure word starts."""
        parts = [p for p in parts if p[0]]
        if len(parts) < 2:
            return parts[0][1] if parts else []
        self.joins += 1
        whole = b"".join(p[0] for p in parts)
        ids = self.joined.get(whole)
        if ids is None:
            ids = self.plain(whole.decode())
            self.joined.put(whole, ids)
        if ids != [i for p in parts for i in p[1]]:
            self.repairs += 1
        return ids

    def stitch(self, chunks: Iterable[Chunk]) -> list[int]:
        """Ids of the concatenated chunks."""
        ids: list[int] = []
        open_parts: list[tuple[bytes, list[int]]] = []
        for c in chunks:
            open_parts.append((c.head, c.head_ids))
            if c.core_ids is not None:
                ids += self.join(open_parts)
                ids += c.core_ids
                open_parts = [(c.tail, c.tail_ids)]
        return ids + self.join(open_parts)

    def encode(self, column: pa.Array) -> Iterator[tuple[int, list[int]]]:
        """(row, ids) of a string column."""
        for first, end, data, offsets in blocks(column):
            raw, starts = data.tobytes(), word_starts(data)
            bounds = np.unique(np.concatenate([offsets, cuts(data, offsets)]))
            # the first and last sure word start of every chunk, both bytes of which lie inside
            low = np.searchsorted(starts, bounds[:-1])
            high = np.searchsorted(starts, bounds[1:] - 1) - 1
            some = low <= high
            begin = np.where(some, starts[np.minimum(low, len(starts) - 1)] - bounds[:-1], -1).tolist() if len(starts) else [-1] * (len(bounds) - 1)
            stop = np.where(some, starts[np.maximum(high, 0)] - bounds[:-1], -1).tolist() if len(starts) else begin
            at, bounds = np.searchsorted(bounds, offsets).tolist(), bounds.tolist()
            for i in range(end - first):
                yield first + i, self.stitch(self.chunk(raw[bounds[j] : bounds[j + 1]], begin[j], stop[j]) for j in range(at[i], at[i + 1]))

    def decode(self, ids: list[int]) -> bytes:
        return self.raw.decode_bytes(ids)


@lru_cache(1)
def codec(ranks_path: str) -> Codec:
    """The worker's codec; it outlives tasks, so the store is shared between them."""
    return Codec(ranks_path)


def encode(df: DataFrame, ranks_path: str, text: str = "text", key: str = "doc_id") -> DataFrame:
    """General form: (key, ids array<int>) of a text column."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = [x for _, x in codec(ranks_path).encode(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.list_(pa.int32()))], [key, "ids"])

    kind = df.schema[key].dataType.simpleString()
    return df.select(key, F.coalesce(text, F.lit("")).alias("text")).mapInArrow(run, f"{key} {kind}, ids array<int>")


def decode(df: DataFrame, ranks_path: str, ids: str = "ids", key: str = "doc_id") -> DataFrame:
    """General form: (key, text) of an id column; bytes that are not UTF-8 become the replacement character."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [codec(ranks_path).decode(x or []).decode(errors="replace") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], [key, "text"])

    kind = df.schema[key].dataType.simpleString()
    return df.select(key, ids).mapInArrow(run, f"{key} {kind}, text string")


def round_trip_digests(docs: DataFrame, ranks_path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256, from one pass over the texts; no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(ranks_path)
        names = [str(i) for i in range(own.raw.n_vocab)]
        for batch in batches:
            counts, hashed, back = [], [], []
            for _, ids in own.encode(batch.column(1)):
                counts.append(len(ids))
                hashed.append(hashlib.sha256(",".join(map(names.__getitem__, ids)).encode()).hexdigest())
                back.append(hashlib.sha256(own.decode(ids).decode(errors="replace").encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64()), pa.array(hashed, pa.string()), pa.array(back, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    bounded_batches(docs.sparkSession)
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def reuse(docs: DataFrame, ranks_path: str) -> DataFrame:
    """One row: bytes encoded and taken from stores, joins of chunks and how many of them were repaired."""
    names = ("encoded_bytes", "reused_bytes", "joins", "repairs")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(ranks_path)
        before = [getattr(own, n) for n in names]
        for batch in batches:
            for _ in own.encode(batch.column(0)):
                pass
        yield pa.RecordBatch.from_arrays([pa.array([getattr(own, n) - b], pa.int64()) for n, b in zip(names, before, strict=True)], list(names))

    bounded_batches(docs.sparkSession)
    each = docs.select(F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, ", ".join(f"{n} long" for n in names))
    return each.agg(*(F.sum(n).alias(n) for n in names))
