"""Packing by first-fit decreasing with a tournament tree, in randomised groups.

Documents are tokenized, closed with an end id and cut into pieces of at most
``CAPACITY`` ids. Pieces are dealt at random (by a hash) to groups of about
``GROUP`` pieces; each group is packed on its own: pieces by falling length,
each into the first bin with room. A tournament tree over the bins' free room
finds that bin in O(log bins). Only piece sizes are shuffled, never texts.

Null counts as empty (one piece with the end id alone). Repeated rows and rows of
a null doc_id are packed each. Other columns are ignored. An empty table gives an empty result. A sequence is padded to
``CAPACITY`` unless its length is a power of two.
"""

from __future__ import annotations

import json
import re
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kroutes.llm.textkit import bounded_batches
from kroutes.plans.lineage import Scratch

CAPACITY, END_ID, GROUP = 4096, 2, 8192
#: Characters on which lower-casing, composition and the split pattern act on each word alone.
PLAIN = re.compile("[\x00-\x7f\xc0-\xd6\xd8-\xf6\xf8-\xff]*")
SPLIT = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-z\xdf-\xf6\xf8-\xff]+|[0-9]|[^ \t\n\x0b\x0c\ra-z0-9\xdf-\xf6\xf8-\xff]+")


END_MARK = b"\xff"  # never part of UTF-8; stands for the vocabulary's end-of-word suffix
SUFFIX = "</w>"


def byte_alphabet() -> dict[str, int]:
    """The printable stand-ins of byte-level vocabularies: visible Latin-1 stands for itself, others follow from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


def word_ranks(path: str) -> dict[bytes, int]:
    """The vocabulary as byte ranks. A suffixed entry ends in END_MARK; merging a last byte with the mark comes first, as its ids precede all merges."""
    with open(path, encoding="utf-8") as f:
        vocabulary = json.load(f)["model"]["vocab"]
    alphabet, ranks = byte_alphabet(), {}
    for entry, number in vocabulary.items():
        if not entry.startswith("<|"):
            ends = entry.endswith(SUFFIX) and entry != SUFFIX
            ranks[bytes(alphabet[c] for c in (entry[: -len(SUFFIX)] if ends else entry)) + END_MARK * ends] = number
    ranks[END_MARK] = 1 << 20  # always merged away
    return ranks


class WordCoder:
    """Ids of whole texts as little-endian bytes.

    Each word is encoded once, over the vocabulary's byte ranks, and then looked up. Texts with characters
    outside PLAIN, or with a special token's string, go through the library as a whole.
    """

    def __init__(self, path: str, most_words: int = 400_000):
        import tiktoken
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.merge = tiktoken.Encoding("words", pat_str=".+", mergeable_ranks=word_ranks(path), special_tokens={})._core_bpe.encode_single_piece
        self.words: dict[str, bytes] = {}
        self.most_words = most_words

    def direct(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def encode(self, text: str) -> bytes:
        if "<|" in text or not PLAIN.fullmatch(text):
            return self.direct(text)
        pieces = SPLIT.findall(text.lower())
        words = self.words
        try:
            return b"".join(map(words.__getitem__, pieces))
        except KeyError:
            if len(words) > self.most_words:
                words.clear()
            for w in pieces:
                if w not in words:
                    ids = self.merge(w.encode() + END_MARK)
                    words[w] = struct.pack(f"<{len(ids)}I", *ids)
            return b"".join(map(words.__getitem__, pieces))


@lru_cache(1)
def coder(path: str) -> WordCoder:
    return WordCoder(path)


def first_fit_decreasing(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each piece. Leaves of the tree are bins; a node holds the most room below it."""
    n = len(lengths)
    size = 1
    while size < max(n, 1):
        size *= 2
    room = [capacity] * (2 * size)
    bins, offsets = np.zeros(n, np.int64), np.zeros(n, np.int64)
    for i in np.argsort(-lengths, kind="stable").tolist():
        need = int(lengths[i])
        at = 1
        while at < size:
            at *= 2
            if room[at] < need:
                at += 1
        bins[i], offsets[i] = at - size, capacity - room[at]
        room[at] -= need
        at //= 2
        while at:
            top = max(room[2 * at], room[2 * at + 1])
            if room[at] == top:
                break
            room[at] = top
            at //= 2
    return bins, offsets


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens, salt): every id of every document in one piece; no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, close = coder(path), np.array([end_id], "<u4").tobytes()
        for batch in batches:
            out: list[tuple] = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = own.encode(text.as_py()) + close
                n, salt = len(ids) // 4, zlib.crc32(ids)
                for start in range(0, n, capacity):
                    part = ids[4 * start : 4 * (start + capacity)]
                    out.append((doc, start, len(part) // 4, zlib.crc32(part), n, salt))
            columns = list(zip(*out, strict=True)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "salt"])

    bounded_batches(docs.sparkSession)
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, salt long")


def _pack(capacity: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "doc_id", "start", "ids_crc32"], ascending=[False, True, True, True], kind="stable")
        bins, offsets = first_fit_decreasing(pdf["length"].to_numpy(), capacity)
        pdf["sequence_id"] = (pdf["bin_group"].to_numpy() << 32) | bins
        pdf["offset"] = offsets
        return pdf[["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]]

    return run


def pack(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID, group: int = GROUP) -> DataFrame:
    """Pieces with their place: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Pieces are written once and counted, so a group holds about ``group`` pieces however long the texts are.
    """
    scratch = Scratch(docs.sparkSession, "packing")
    made = scratch.keep(pieces(docs, path, capacity, end_id))
    groups = max(1, -(-scratch.rows(made) // group))
    dealt = made.withColumn("bin_group", F.pmod(F.xxhash64("doc_id", "start", "salt"), F.lit(groups)))
    return dealt.drop("salt").groupBy("bin_group").applyInPandas(_pack(capacity), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")
