"""Language identification: averaged hashed subword embeddings and a linear softmax.

A text is lower-cased and reduced to runs of letters. Its byte n-grams (a blank
at word edges) are hashed to buckets; the mean of the buckets' embeddings goes
through a linear softmax. Embeddings and weights are trained by stochastic
gradient descent in numpy on a bounded sample of labelled rows
(about ``TRAIN_ROWS`` texts of at most ``TRAIN_BYTES`` each, documented limits of the
training alone; drawn by a hash of id and text). A
temperature is fitted on a held-out fifth of the sample; a text is rejected if
its calibrated probability is below the threshold, which is set so that at
most one in a thousand correct held-out predictions would be lost.

Null texts and texts without a letter are ``und`` with score 0 and rejected.
Repeated rows get the same answer. Whole texts are read at prediction.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kroutes.llm.arrays import quoted
from kroutes.llm.textkit import bounded_batches, blocks, gram_sums, grams

BITS, DIM, SIZES, TRAIN_ROWS, TRAIN_BYTES, UNKNOWN = 15, 16, (3, 4), 4000, 32 << 10, "und"
#: ASCII that is not a letter becomes a blank; bytes of non-ASCII characters stay.
FOLD = np.full(256, 32, np.uint8)
FOLD[97:123] = np.arange(97, 123)
FOLD[65:91] = np.arange(97, 123)
FOLD[128:] = np.arange(128, 256)


def squeezed(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Fold bytes and drop all but one blank of each run."""
    folded = FOLD[data]
    keep = np.ones(len(folded), bool)
    keep[1:] = (folded[1:] != 32) | (folded[:-1] != 32)
    edges = offsets[:-1][offsets[:-1] < len(folded)]
    keep[edges] = True
    places = np.concatenate([[0], np.cumsum(keep)])
    return folded[keep], places[offsets]


@dataclass
class Model:
    langs: list[str]
    table: np.ndarray  # bucket -> logit of each language: embedding times softmax weights
    bias: np.ndarray
    temperature: float
    threshold: float

    def logits(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        total, n = gram_sums(*squeezed(data, offsets), SIZES, BITS, self.table)
        return total / np.maximum(n, 1)[:, None] + self.bias


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def fit(texts: list[str], langs: list[str], epochs: int = 12, rate: float = 0.5, seed: int = 3) -> Model:
    """Stochastic gradient descent over shuffled documents; the last fifth calibrates."""
    names = sorted(set(langs)) or [UNKNOWN]
    target = np.array([names.index(x) for x in langs], np.int64)
    bags = []
    for text in texts:
        data = np.frombuffer(text.encode(), np.uint8)
        folded, offsets = squeezed(data, np.array([0, len(data)]))
        seen = [grams(folded, offsets, s, BITS)[0] for s in SIZES]
        bucket, count = np.unique(np.concatenate(seen), return_counts=True)
        bags.append((bucket, (count / max(count.sum(), 1)).astype(np.float32)))
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(bags))
    held = order[: len(order) // 5]
    train = order[len(order) // 5 :]
    embed = rng.normal(0, 1 / DIM, ((1 << BITS), DIM)).astype(np.float32)
    weight = rng.normal(0, 0.1, (DIM, len(names))).astype(np.float32)
    bias = np.zeros(len(names), np.float32)
    for epoch in range(epochs):
        step = rate / (1 + epoch / 4)
        for i in rng.permutation(train):
            bucket, share = bags[i]
            if not len(bucket):
                continue
            mean = share @ embed[bucket]
            z = mean @ weight + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[target[i]] -= 1
            back = weight @ p
            weight -= step * np.outer(mean, p)
            bias -= 0.1 * step * p
            embed[bucket] -= step * 20 * share[:, None] * back
    model = Model(names, (embed @ weight).astype(np.float32), bias.astype(np.float64), 1.0, 0.0)
    held = [i for i in held if len(bags[i][0])]
    if held:
        z = np.array([bags[i][1] @ model.table[bags[i][0]] for i in held]) + model.bias
        truth = target[held]
        loss = lambda t: -np.log(softmax(z / t)[np.arange(len(held)), truth] + 1e-12).mean()
        model.temperature = float(min(np.geomspace(0.2, 5, 41), key=loss))
        p = softmax(z / model.temperature)
        right = p.max(1)[p.argmax(1) == truth]
        # the strictest threshold that keeps 999 of 1,000 right predictions
        model.threshold = float(min(0.5, np.quantile(right, 0.001))) if len(right) else 0.0
    return model


def train(docs: DataFrame, rows: int = TRAIN_ROWS) -> Model:
    """Fit on about ``rows`` rows that have a text and a label. ``docs``: the rows that may be learned from.

    The driver receives 2 * rows texts of TRAIN_BYTES at most, the same ones at every run.
    """
    labelled = docs.where(F.col("lang").isNotNull() & (F.octet_length("text") <= TRAIN_BYTES)).select("doc_id", "text", "lang")
    n = labelled.count()
    draw = F.xxhash64("doc_id", "text")
    drawn = labelled.where(F.pmod(draw, F.lit(max(1, n // rows))) == 0) if n >= 2 * rows else labelled
    sample = drawn.select("text", "lang").orderBy(draw, "text", "lang").limit(2 * rows).collect()
    sample.sort(key=lambda r: (r["text"], r["lang"]))
    return fit([r["text"] for r in sample], [r["lang"] for r in sample])


def predict(docs: DataFrame, model: Model, keep: list[str]) -> DataFrame:
    """Columns ``keep`` by position as c0, c1, ... plus lang_pred, score, rejected; one pass over whole texts, no shuffle."""
    names = [f"c{i}" for i in range(len(keep))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text, letter = batch.column(0), batch.column(1).to_numpy(zero_copy_only=False)
            best, score = np.zeros(len(text), np.int64), np.zeros(len(text))
            for first, end, data, offsets in blocks(text):
                p = softmax(model.logits(data, offsets) / model.temperature)
                best[first:end], score[first:end] = p.argmax(1), p.max(1)
            score[~letter] = 0.0
            found = np.array([*model.langs, UNKNOWN], object)[np.where(letter, best, len(model.langs))]
            yield pa.RecordBatch.from_arrays([*batch.columns[2:], pa.array(found, pa.string()), pa.array(score), pa.array(~letter | (score < model.threshold))], [*names, "lang_pred", "score", "rejected"])

    bounded_batches(docs.sparkSession)
    letter = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    frame = docs.select(F.lower(F.coalesce("text", F.lit(""))).alias("folded"), letter.alias("letter"), *(F.col(quoted(c)).alias(x) for c, x in zip(keep, names, strict=True)))
    schema = T.StructType([*frame.schema.fields[2:], T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("rejected", T.BooleanType())])
    return frame.mapInArrow(run, schema)


def may_learn() -> Column:
    """Rows outside the held-out fifth; a null doc_id may be learned from."""
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) != 0, F.lit(True))


def languages(docs: DataFrame, rows: int = TRAIN_ROWS) -> DataFrame:
    """doc_id, held_out, lang_pred, score, rejected. Learns from rows that are not held out."""
    model = train(docs.where(may_learn()), rows)
    found = predict(docs.select("doc_id", "text", (~may_learn()).alias("held_out")), model, ["doc_id", "held_out"])
    return found.select(F.col("c0").alias("doc_id"), F.col("c1").alias("held_out"), "lang_pred", "score", "rejected")


def keep_accepted(docs: DataFrame, rows: int = TRAIN_ROWS) -> DataFrame:
    """The documents whose language is accepted, with all their columns."""
    model = train(docs.where(may_learn()), rows)
    kept = predict(docs, model, docs.columns).where("not rejected")
    return kept.select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)))
