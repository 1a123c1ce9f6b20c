"""Quality classifier: a label model over heuristic labellers and a hashed linear scorer.

Seven labellers vote good (1), bad (0) or nothing on each text. Votes are
counted by pattern over all documents (at most 3**7 rows), and expectation
maximisation on the counts estimates the class prior and each labeller's
accuracy; nothing is labelled by hand. The posterior of a document's pattern is its soft
label. A linear scorer over hashed byte n-grams learns the posteriors of a
bounded sample (about ``TRAIN_ROWS`` texts of at most ``TRAIN_BYTES`` each, documented
limits of the training alone; drawn by a hash of id and text) and scores every whole text.

Null counts as empty; a text without words gets score 0. Repeated rows get the
same score; columns other than doc_id and text are ignored. If one class is missing, all documents share the other's score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kroutes.llm.textkit import bounded_batches, blocks, gram_sums, grams

BITS, SIZES, TRAIN_ROWS, TRAIN_BYTES = 16, (1, 2, 3), 6000, 32 << 10
LABELLERS = ("symbols", "capitals", "bars", "repeats", "stops", "word_length", "length")
MARKS = "#$%&*|<>{}[]^~=_\\"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def votes(text: Column) -> Column:
    """Struct of the labellers' votes: 1 good, 0 bad, -1 none."""
    t = F.coalesce(text, F.lit(""))
    n = F.greatest(F.length(t), F.lit(1))
    share = lambda chars: (F.length(t) - F.length(F.translate(t, chars, ""))) / n
    blanks = F.length(t) - F.length(F.translate(t, " \n", "")) + 1
    lines = F.filter(F.split(t, "\n"), lambda x: F.length(x) > 20)
    fresh = F.size(F.array_distinct(lines)) / F.greatest(F.size(lines), F.lit(1))
    stops = (F.length(t) - F.length(F.translate(t, ".", ""))) / blanks
    length = n / blanks

    def vote(bad: Column, good: Column) -> Column:
        return F.when(bad, F.lit(0)).when(good, F.lit(1)).otherwise(F.lit(-1))

    return F.struct(
        vote(share(MARKS) > 0.02, share(MARKS) < 0.004).alias("symbols"),
        vote(share(CAPITALS) > 0.25, share(CAPITALS) < 0.08).alias("capitals"),
        vote(share("|!") > 0.02, share("|!") < 0.002).alias("bars"),
        vote((F.size(lines) > 3) & (fresh < 0.7), (F.size(lines) > 3) & (fresh > 0.95)).alias("repeats"),
        vote(stops < 0.01, (stops > 0.04) & (stops < 0.4)).alias("stops"),
        vote((length < 2.5) | (length > 12), length.between(3.5, 9)).alias("word_length"),
        vote(blanks < 5, blanks > 40).alias("length"),
    )


@dataclass
class LabelModel:
    prior: float
    good: np.ndarray  # labeller x vote (-1, 0, 1): probability given a good text
    bad: np.ndarray

    def posterior(self, patterns: np.ndarray) -> np.ndarray:
        at = patterns + 1
        a = np.log(self.prior) + sum(np.log(self.good[j, at[:, j]]) for j in range(at.shape[1]))
        b = np.log(1 - self.prior) + sum(np.log(self.bad[j, at[:, j]]) for j in range(at.shape[1]))
        return 1 / (1 + np.exp(np.clip(b - a, -60, 60)))


def expectation_maximisation(patterns: np.ndarray, counts: np.ndarray, rounds: int = 200) -> LabelModel:
    """Estimate prior and vote probabilities of the two classes; starts from the votes' majority."""
    kinds = patterns.shape[1]
    named = np.maximum((patterns >= 0).sum(1), 1)
    q = np.clip((patterns == 1).sum(1) / named, 0.05, 0.95)
    model = None
    for _ in range(rounds):
        w = [counts * q, counts * (1 - q)]
        prior = float(np.clip(w[0].sum() / max(counts.sum(), 1), 0.01, 0.99))
        tables = [np.array([[(x[patterns[:, j] == v].sum() + 0.5) / (x.sum() + 1.5) for v in (-1, 0, 1)] for j in range(kinds)]) for x in w]
        model = LabelModel(prior, *tables)
        new = model.posterior(patterns)
        if np.abs(new - q).max() < 1e-6:
            break
        q = new
    return model


def label_model(docs: DataFrame) -> LabelModel:
    """Fit on the vote patterns of all documents."""
    found = docs.select(votes(F.col("text")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("n")).collect()  # at most 3**7 rows
    if not found:
        return LabelModel(0.5, np.full((len(LABELLERS), 3), 1 / 3), np.full((len(LABELLERS), 3), 1 / 3))
    return expectation_maximisation(np.array([list(r["v"]) for r in found]), np.array([r["n"] for r in found], float))


@dataclass
class Scorer:
    table: np.ndarray
    bias: float

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        total, n = gram_sums(data, offsets, SIZES, BITS, self.table)
        z = total[:, 0] / np.maximum(n, 1) + self.bias
        return np.where(n > 0, 1 / (1 + np.exp(-np.clip(z, -60, 60))), 0.0)


def fit_scorer(texts: list[str], target: np.ndarray, epochs: int = 8, rate: float = 4.0, seed: int = 5) -> Scorer:
    """Logistic regression on mean n-gram counts with soft targets, classes weighted alike."""
    bags = []
    for t in texts:
        data = np.frombuffer(t.encode(), np.uint8)
        bucket, count = np.unique(np.concatenate([grams(data, np.array([0, len(data)]), s, BITS)[0] for s in SIZES]), return_counts=True)
        bags.append((bucket, count / max(count.sum(), 1)))
    weight, bias = np.zeros(1 << BITS), 0.0
    rng = np.random.default_rng(seed)
    mean = float(np.clip(target.mean(), 0.05, 0.95)) if len(target) else 0.5
    for epoch in range(epochs):
        step = rate / (1 + epoch)
        for i in rng.permutation(len(bags)):
            bucket, share = bags[i]
            if not len(bucket):
                continue
            p = 1 / (1 + np.exp(-np.clip(share @ weight[bucket] + bias, -60, 60)))
            fair = target[i] * 0.5 / mean + (1 - target[i]) * 0.5 / (1 - mean)
            g = (p - target[i]) * fair * step
            weight[bucket] -= 20 * g * share
            bias -= 0.05 * g
    return Scorer(weight[:, None].astype(np.float32), bias)


def train_scorer(docs: DataFrame, model: LabelModel, rows: int = TRAIN_ROWS) -> Scorer:
    """Fit on the label model's posteriors; the driver receives 2 * rows texts of TRAIN_BYTES at most."""
    plain = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).where(F.octet_length("text") <= TRAIN_BYTES)
    n = plain.count()
    draw = F.xxhash64("doc_id", "text")
    part = plain.where(F.pmod(draw, F.lit(max(1, n // rows))) == 0) if n >= 2 * rows else plain
    sample = part.select("text", votes(F.col("text")).alias("v")).orderBy(draw, "text").limit(2 * rows).collect()
    sample.sort(key=lambda r: r["text"])
    target = model.posterior(np.array([list(r["v"]) for r in sample])) if sample else np.zeros(0)
    return fit_scorer([r["text"] for r in sample], target)


def quality_scores(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """doc_id, posterior (of the label model), score (of the linear scorer), kept. One pass, no shuffle."""
    model = label_model(docs)
    scorer = train_scorer(docs, model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            seen = np.array([[v[k] for k in LABELLERS] for v in batch.column(2).to_pylist()]).reshape(-1, len(LABELLERS))
            score = np.zeros(len(seen))
            for first, end, data, offsets in blocks(batch.column(1)):
                score[first:end] = scorer.scores(data, offsets)
            post = model.posterior(seen)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(post), pa.array(score), pa.array(score >= threshold)], ["doc_id", "posterior", "score", "kept"])

    bounded_batches(docs.sparkSession)
    frame = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), votes(F.col("text")).alias("v"))
    return frame.mapInArrow(run, "doc_id long, posterior double, score double, kept boolean")
