"""Nearest vectors over arrays against the joins and brute force."""

import numpy as np
import pytest
from kroutes.plans.lineage import Scratch
from kroutes.sources import graphs, neighbours


def brute(ids, v, near):
    found = set()
    for i, x in zip(ids, v, strict=True):
        d = sorted((float(neighbours.exact(x[None], y[None])[0]), j) for j, y in zip(ids, v, strict=True) if j != i)
        found |= {(i, j, e) for e, j in d[:near]}
    return found


@pytest.mark.parametrize("seed", [1, 2])
def test_nearest_by_blocks(spark, monkeypatch, seed):
    """Copies, ties on a lattice, and small blocks; the joins are not used."""
    rng = np.random.default_rng(seed)
    v = np.concatenate([rng.random((80, 5)), rng.integers(0, 3, (60, 5)).astype(float), np.ones((30, 5)), 1e6 + rng.random((20, 5))])
    ids = rng.permutation(len(v) * 3)[: len(v)].tolist()
    df = spark.createDataFrame([(i, x.tolist()) for i, x in zip(ids, v, strict=True)], "id long, v array<double>").repartition(3)
    monkeypatch.setattr(neighbours, "ASK", 16)
    monkeypatch.setattr(neighbours, "MEET", 11)
    monkeypatch.setattr(neighbours, "PAIRS", 13)
    found = graphs.nearest(df, 4, Scratch(spark, "nearest"))
    assert "Join" not in found._jdf.queryExecution().toString()
    assert {tuple(r) for r in found.collect()} == brute(ids, v, 4)


def test_odd_vectors_take_the_joins(spark):
    df = spark.createDataFrame([(1, [0.0, 1.0]), (2, [0.0, 3.0]), (3, [float("inf"), 1.0])], "id long, v array<double>")
    assert neighbours.by_blocks(df, 2) is None
    few = spark.createDataFrame([(1, [0.0, 1.0]), (2, [0.0, 3.0])], "id long, v array<double>").repartition(2)
    assert sorted(map(tuple, graphs.nearest(few, 4, Scratch(spark, "nearest")).collect())) == [(1, 2, 2.0), (2, 1, 2.0)]


def test_joins_find_the_same(spark, monkeypatch):
    rng = np.random.default_rng(3)
    v, ids = np.concatenate([rng.random((60, 3)), np.ones((9, 3))]), list(range(69))
    df = spark.createDataFrame(list(zip(ids, v.tolist(), strict=True)), "id long, v array<double>")
    monkeypatch.setattr(graphs, "by_blocks", lambda *_: None)
    assert {tuple(r) for r in graphs.nearest(df, 3, Scratch(spark, "nearest"), part_rows=4).collect()} == brute(ids, v, 3)
