"""Nearest other vectors of every vector, block by block over arrays in the shared folder."""

from __future__ import annotations

import os
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kroutes.operators import mapped

ASK, MEET, PAIRS = 512, 4096, 50_000  # rows that ask, rows they meet, and pairs whose distance is taken at a time
#: Error of a squared distance from products, as a share of the squared lengths.
ERROR = 1e-12


def exact(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Distances of paired rows; coordinates are added in order, as the SQL does."""
    total = np.zeros(len(x))
    for c in range(x.shape[1]):
        step = x[:, c] - y[:, c]
        total += step * step
    return np.sqrt(total)


def closest(ids: np.ndarray, v: np.ndarray, blocks: Iterator[tuple[np.ndarray, np.ndarray]], near: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(index, other id, distance) of the ``near`` nearest rows of the blocks for each row of ``v``; ties go to the least id, and no row meets its own id.

    Products say which pairs may be among them; the distances of these are exact.
    """
    own = (v * v).sum(axis=1)
    at, other, dist = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
    bound = np.full(len(v), np.inf)  # of a squared distance
    for u_ids, u in blocks:
        size = (u * u).sum(axis=1)
        rough = own[:, None] + size[None, :] - 2 * (v @ u.T)
        rough[ids[:, None] == u_ids[None, :]] = np.inf
        slack = ERROR * (own + size.max(initial=0)) + 1e-300
        if np.isinf(bound).any() and len(u) > near:
            bound = np.minimum(bound, np.partition(rough, near - 1, axis=1)[:, near - 1] + slack)
        rows, cols = np.nonzero((rough <= (bound + slack)[:, None]) & (rough < np.inf))
        made = [exact(v[rows[i : i + PAIRS]], u[cols[i : i + PAIRS]]) for i in range(0, len(rows), PAIRS)]
        at, other, dist = np.append(at, rows), np.append(other, u_ids[cols]), np.concatenate([dist, *made])
        by = np.lexsort((other, dist, at))
        at, other, dist = at[by], other[by], dist[by]
        rank = np.arange(len(at)) - np.searchsorted(at, at)
        kept = rank < near
        last = rank == near - 1
        bound[at[last]] = np.minimum(bound[at[last]], dist[last] ** 2 * (1 + ERROR))
        at, other, dist = at[kept], other[kept], dist[kept]
    return at, other, dist


def by_blocks(rows: DataFrame, near: int) -> DataFrame | None:
    """(id, other, d) as ``graphs.nearest`` gives it; None where there are no arrays, or vectors are null, not finite or of several lengths.

    The vectors are written once; a task maps them and meets its own rows with all others, so none is shuffled.
    """
    spark = rows.sparkSession
    base = mapped.folder(spark)
    if base is None:
        return None
    root = f"{base}/vectors-{uuid.uuid4().hex}"
    os.makedirs(root, exist_ok=True)

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            v = b.column(1)
            width = np.unique(np.diff(v.offsets.to_numpy()))
            whole = not b.column(0).null_count and not v.null_count and not v.flatten().null_count and len(width) == 1
            name = uuid.uuid4().hex
            if whole:
                values = v.flatten().to_numpy().reshape(b.num_rows, -1)
                whole = bool(np.isfinite(values).all())
                np.save(f"{root}/{name}.ids.npy", b.column(0).to_numpy())
                np.save(f"{root}/{name}.v.npy", values)
            yield pa.RecordBatch.from_pylist([{"name": name, "rows": b.num_rows, "width": int(width[0]) if whole else None}])

    files = rows.select(F.col("id").cast("long"), "v").mapInArrow(put, "name string, rows long, width long").collect()
    if not files or None in (widths := {r["width"] for r in files}) or len(widths) > 1:
        return None
    asked = [(r["name"], i) for r in files for i in range(0, r["rows"], ASK)]
    names = [(r["name"], i) for r in files for i in range(0, r["rows"], MEET)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        load = lambda name, i, n: tuple(np.load(f"{root}/{name}.{field}.npy", mmap_mode="r")[i : i + n] for field in ("ids", "v"))
        for b in batches:
            for p in b.column(0).to_pylist():
                ids, v = load(*asked[p], ASK)
                at, other, d = closest(ids, v, (load(*x, MEET) for x in names), near)
                yield pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(other), pa.array(d)], names=["id", "other", "d"])

    return spark.range(0, len(asked), 1, len(asked)).mapInArrow(run, "id long, other long, d double")
