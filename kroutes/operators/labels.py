"""Best labels of searches as a log of improvements, and relaxation of a frontier over several hops.

A round writes the labels that improved and nothing else, so what is written over a
whole search grows with the improvements and not with rounds times labels. A
label is a struct (dist, hops, parent) or another struct that orders alike.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kroutes.plans.lineage import Scratch, small_enough

#: Frontiers below this many rows go several hops in one job: on long thin graphs rounds cost more than rows.
FEW, HOPS, WIDE = 20_000, 4, 8
COMPACT = 24


class LabelLog:
    """Labels by ``keys`` (the last is the node) in the column ``lab``, in tables of the shared folder; further columns depend on the keys."""

    def __init__(self, scratch: Scratch, keys: tuple[str, ...], others: tuple[str, ...] = ()):
        self.scratch, self.keys, self.columns = scratch, list(keys), [*keys, "lab", *others]
        self.parts: list[DataFrame] = []
        self.written = 0  # rows

    def append(self, kept: DataFrame) -> None:
        """Add a kept table; columns that the log does not have are ignored."""
        rows = self.scratch.rows(kept)
        if not rows:
            return
        self.written += rows
        self.parts.append(kept)
        if len(self.parts) > COMPACT:
            # the small tables become one; the largest stay, so each row is rewritten a logarithmic number of times
            self.parts.sort(key=self.scratch.rows)
            small, self.parts = self.parts[:-4], self.parts[-4:]
            self.parts.append(self.scratch.keep(self._least(self._together(small))))

    def _together(self, parts: list[DataFrame]) -> DataFrame:
        every = parts[0].select(*self.columns)
        for p in parts[1:]:
            every = every.unionByName(p.select(*self.columns))
        return every

    def _least(self, rows: DataFrame) -> DataFrame:
        others = [c for c in self.columns if c not in (*self.keys, "lab")]
        return rows.groupBy(*self.keys).agg(F.min("lab").alias("lab"), *(F.first(c).alias(c) for c in others))

    def all(self) -> DataFrame:
        return self._together(self.parts)

    def best(self) -> DataFrame:
        """One row a key with its least label."""
        return self._least(self.all())

    def improving(self, made: DataFrame, most_rows: int | None = None) -> DataFrame:
        """Rows of the kept table ``made`` (or of a part of one of ``most_rows``) whose label is less than every known one of its key.

        Only labels of the keys in ``made`` are shuffled: the log is filtered first where their keys may be broadcast.
        """
        if not self.parts:
            return made
        keys = made.select(*self.keys)
        rows = self.scratch.rows(made) if most_rows is None else most_rows
        known = self.all().select(*self.keys, F.col("lab").alias("old"))
        known = known.join(F.broadcast(keys) if small_enough(rows, 48) else keys, self.keys, "left_semi")
        least = known.groupBy(*self.keys).agg(F.min("old").alias("old"))
        return made.join(least, self.keys, "left").where("old is null or lab < old").drop("old")

    def still_best(self, rows: DataFrame) -> DataFrame:
        """Rows (keys, lab, ...) of a kept table that no known label beats."""
        own = rows.select(*self.keys)
        known = self.all().select(*self.keys, F.col("lab").alias("other"))
        known = known.join(F.broadcast(own) if small_enough(self.scratch.rows(rows), 48) else own, self.keys, "left_semi")
        least = known.groupBy(*self.keys).agg(F.min("other").alias("least"))
        return rows.join(least, self.keys).where("lab = least").drop("least")


def hops_for(front_rows: int, last_made: int, last_front: int) -> int:
    """Hops of the next round: several while the frontier is small and does not fan out."""
    return HOPS if front_rows <= FEW and last_made <= WIDE * max(1, last_front) else 1


def one_hop(front: DataFrame, edges: DataFrame, keys: list[str]) -> DataFrame:
    """Least candidate labels (keys..., node, lab) one edge beyond ``front`` (keys..., node, lab)."""
    step = front.select(*keys, F.col("node").alias("src"), F.col("lab.dist").alias("d"), F.col("lab.hops").alias("h")).join(edges, "src")
    lab = F.struct((F.col("d") + F.col("w")).alias("dist"), (F.col("h") + 1).alias("hops"), F.col("src").alias("parent"))
    return step.select(*keys, F.col("dst").alias("node"), lab.alias("lab")).groupBy(*keys, "node").agg(F.min("lab").alias("lab"))


def relax(front: DataFrame, edges: DataFrame, keys: list[str], hops: int, admit: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Candidates (keys..., node, lab, over, wait, ...) up to ``hops`` edges beyond ``front``.

    ``admit`` drops candidates or adds columns, among them ``over`` for those that are not to be expanded.
    ``wait`` marks the least labels that this call has not expanded.
    """
    found = None
    for i in range(hops):
        made = one_hop(front, edges, keys)
        made = admit(made) if admit else made.withColumn("over", F.lit(False))
        front = made.where("not over").select(*keys, "node", "lab")
        marked = made.withColumn("wait", F.lit(i == hops - 1) | F.col("over"))
        found = marked if found is None else found.unionByName(marked)
    if hops == 1:
        return found
    order = F.struct("lab", "wait")  # a label that was expanded in any of the hops is done
    others = [c for c in found.columns if c not in (*keys, "node", "lab", "wait")]
    least = found.groupBy(*keys, "node").agg(F.min(order).alias("m"), *(F.min_by(c, order).alias(c) for c in others))
    return least.select(*keys, "node", "m.lab", "m.wait", *others)
