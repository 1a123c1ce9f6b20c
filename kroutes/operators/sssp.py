"""Shortest distances by set-at-a-time relaxation.

One round relaxes the whole frontier of all keys at once: a join with the
edges, a partial-then-final minimum per (key, node), and a comparison with the
labels of the nodes it reaches. Keys are queries, landmarks or categories, so a batch
shares every pass over the edges. Floors and thresholds are filters in front of the
shuffle. State is a log of improvements in the shared folder.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kroutes.operators.labels import LabelLog, hops_for, relax
from kroutes.plans.lineage import Scratch

Floor = Callable[[DataFrame], DataFrame]


def no_floor(rows: DataFrame) -> DataFrame:
    """Zero floors: guided searches become plain ones."""
    return rows.withColumn("est", F.lit(0).cast("long"))


class Relaxation:
    """Distances of (key, node) that later seeds may improve; work goes to what improves only."""

    def __init__(self, edges: DataFrame, scratch: Scratch, admit: Callable[[DataFrame], DataFrame] | None = None):
        self.edges, self.scratch, self.admit = edges, scratch, admit
        self.log = LabelLog(scratch, ("key", "node"))
        self.rounds = 0

    def run(self, seeds: DataFrame) -> None:
        """Relax from ``seeds`` (key, node, dist) until nothing improves. Ties: fewest hops, then least parent."""
        none = F.lit(None).cast("long")
        lab = F.struct(F.col("dist").cast("long").alias("dist"), F.lit(0).alias("hops"), none.alias("parent"))
        made = self.scratch.keep(seeds.groupBy("key", "node").agg(F.min("dist").alias("dist")).select("key", "node", lab.alias("lab")))
        better = self.scratch.keep(self.log.improving(made))
        front, n = better, self.scratch.rows(better)
        last_made = last_front = 1
        while n:
            self.log.append(better)
            hops = hops_for(n, last_made, last_front)
            made = self.scratch.keep(relax(front, self.edges, ["key"], hops, self.admit))
            last_made, last_front = self.scratch.rows(made), n * hops
            better = self.scratch.keep(self.log.improving(made))
            front = better.where("wait")
            n = self.scratch.rows(better) if hops == 1 else front.count()
            if not n:
                self.log.append(better)
            self.scratch.drop(made)
            self.rounds += 1

    def best(self) -> DataFrame:
        """(key, node, dist, hops, parent)."""
        return self.log.best().select("key", "node", "lab.dist", "lab.hops", "lab.parent")


def distances(edges: DataFrame, seeds: DataFrame, limit: int | None = None, limits: DataFrame | None = None, floor: Floor = no_floor, scratch: Scratch | None = None) -> DataFrame:
    """(key, node, dist, hops, parent) from ``seeds`` (key, node, dist), within ``limit``.

    ``limits`` (key, cap) bounds ``dist + est`` per key; labels beyond are not
    expanded. Zero weights end because hops decide.
    """
    scratch = scratch or Scratch(edges.sparkSession, "sssp")
    caps = None if limits is None else scratch.side(limits, 16)

    def admit(made: DataFrame) -> DataFrame:
        if limit is not None:
            made = made.where(F.col("lab.dist") <= limit)
        if caps is not None:
            made = floor(made).join(caps, "key").where(F.col("lab.dist") + F.col("est") <= F.col("cap")).select("key", "node", "lab")
        return made.withColumn("over", F.lit(False))

    found = Relaxation(edges, scratch, admit)
    found.run(seeds)
    if not found.log.parts:
        return edges.sparkSession.createDataFrame([], "key long, node long, dist long, hops int, parent long")
    return found.best()


def guided(edges: DataFrame, starts: DataFrame, dest: DataFrame, floor: Floor = no_floor, first_cap: int = 1, scratch: Scratch | None = None) -> DataFrame:
    """(qid, node, dist): the nearest target of each query by a goal-directed search; ties go to the least node.

    Labels whose distance plus floor is over a cap wait; caps double until a target is settled.
    """
    from kroutes.operators import trees

    grown = trees.forward(edges, starts, floor, scratch)
    caps = grown.scratch.keep(starts.select("qid", F.lit(first_cap).cast("long").alias("cap")).distinct())
    while True:
        grown.grow(caps)
        met = grown.settled(caps).join(dest, ["qid", "node"], "left_semi").groupBy("qid").agg(F.min(F.struct("dist", "node")).alias("m"))
        state = grown.scratch.keep(caps.join(met, "qid", "left").join(grown.waiting().withColumn("more", F.lit(True)), "qid", "left"))
        if state.where("m is null and more").isEmpty():
            return state.where("m is not null").select("qid", "m.node", "m.dist")
        caps = grown.scratch.keep(state.select("qid", F.when(F.col("m").isNull(), F.col("cap") * 2).otherwise(F.col("cap")).alias("cap")))


def full_tree(redges: DataFrame, dest: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(key, node, dist, hops, next): exact distance of every node to the nearest target of each key."""
    found = distances(redges, dest.select("key", "node", F.lit(0).cast("long").alias("dist")), scratch=scratch)
    return found.withColumnRenamed("parent", "next")


def all_pairs(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """(key, node, dist): distances from every source node (``sources.node``); all nodes for the exact form."""
    seeds = sources.select(F.col("node").alias("key"), "node", F.lit(0).cast("long").alias("dist"))
    return distances(edges, seeds).select("key", "node", "dist")


def unroll(tree: DataFrame, ends: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(key, node, path) of the tree route from each of ``ends`` (key, node) along ``next``, by pointer doubling."""
    scratch = scratch or Scratch(tree.sparkSession, "unroll")
    jump = scratch.keep(tree.select("key", "node", F.when(F.col("next").isNotNull(), F.array("next")).otherwise(F.array().cast("array<bigint>")).alias("ahead"), "next"))
    while not jump.where("next is not null").isEmpty():
        far = jump.select("key", F.col("node").alias("next"), F.col("ahead").alias("more"), F.col("next").alias("beyond"))
        grown = scratch.keep(jump.join(far, ["key", "next"], "left").select("key", "node", F.concat("ahead", F.coalesce("more", F.array().cast("array<bigint>"))).alias("ahead"), F.col("beyond").alias("next")))
        scratch.drop(jump)
        jump = grown
    return ends.join(jump, ["key", "node"]).select("key", "node", F.concat(F.array("node"), "ahead").alias("path"))
