"""Growing search trees for a batch of queries, bounded by a threshold per query."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kroutes.operators.labels import LabelLog, hops_for, relax
from kroutes.operators.sssp import Floor, no_floor
from kroutes.plans.lineage import Scratch


@dataclass
class ForwardTrees:
    """Labels (qid, node, lab, est) of all queries.

    A label whose ``dist + est`` is over its query's cap waits unexpanded, so a
    larger cap resumes the search where it stopped. Labels within the cap are exact.
    """

    edges: DataFrame
    floor: Floor
    scratch: Scratch
    rounds: int = 0

    def __post_init__(self):
        self.log = LabelLog(self.scratch, ("qid", "node"), ("est",))
        self.pending: list[DataFrame] = []

    def seed(self, starts: DataFrame) -> None:
        rows = self.floor(starts.select("qid", "node"))
        lab = F.struct(F.lit(0).cast("long").alias("dist"), F.lit(0).alias("hops"), F.lit(None).cast("long").alias("parent"))
        self.seeds = self.scratch.keep(rows.select("qid", "node", lab.alias("lab"), F.col("est").cast("long").alias("est")).distinct())
        self.log.append(self.seeds)
        self.pending = [self.seeds]

    def _pending(self) -> DataFrame:
        """Labels that wait and that no better one has replaced."""
        every = self.pending[0].select(*self.log.columns)
        for p in self.pending[1:]:
            every = every.unionByName(p.select(*self.log.columns))
        kept = self.scratch.keep(every)
        return self.log.still_best(kept) if self.log.parts else kept

    def grow(self, caps: DataFrame) -> None:
        """Settle every node whose key is within its query's cap. ``caps``: qid, cap; one row a query."""
        side = self.scratch.side(caps, 16)
        beyond = F.col("lab.dist") + F.col("est") > F.col("cap")

        def admit(made: DataFrame) -> DataFrame:
            return self.floor(made).withColumn("est", F.col("est").cast("long")).join(side, "qid").withColumn("over", beyond).drop("cap")

        waits = self.scratch.keep(self._pending().join(side, "qid", "left").withColumn("due", F.coalesce(~beyond, F.lit(False))).drop("cap"))
        self.pending = [waits.where("not due")]
        front = waits.where("due")
        n = front.count()
        last_made = last_front = 1
        while n:
            hops = hops_for(n, last_made, last_front)
            made = self.scratch.keep(relax(front, self.edges, ["qid"], hops, admit))
            last_made, last_front = self.scratch.rows(made), n * hops
            better = self.scratch.keep(self.log.improving(made))
            self.log.append(better)
            self.pending.append(better.where("over"))
            front = better.where("wait and not over")
            n = front.count()
            self.scratch.drop(made)
            self.rounds += 1

    def settled(self, caps: DataFrame) -> DataFrame:
        """(qid, node, dist, hops, parent) of the labels within the caps; their distances are exact."""
        if not self.log.parts:
            return self.seeds.select("qid", "node", "lab.dist", "lab.hops", "lab.parent")
        return self.log.best().join(self.scratch.side(caps, 16), "qid").where(F.col("lab.dist") + F.col("est") <= F.col("cap")).select("qid", "node", "lab.dist", "lab.hops", "lab.parent")

    def waiting(self) -> DataFrame:
        """Queries that still have unexpanded labels."""
        return self._pending().select("qid").distinct()

    def open_beyond(self, caps: DataFrame) -> DataFrame:
        """Queries with a label over their cap: more nodes can come inside. The caps are at most those grown to."""
        if not self.log.parts:
            return self.seeds.select("qid").limit(0)
        return self.log.best().join(self.scratch.side(caps, 16), "qid").where(F.col("lab.dist") + F.col("est") > F.col("cap")).select("qid").distinct()

    def first_floors(self) -> DataFrame:
        """(qid, est): each query's floor at its start nodes."""
        return self.seeds.groupBy("qid").agg(F.min("est").alias("est"))


def forward(edges: DataFrame, starts: DataFrame, floor: Floor = no_floor, scratch: Scratch | None = None) -> ForwardTrees:
    trees = ForwardTrees(edges, floor, scratch or Scratch(edges.sparkSession, "trees"))
    trees.seed(starts)
    return trees


def backward(redges: DataFrame, dest: DataFrame, starts: DataFrame, floor: Floor = no_floor, first_cap: int = 1, scratch: Scratch | None = None) -> DataFrame:
    """(qid, node, dist, hops, next): exact distances to the targets of the nodes settled no later than the source.

    Grows from all targets, guided by floors toward the source, with doubling caps until each source is settled.
    """
    trees = forward(redges, dest, floor, scratch)
    qids = dest.select("qid").distinct()
    caps = trees.scratch.keep(qids.withColumn("cap", F.lit(first_cap).cast("long")))
    while True:
        trees.grow(caps)
        met = trees.settled(caps).join(starts, ["qid", "node"], "left_semi").groupBy("qid").agg(F.min("dist").alias("stop"))
        state = trees.scratch.keep(caps.join(met, "qid", "left").join(trees.waiting().withColumn("more", F.lit(True)), "qid", "left"))
        if state.where("stop is null and more").isEmpty():
            stops = state.select("qid", F.coalesce("stop", "cap").alias("cap"))
            return trees.settled(stops).withColumnRenamed("parent", "next")
        caps = trees.scratch.keep(state.select("qid", F.when(F.col("stop").isNull(), F.col("cap") * 2).otherwise(F.col("cap")).alias("cap")))
