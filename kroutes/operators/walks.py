"""k best walks, loops allowed: the easier relative of the route problem, kept as a contrast."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kroutes.operators.graph import Graph, members, source_members
from kroutes.plans.lineage import Scratch


def k_walks(g: Graph, queries: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(qid, rank, length, hops, path): the k best walks to a target; a node may repeat.

    Rounds keep the k best labels of each (query, node): a walk beyond the k
    best to a node cannot begin one of the k best walks through it. A query
    whose targets cannot be reached k times has fewer rows; zero-weight cycles end
    because hops break ties.
    """
    scratch = scratch or Scratch(g.spark, "walks")
    edges, k = scratch.keep(g.edges), queries.select("qid", "k")
    dest = scratch.keep(members(g, queries))
    known = edges.select(F.explode(F.array("src", "dst")).alias("node")).unionByName(dest.select("node")).distinct()
    zero = F.lit(0).cast("long")
    start = source_members(g, queries).join(known, "node", "left_semi").select("qid", "node", F.struct(zero.alias("length"), F.lit(0).alias("hops"), F.array("node").alias("path")).alias("lab"))
    best = scratch.keep(start.withColumn("fresh", F.lit(True)))
    rank = F.row_number().over(Window.partitionBy("qid", "node").orderBy("lab"))
    while True:
        ends = best.join(dest, ["qid", "node"], "left_semi")
        at = F.row_number().over(Window.partitionBy("qid").orderBy("lab"))
        bound = ends.withColumn("at", at).join(F.broadcast(k), "qid").where("at = k").select("qid", F.col("lab.length").alias("bound"))
        front = best.where("fresh").join(F.broadcast(bound), "qid", "left").where("bound is null or lab.length <= bound").drop("bound")
        if front.isEmpty():
            break
        made = front.withColumnRenamed("node", "src").join(edges, "src")
        lab = F.struct((F.col("lab.length") + F.col("w")).alias("length"), (F.col("lab.hops") + 1).alias("hops"), F.array_append("lab.path", F.col("dst")).alias("path"))
        made = made.select("qid", F.col("dst").alias("node"), lab.alias("lab"), F.lit(True).alias("fresh"))
        kept = best.withColumn("fresh", F.lit(False)).unionByName(made).withColumn("at", rank).join(F.broadcast(k), "qid").where("at <= k").drop("at", "k")
        following = scratch.keep(kept)
        scratch.drop(best)
        best = following
    ends = best.join(dest, ["qid", "node"], "left_semi")
    ranked = ends.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("lab"))).join(F.broadcast(k), "qid").where("rank <= k")
    return ranked.select("qid", "rank", "lab.length", "lab.hops", "lab.path")
