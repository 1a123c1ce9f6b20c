"""Experiment workloads on the given tables: target sets, query sets, group sources, category picks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kroutes.functions.expressions import sample_key
from kroutes.operators.graph import Graph
from kroutes.operators.sssp import full_tree


def query_sets(g: Graph, category: str, per_group: int = 100, groups: int = 5) -> DataFrame:
    """(band, node, dist): nodes parted in groups of equal size by distance to the category; sampled sources of each.

    Exact ranks without sorting all nodes in one task: nodes are counted by
    ranges of distance, and ranks inside a range are added to the ranges before it.
    """
    dest = g.categories.where(F.col("category") == category).select(F.lit(1).cast("long").alias("key"), "node")
    near = full_tree(g.redges, dest).select("node", "dist")
    bounds = near.agg(F.max("dist").alias("top"), F.count(F.lit(1)).alias("n")).first()
    n, width = bounds["n"], max(1, (bounds["top"] or 0) // 256 + 1)
    ranged = near.withColumn("slot", F.floor(F.col("dist") / width))
    counts = ranged.groupBy("slot").agg(F.count(F.lit(1)).alias("c"))
    before = F.coalesce(F.sum("c").over(Window.orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))  # 257 rows at most
    starts = counts.select("slot", before.alias("before"))
    rank = F.col("before") + F.row_number().over(Window.partitionBy("slot").orderBy("dist", "node"))
    # the larger groups come first, as ntile deals them
    small, large = n // groups, n % groups
    cut = large * (small + 1)
    band = F.when(F.col("rank") <= cut, F.floor((F.col("rank") - 1) / (small + 1)) + 1).otherwise(large + F.floor((F.col("rank") - 1 - cut) / max(1, small)) + 1)
    placed = ranged.join(F.broadcast(starts), "slot").withColumn("rank", rank).withColumn("band", band.cast("int"))
    at = F.row_number().over(Window.partitionBy("band").orderBy(sample_key("src", F.col("node")), "node"))
    return placed.withColumn("at", at).where(F.col("at") <= per_group).select("band", "node", "dist")


def as_queries(sources: DataFrame, category: str, k: int) -> DataFrame:
    """Sampled sources (node) as category queries, numbered by node."""
    at = F.row_number().over(Window.orderBy("node"))  # one row a query
    return sources.select(at.cast("long").alias("qid"), F.col("node").alias("source"), F.lit(category).alias("category"), F.lit(k).alias("k"))


def group_sources(g: Graph, nodes: DataFrame, count: int = 4) -> Graph:
    """The graph with a category GRP of ``count`` sampled nodes, the start set of group queries."""
    picked = nodes.select("node", sample_key("grp", F.col("node")).alias("key")).orderBy("key", "node").limit(count)
    return Graph(g.edges, g.categories.unionByName(picked.select(F.lit("GRP").alias("category"), "node")), g.symmetric)


def pick_categories(g: Graph, sizes: tuple[int, ...] = (1, 8, 14, 94)) -> DataFrame:
    """For each wanted size the category of nearest size (ties by name): (wanted, category, size)."""
    counted = g.categories.groupBy("category").agg(F.count(F.lit(1)).alias("size"))
    best = counted.agg(*(F.min(F.struct(F.abs(F.col("size") - s).alias("off"), "category", "size")).alias(f"s{s}") for s in sizes))
    return best.select(F.explode(F.array(*(F.struct(F.lit(s).alias("wanted"), F.col(f"s{s}.category").alias("category"), F.col(f"s{s}.size").alias("size")) for s in sizes))).alias("x")).select("x.*")
