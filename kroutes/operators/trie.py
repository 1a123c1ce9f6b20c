"""The pseudo-tree of chosen routes: a vertex is a prefix, so one node can be many vertices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def vertices(routes: DataFrame) -> DataFrame:
    """(qid, vertex, child): every proper prefix of every route with the node after it, each once."""
    each = routes.select("qid", "path", F.explode(F.sequence(F.lit(1), F.size("path"))).alias("n"))
    return each.select("qid", F.slice("path", F.lit(1), F.col("n")).alias("vertex"), F.get("path", F.col("n")).alias("child")).distinct()


def insert(trie: DataFrame, routes: DataFrame) -> DataFrame:
    """The trie with more routes; known vertices stay as they are."""
    old = trie.select(F.col("qid").alias("q"), F.col("vertex").alias("v"), F.col("child").alias("c"))
    same = (F.col("qid") == F.col("q")) & (F.col("vertex") == F.col("v")) & F.col("child").eqNullSafe(F.col("c"))
    return trie.unionByName(vertices(routes).join(old, same, "left_anti"))


def deviation_vertex(trie: DataFrame, routes: DataFrame) -> DataFrame:
    """(qid, path, deviation): the longest prefix of each route that the trie already has (the first node at least)."""
    known = trie.select("qid", "vertex").distinct().withColumn("known", F.lit(True))
    each = routes.select("qid", "path", F.explode(F.sequence(F.lit(1), F.size("path"))).alias("n")).withColumn("vertex", F.slice("path", F.lit(1), F.col("n")))
    shared = each.join(known, ["qid", "vertex"], "left").groupBy("qid", "path").agg(F.max(F.when(F.col("known"), F.col("n"))).alias("n"))
    return shared.select("qid", "path", F.slice("path", F.lit(1), F.coalesce("n", F.lit(1))).alias("deviation"))
