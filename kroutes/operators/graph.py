"""Graphs as DataFrames: assembly, reversal, validation, categories and reductions."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from kroutes.operators.mapped import with_links

EDGE_SCHEMA = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("w", T.LongType())])
CATEGORY_SCHEMA = T.StructType([T.StructField("category", T.StringType()), T.StructField("node", T.LongType())])
QUERY_SCHEMA = T.StructType([T.StructField("qid", T.LongType()), T.StructField("source", T.LongType()), T.StructField("category", T.StringType()), T.StructField("k", T.IntegerType())])
GROUP_QUERY_SCHEMA = T.StructType([T.StructField("qid", T.LongType()), T.StructField("source_category", T.StringType()), T.StructField("category", T.StringType()), T.StructField("k", T.IntegerType())])


@dataclass(frozen=True)
class Graph:
    """Directed weighted graph with node categories. ``edges``: src, dst, w; ``categories``: category, node."""

    edges: DataFrame
    categories: DataFrame
    symmetric: bool = False

    @property
    def redges(self) -> DataFrame:
        """Edges of the reverse graph."""
        return self.edges if self.symmetric else self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")

    @property
    def nodes(self) -> DataFrame:
        return self.edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()

    @property
    def spark(self):
        return self.edges.sparkSession


def build_graph(edges: DataFrame, categories: DataFrame | None = None, bidirectional: bool = False, scale: int | None = None, few_parallel: bool = False) -> Graph:
    """Assemble a graph: both directions if asked, least weight of parallel edges, no self loops.

    Integral and decimal weights become long (decimals times ``scale``); a
    double needs ``scale``. Null, negative or NaN weights raise in ``validate_graph``.
    ``few_parallel`` says that few rows join the same nodes, so arrays of a graph with both directions may be written from the rows as they are.
    """
    kind = edges.schema["w"].dataType
    if isinstance(kind, (T.DoubleType, T.FloatType)) and scale is None:
        raise ValueError("floating weights need scale=")
    w = F.col("w") if scale is None else F.round(F.col("w") * scale)
    rows = edges.select(F.col("src").cast("long"), F.col("dst").cast("long"), w.cast("long").alias("w")).where("src <> dst")
    links = rows
    if bidirectional:
        rows = rows.unionByName(rows.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    if categories is None:
        categories = edges.sparkSession.createDataFrame([], CATEGORY_SCHEMA)
    made = rows.groupBy("src", "dst").agg(F.min("w").alias("w"))
    if bidirectional and few_parallel:
        made = with_links(made, links)
    return Graph(made, categories.select("category", F.col("node").cast("long").alias("node")).distinct(), bidirectional)


def validate_graph(edges: DataFrame) -> DataFrame:
    """The edges, unchanged; raises ValueError if an id is null or a weight null, NaN or negative."""
    wrong = F.col("src").isNull() | F.col("dst").isNull() | F.col("w").isNull() | (F.col("w") < 0)
    if isinstance(edges.schema["w"].dataType, (T.DoubleType, T.FloatType)):
        wrong = wrong | F.isnan("w")
    if not edges.where(wrong).isEmpty():
        raise ValueError("edges have null ids, or null, NaN or negative weights")
    return edges


def reverse(g: Graph) -> Graph:
    return replace(g, edges=g.redges)


def members(g: Graph, queries: DataFrame) -> DataFrame:
    """(qid, node): the target nodes of each query, by the inverted category index."""
    return _listed(g, queries.select("qid", "category"))


def both_members(g: Graph, queries: DataFrame) -> DataFrame:
    """(qid, node, start): targets and start nodes of group queries, by one pass over the category index."""
    end = lambda c, start: F.struct(F.col(c).alias("category"), F.lit(start).alias("start"))
    wanted = queries.select("qid", F.inline(F.array(end("category", False), end("source_category", True))))
    return _listed(g, wanted, "start")


def source_members(g: Graph, queries: DataFrame) -> DataFrame:
    """(qid, node): start nodes; a group query has the members of its source category."""
    if "source" in queries.columns:
        return queries.select("qid", F.col("source").alias("node"))
    return _listed(g, queries.select("qid", F.col("source_category").alias("category")))


def _listed(g: Graph, wanted: DataFrame, *more: str) -> DataFrame:
    """(qid, node, ``more``) of the categories ``wanted`` (qid, category). Where ``wanted`` is broadcast, the semi-join goes below the index's own aggregation, so other categories are not shuffled."""
    only = g.categories.join(wanted.select("category"), "category", "left_semi")
    return only.join(wanted, "category").select("qid", "node", *more).distinct()


def pair_as_category(g: Graph, pairs: DataFrame) -> tuple[Graph, DataFrame]:
    """Pair queries (qid, source, target, k) as category queries with one-member categories, the only ones that these queries ask for."""
    own = F.concat(F.lit("node:"), F.col("target").cast("string"))
    extra = pairs.select(own.alias("category"), F.col("target").alias("node")).distinct()
    return replace(g, categories=extra), pairs.select("qid", "source", own.alias("category"), "k")


def with_sink(g: Graph, dest: DataFrame) -> DataFrame:
    """Edges of the literal reduction for one query: every target has a free edge to the virtual sink -1."""
    return g.edges.unionByName(dest.select(F.col("node").alias("src"), F.lit(-1).cast("long").alias("dst"), F.lit(0).cast("long").alias("w")))


def with_source(g: Graph, starts: DataFrame) -> DataFrame:
    """Edges with the virtual source -2 in front of every start node."""
    return g.edges.unionByName(starts.select(F.lit(-2).cast("long").alias("src"), F.col("node").alias("dst"), F.lit(0).cast("long").alias("w")))


def restrict_category(g: Graph, category: str) -> Graph:
    """Only the queried category matters; the filter reaches the scan of the index."""
    return replace(g, categories=g.categories.where(F.col("category") == category))


def induced(edges: DataFrame, nodes: DataFrame, key: list[str] | None = None) -> DataFrame:
    """Edges with both ends in ``nodes.node``; with ``key``, nodes are (key..., node) and so is the result."""
    key = key or []
    first = edges.join(nodes.select(*key, F.col("node").alias("src")), "src")
    return first.join(nodes.select(*key, F.col("node").alias("dst")), [*key, "dst"], "left_semi").select(*key, "src", "dst", "w")


def degrees(edges: DataFrame, end: str = "src") -> DataFrame:
    return edges.groupBy(F.col(end).alias("node")).agg(F.count(F.lit(1)).alias("degree"))


def split_edges(g: Graph, pois: DataFrame) -> Graph:
    """Points lying on edges: (src, dst, offset, node, category) replace their edge by its parts.

    Offsets are measured from src and sorted; several points may lie on an
    edge; on a symmetric graph the opposite edge is split likewise.
    """
    def oriented(p: DataFrame) -> DataFrame:
        inside = p.join(g.edges, ["src", "dst"]).where("offset >= 0 and offset <= w")
        order = Window.partitionBy("src", "dst").orderBy("offset", "node")
        chain = inside.withColumn("from", F.coalesce(F.lag("node").over(order), F.col("src"))).withColumn("at", F.coalesce(F.lag("offset").over(order), F.lit(0).cast("long")))
        steps = chain.select(F.col("from").alias("src"), F.col("node").alias("dst"), (F.col("offset") - F.col("at")).alias("w"))
        last = chain.groupBy("src", "dst", "w").agg(F.max(F.struct("offset", "node")).alias("m")).select(F.col("m.node").alias("src"), "dst", (F.col("w") - F.col("m.offset")).alias("w"))
        return steps.unionByName(last)

    plain = pois.select("src", "dst", F.col("offset").cast("long").alias("offset"), "node")
    parts, gone = oriented(plain), plain.select("src", "dst")
    if g.symmetric:
        back = plain.join(g.edges, ["src", "dst"]).select(F.col("dst").alias("src"), F.col("src").alias("dst"), (F.col("w") - F.col("offset")).alias("offset"), "node")
        parts, gone = parts.unionByName(oriented(back)), gone.unionByName(gone.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    rest = g.edges.join(gone.distinct(), ["src", "dst"], "left_anti")
    edges = rest.unionByName(parts).groupBy("src", "dst").agg(F.min("w").alias("w"))
    return replace(g, edges=edges, categories=g.categories.unionByName(pois.select("category", "node")).distinct())


def spread_cells(edges: DataFrame, cell: Column) -> DataFrame:
    """Edges with a locality key, laid out for pruning: one folder a cell, sorted by src inside."""
    return edges.withColumn("cell", cell.cast("int")).repartition("cell").sortWithinPartitions("cell", "src")
