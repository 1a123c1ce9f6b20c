"""Landmarks: choice, distance table, and floors on distances to a node or a set."""

from __future__ import annotations

import hashlib
import heapq
import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kroutes.functions.expressions import pair_floor, sample_key
from kroutes.operators import mapped
from kroutes.operators.graph import Graph
from kroutes.operators.kernel import adjacency
from kroutes.operators.sssp import Relaxation, all_pairs, distances
from kroutes.plans.lineage import Scratch

COUNT = 16


def pick(g: Graph, count: int = COUNT, start: int | None = None, scratch: Scratch | None = None) -> tuple[DataFrame, DataFrame]:
    """(landmarks(pos, node), distances(key=pos, node, dist)) by farthest-point choice.

    The first landmark is the node farthest from a sampled start; each next one is
    farthest from all chosen. Ties go to the least id; nodes that no landmark reaches are ignored.
    The choice keeps the distance to the nearest landmark only: a new landmark's search goes on where it is nearer than
    all before, which is exact and shrinks with every landmark. Then all rows of
    the table are searched in one shared run. One row reaches the driver for each landmark.
    """
    scratch = scratch or Scratch(g.spark, "landmarks")
    edges = scratch.keep(g.edges)
    if start is None:
        first = g.nodes.orderBy(sample_key("lm", F.col("node")), "node").limit(1).first()
        if first is None:
            empty = g.spark.createDataFrame([], "pos int, node long")
            return empty, g.spark.createDataFrame([], "key long, node long, dist long")
        start = first["node"]
    seed = lambda node: g.spark.range(1).select(F.lit(0).cast("long").alias("key"), F.lit(node).cast("long").alias("node"), F.lit(0).cast("long").alias("dist"))
    farthest = lambda d: d.agg(F.min_by("node", F.struct(-F.col("dist"), F.col("node")))).first()[0]
    chosen = [farthest(distances(edges, seed(start), scratch=scratch))]
    nearest = Relaxation(edges, scratch)
    nearest.run(seed(chosen[0]))
    while len(chosen) < count:
        following = farthest(nearest.best().where("dist > 0"))
        if following is None:
            break
        nearest.run(seed(following))
        chosen.append(following)
    listed = g.spark.createDataFrame(list(enumerate(chosen)), "pos int, node long")
    table = distances(edges, listed.select(F.col("pos").cast("long").alias("key"), "node", F.lit(0).cast("long").alias("dist")), scratch=scratch)
    return listed, scratch.keep(table.select("key", "node", "dist"))


def table_of(found: DataFrame, count: int) -> DataFrame:
    """(node, d): one fixed-length vector of landmark distances a node, null where unreachable."""
    at = F.map_from_entries(F.collect_list(F.struct(F.col("key").cast("int"), "dist")))
    return found.groupBy("node").agg(F.transform(F.sequence(F.lit(0), F.lit(count - 1)), lambda i: F.element_at(at, i)).alias("d")) if count else found.groupBy("node").agg(F.array().cast("array<bigint>").alias("d"))


def _search(out: dict, source: int, nearest: dict[int, float] | None = None) -> dict[int, int]:
    """Distances from a node; with ``nearest`` only of the nodes that it is nearer to than that, which is updated."""
    best = {} if nearest is None else nearest
    dist, heap = {}, [(0, source)]
    best[source] = 0
    while heap:
        d, v = heapq.heappop(heap)
        if v in dist:
            continue
        dist[v] = d
        for u, w in out.get(v, ()):
            if d + w < best.get(u, math.inf):
                best[u] = d + w
                heapq.heappush(heap, (d + w, u))
    return dist


def _choose(count: int, pdf: pd.DataFrame) -> pd.DataFrame:
    """The same choice for a small graph in one task: (pos, node)."""
    out, _ = adjacency(pdf["src"].tolist(), pdf["dst"].tolist(), pdf["w"].tolist())
    start = min(set(pdf["src"]) | set(pdf["dst"]), key=lambda v: (hashlib.md5(f"lm:{v}".encode()).hexdigest(), v))
    farthest = lambda d: min(d, key=lambda v: (-d[v], v))
    chosen = [farthest(_search(out, start))]
    nearest: dict[int, float] = {}
    _search(out, chosen[0], nearest)
    while len(chosen) < count:
        open_nodes = {v: d for v, d in nearest.items() if d > 0}
        if not open_nodes:
            break
        chosen.append(farthest(open_nodes))
        _search(out, chosen[-1], nearest)
    return pd.DataFrame({"pos": range(len(chosen)), "node": chosen}).astype({"pos": "int32"})


def _fill(chosen: DataFrame, edges: DataFrame) -> DataFrame:
    """(key, node, dist) of a small graph: one search for each landmark, in parallel over the broadcast edges."""
    table = edges.toPandas()
    held = edges.sparkSession.sparkContext.broadcast((table["src"].to_numpy(), table["dst"].to_numpy(), table["w"].to_numpy()))

    def run(frames):
        out = None
        for frame in frames:
            for pos, node in frame.itertuples(index=False):
                out = out or adjacency(*(x.tolist() for x in held.value))[0]
                found = _search(out, int(node))
                yield pd.DataFrame({"key": pos, "node": list(found), "dist": list(found.values())}).astype("int64")

    tasks = max(1, min(edges.sparkSession.sparkContext.defaultParallelism, 64))
    return chosen.select(F.col("pos").cast("long").alias("pos"), "node").repartitionByRange(tasks, "pos").mapInPandas(run, "key long, node long, dist long")


def build(g: Graph, count: int = COUNT, start: int | None = None, scratch: Scratch | None = None, most_edges: int = 1_500_000) -> tuple[DataFrame, DataFrame]:
    """(landmarks(pos, node), lm_dist(node, d)) of a graph.

    Up to ``most_edges`` the choice is one task and the searches run in parallel over the broadcast edges. For larger graphs they
    go over the mapped arrays of the graph, or take distributed rounds where the shared folder is not mounted.
    """
    scratch = scratch or Scratch(g.spark, "landmarks")
    if start is None:
        edges = mapped.kept(g.edges).select("src", "dst", "w")
        if 0 < scratch.rows(mapped.kept(g.edges)) <= most_edges:
            chosen = scratch.keep(edges.withColumn("graph", F.lit(0)).groupBy("graph").applyInPandas(lambda pdf: _choose(count, pdf), "pos int, node long"))
            return chosen, scratch.keep(table_of(_fill(chosen, edges), scratch.rows(chosen)))
        arrays = mapped.of(g.edges, g.symmetric)
        first = g.nodes.orderBy(sample_key("lm", F.col("node")), "node").limit(1).first()
        if arrays is not None and first is not None:
            chosen = scratch.keep(mapped.choose(g.spark, arrays, first["node"], count))
            return chosen, vectors(g, chosen, scratch.rows(chosen), scratch)
    chosen, found = pick(g, count, start, scratch)
    return chosen, table_of(found, chosen.count())


def vectors(g: Graph, chosen: DataFrame, count: int, scratch: Scratch | None = None) -> DataFrame:
    """(node, d): distances from ``chosen`` (pos, node), of the nodes that any of them reaches; over the mapped arrays where there are any.

    Spark takes a frame made from a range of array files for as small as the range and would broadcast it in a join; kept, the table has its true size.
    """
    arrays = mapped.of(g.edges, g.symmetric)
    if arrays is None:
        return table_of(distances(g.edges, chosen.select(F.col("pos").cast("long").alias("key"), "node", F.lit(0).cast("long").alias("dist"))).select("key", "node", "dist"), count)
    scratch = scratch or Scratch(g.spark, "landmarks")
    return scratch.keep(mapped.vectors(arrays, chosen, count).where(F.exists("d", lambda x: x.isNotNull())))


def sink_vector(lm_dist: DataFrame, dest: DataFrame) -> DataFrame:
    """(qid, sink): per query the least landmark distance over its targets, position by position.

    The targets are counted and broadcast if they are few; the table, with a row for each node, never is.
    """
    targets = Scratch(dest.sparkSession, "targets").side(dest, 16)
    each = targets.join(lm_dist.hint("merge"), "node").select("qid", F.posexplode_outer("d").alias("pos", "dist")).groupBy("qid", "pos").agg(F.min("dist").alias("dist"))
    return each.groupBy("qid").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "dist"))), lambda x: x["dist"]).alias("sink"))


def source_vector(lm_dist: DataFrame, starts: DataFrame) -> DataFrame:
    """(qid, origin): per query the greatest landmark distance over its start nodes (null if one is unreachable)."""
    each = starts.join(lm_dist, "node").select("qid", F.posexplode_outer("d").alias("pos", "dist")).groupBy("qid", "pos").agg(F.when(F.count("dist") == F.count(F.lit(1)), F.max("dist")).alias("dist"))
    return each.groupBy("qid").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "dist"))), lambda x: x["dist"]).alias("origin"))


def _floored(nodes: DataFrame, lm_dist: DataFrame, side: DataFrame, low) -> DataFrame:
    """Add ``est`` from the node's vector and its query's vector ``side`` (qid, q); 0 where either says nothing."""
    return nodes.join(lm_dist, "node", "left").join(side, "qid", "left").withColumn("est", F.coalesce(low, F.lit(0).cast("long"))).drop("d", "q")


def set_floor(nodes: DataFrame, lm_dist: DataFrame, sink: DataFrame) -> DataFrame:
    """Add ``est``: the factored floor, max over landmarks of (sink - own). ``nodes``: qid, node, ..."""
    return _floored(nodes, lm_dist, sink.withColumnRenamed("sink", "q"), pair_floor(F.col("q"), F.col("d")))


def source_floor(nodes: DataFrame, lm_dist: DataFrame, origin: DataFrame) -> DataFrame:
    """Add ``est``: floor on the distance from the query's start nodes to the node."""
    return _floored(nodes, lm_dist, origin.withColumnRenamed("origin", "q"), pair_floor(F.col("d"), F.col("q")))


def set_floor_exact(nodes: DataFrame, lm_dist: DataFrame, dest: DataFrame) -> DataFrame:
    """(qid, node, est): the literal floor, min over targets of max over landmarks; for ablation only."""
    targets = dest.join(lm_dist, "node").select("qid", F.col("d").alias("t"))
    each = nodes.join(lm_dist, "node").join(targets, "qid").select("qid", "node", pair_floor(F.col("t"), F.col("d")).alias("f"))
    return each.groupBy("qid", "node").agg(F.min("f").alias("est"))


def percentile_position(longest: int, pairs: DataFrame) -> DataFrame:
    """(longest, share): share of all pair distances that are at most ``longest``."""
    return pairs.agg(F.lit(longest).cast("long").alias("longest"), F.avg(F.when(F.col("dist") <= longest, 1.0).otherwise(0.0)).alias("share"))


def percentile(g: Graph, longest: int) -> DataFrame:
    """(longest, share) as ``percentile_position`` gives it for all pairs of a graph; over the mapped arrays where there are any."""
    arrays = mapped.of(g.edges, g.symmetric)
    if arrays is None:
        return percentile_position(longest, all_pairs(g.edges, g.nodes))
    return mapped.pairs_within(g.spark, arrays, longest, g.symmetric).select(F.lit(longest).cast("long").alias("longest"), (F.col("within") / F.col("pairs")).alias("share"))


def farthest_node(tree: DataFrame) -> DataFrame:
    """(key, longest): the longest of the shortest distances to each key's targets."""
    return tree.groupBy("key").agg(F.max("dist").alias("longest"))


def two_sided(g: Graph, chosen: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """(node, d, back): distances from and to the same landmarks, for graphs that are not symmetric."""
    seeds = chosen.select(F.col("pos").cast("long").alias("key"), "node", F.lit(0).cast("long").alias("dist"))
    count = chosen.count()
    ahead = table_of(distances(g.edges, seeds, scratch=scratch).select("key", "node", "dist"), count)
    back = table_of(distances(g.redges, seeds, scratch=scratch).select("key", "node", "dist"), count)
    return ahead.join(back.withColumnRenamed("d", "back"), "node", "full_outer")


def two_sided_floor(u: str, v: str) -> Column:
    """Floor on the distance from row ``u`` to row ``v`` of two aliased two-sided tables."""
    return F.greatest(pair_floor(F.col(f"{v}.d"), F.col(f"{u}.d")), pair_floor(F.col(f"{u}.back"), F.col(f"{v}.back")))


def outdated(old: DataFrame, new: DataFrame) -> DataFrame:
    """Edges (src, dst, w, was) of ``new`` that appeared or became lighter: they may break floors made on ``old``."""
    before = old.select("src", "dst", F.col("w").alias("was"))
    return new.join(before, ["src", "dst"], "left").where("was is null or w < was")


def still_valid(old: DataFrame, new: DataFrame) -> bool:
    """Whether a landmark table of the graph ``old`` still gives floors on ``new``."""
    return outdated(old, new).isEmpty()
