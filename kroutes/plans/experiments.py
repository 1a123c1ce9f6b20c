"""The reported experiments, re-expressed on the order-chain graph. Each returns rows of measures.

Cost counters come from the kernels on the whole graph, so that searches and
explored nodes mean what they do in a sequential run; ``ms`` is the kernel's
time a query, ``batch_s`` the wall time of the batch in Spark.
"""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kroutes.operators import kernel, landmarks, solver, sssp
from kroutes.operators.graph import GROUP_QUERY_SCHEMA, Graph
from kroutes.plans import workloads
from kroutes.plans.lineage import Scratch
from kroutes.sources import graphs

METHODS = ("deviate", "deviate_tree_iterative", "floor_first", "escalate", "escalate_back", "escalate_fore", "escalate_fore_nl")
PROPOSED = ("floor_first", "escalate", "escalate_back", "escalate_fore")
KS = (10, 20, 30, 50)


class Bench:
    """Graph, landmark tables and query sets of one scale, built once."""

    def __init__(self, spark: SparkSession, sf_dir: str, per_group: int = 20, copies: int = 1):
        self.spark, self.sf_dir, self.per_group = spark, sf_dir, per_group
        scratch = self.scratch = Scratch(spark, "experiments")
        g = graphs.order_chain(spark, sf_dir)
        if copies > 1:
            width = graphs.table(spark, sf_dir, "orders").agg(F.max("o_orderkey") + 1).first()[0]
            g = graphs.tiled(g, copies, width)
        self.g = Graph(scratch.keep(g.edges), scratch.keep(g.categories), True)
        self.lm: dict[int, DataFrame] = {}
        self.sets: dict[str, DataFrame] = {}

    def vectors(self, count: int = landmarks.COUNT) -> DataFrame:
        if count not in self.lm:
            self.lm[count] = self.scratch.keep(landmarks.build(self.g, count, scratch=self.scratch)[1])
        return self.lm[count]

    def sources(self, category: str, band: int) -> DataFrame:
        if category not in self.sets:
            self.sets[category] = self.scratch.keep(workloads.query_sets(self.g, category, self.per_group))
        return self.sets[category].where(F.col("band") == band).select("node")

    def run(self, method: str, category: str = "POI:T2", band: int = 3, k: int = 20, alpha: float = 1.1, count: int = landmarks.COUNT, **labels) -> dict:
        return self.measure(workloads.as_queries(self.sources(category, band), category, k), method, alpha, count, category=category, band=band, k=k, **labels)

    def measure(self, queries: DataFrame, method: str, alpha: float = 1.1, count: int = landmarks.COUNT, **labels) -> dict:
        lm = self.vectors(count)
        began = time.time()
        found = solver.solve(self.g, queries, method, alpha, lm, whole=True, counters=True)
        means = found.where("rank = 0").agg(F.count(F.lit(1)).alias("queries"), *(F.avg(c).alias(c) for c in kernel.COUNTERS)).first()
        total = found.where("rank > 0").agg(F.sum("length").alias("total")).first()["total"]
        return {"method": method, "alpha": alpha, "landmarks": count, **labels, "batch_s": time.time() - began, "ms": (means["micros"] or 0) / 1000, "total_length": total} | {c: means[c] for c in ("queries", "searches", "probes_miss", "nodes", "edges", "tree")}


def table(spark: SparkSession, rows: Iterable[dict]) -> DataFrame:
    rows = list(rows)
    names = list(dict.fromkeys(k for r in rows for k in r))
    kinds = {n: "string" if any(isinstance(r.get(n), str) for r in rows) else "double" for n in names}
    return spark.createDataFrame([tuple(r.get(n) if kinds[n] == "string" or r.get(n) is None else float(r[n]) for n in names) for r in rows], ", ".join(f"`{n}` {kinds[n]}" for n in names))


def eval1_landmarks(b: Bench) -> list[dict]:
    """Number of landmarks, default method."""
    return [b.run("escalate_fore", count=c) for c in (4, 8, 16, 32)]


def eval1_alpha(b: Bench) -> list[dict]:
    """Growth factor of the threshold."""
    return [b.run("escalate_fore", alpha=a) for a in (1.05, 1.1, 1.2, 1.4, 1.6, 1.8)]


def eval2_category(b: Bench, sizes: tuple[int, ...] = (8, 14, 94)) -> list[dict]:
    """Seven methods on real categories of picked sizes; varying distance group, then k."""
    out = []
    for r in workloads.pick_categories(b.g, sizes).collect():
        out += [b.run(m, r["category"], q, wanted=r["wanted"]) for m in METHODS for q in (1, 3, 5)]
        out += [b.run(m, r["category"], 3, k, wanted=r["wanted"]) for m in METHODS for k in (10, 50)]
    return out


def eval2_pair(b: Bench) -> list[dict]:
    """Pair queries: a category of one node."""
    one = workloads.pick_categories(b.g, (1,)).first()["category"]
    return [b.run(m, one, q) for m in METHODS for q in (1, 3, 5)]


def eval3_q_k(b: Bench) -> list[dict]:
    """Proposed methods by distance group and by k."""
    return [b.run(m, band=q) for m in PROPOSED for q in (1, 2, 3, 4, 5)] + [b.run(m, k=k) for m in PROPOSED for k in KS if k != 20]


def eval3_targets(b: Bench) -> list[dict]:
    """Proposed methods by size of the target set."""
    return [b.run(m, f"POI:T{i}") for m in PROPOSED for i in (1, 2, 3, 4)]


def eval3_percentile(b: Bench, sources: int = 40) -> list[dict]:
    """Position of the farthest node's distance among all pair distances, from sampled sources."""
    picked = b.g.nodes.orderBy(F.md5(F.col("node").cast("string").cast("binary"))).limit(sources)
    pairs = b.scratch.keep(sssp.all_pairs(b.g.edges, picked))
    out = []
    for i in (1, 2, 3, 4):
        dest = b.g.categories.where(F.col("category") == f"POI:T{i}").select(F.lit(1).cast("long").alias("key"), "node")
        longest = landmarks.farthest_node(sssp.full_tree(b.g.redges, dest)).first()["longest"]
        out.append({"category": f"POI:T{i}", **landmarks.percentile_position(longest, pairs).first().asDict()})
    return out


def eval4_scale(spark: SparkSession, root: str, scales: tuple[tuple[str, int], ...] = (("sf0.001", 1), ("sf0.01", 1), ("sf0.1", 1)), per_group: int = 20) -> list[dict]:
    """Graph size at fixed k, then k on the largest graph."""
    out = []
    for sf, copies in scales:
        b = Bench(spark, f"{root}/{sf}", per_group, copies)
        nodes = b.g.nodes.count()
        out += [b.run(m, graph=f"{sf} x{copies}", n=nodes) for m in ("deviate_tree_iterative", "escalate_back", "escalate_fore", "escalate_fore_nl")]
    return out + [b.run("escalate_fore", k=k, graph=f"{sf} x{copies}", n=nodes) for k in KS]


def eval5_group(b: Bench) -> list[dict]:
    """Group queries from four sampled sources: default method against the tree-assisted baseline."""
    orders = graphs.table(b.spark, b.sf_dir, "orders").select(F.col("o_orderkey").alias("node"))
    b.g = workloads.group_sources(b.g, orders)
    out = []
    for m in ("escalate_fore", "deviate_tree_iterative"):
        for category, k in [(f"POI:T{i}", 20) for i in (1, 2, 3, 4)] + [("POI:T2", k) for k in (10, 50)]:
            out.append(b.measure(b.spark.createDataFrame([(1, "GRP", category, k)], GROUP_QUERY_SCHEMA), m, category=category, k=k))
    return out


def ablations(b: Bench) -> list[dict]:
    """Floors off, naive, one-hop, literal; unbounded threshold; landmarks off; searches that may leave the tree."""
    runs = [b.run(m, what=m) for m in ("floor_first_zero", "floor_first_naive", "floor_first", "floor_first_exact", "escalate_back", "escalate_fore", "escalate_fore_nl", "escalate_fore_outside")]
    return [*runs, b.run("escalate", alpha=1e12, what="escalate, unbounded threshold"), b.run("escalate", what="escalate")]


ALL = {"eval1_landmarks": eval1_landmarks, "eval1_alpha": eval1_alpha, "eval2_category": eval2_category, "eval2_pair": eval2_pair, "eval3_q_k": eval3_q_k, "eval3_targets": eval3_targets, "eval3_percentile": eval3_percentile, "eval5_group": eval5_group, "ablations": ablations}
