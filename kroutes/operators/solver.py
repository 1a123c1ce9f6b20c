"""Solving batches of queries: ``solve`` and its reductions.

A batch shares all passes over the edges. Each query has a cap, and all routes no longer
than the cap lie in a subgraph: of the nodes and edges on walks within the cap, cut by a task a query from the mapped arrays
of the graph, or, where the shared folder is not mounted, of the nodes that forward trees settle, which grow
together in DataFrame rounds. A grouped task, or without landmarks the one that cut it,
solves each query there with the chosen method; a query is final when its
k-th route is within its cap (or nothing is left to grow). Otherwise the cap is
raised to the k-th length found, which suffices, or by a factor if fewer were found; a cut from the arrays
takes ``MORE_EDGES`` times the edges at most, so a cap never lets in most of a large graph at once.

A group is bounded by ``most_edges``. Queries beyond it are solved by the
same method in the set-at-a-time engine (``waves``), which keeps no query in one task.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from functools import partial

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kroutes.functions.expressions import route_text
from kroutes.operators import kernel, landmarks, mapped, trees
from kroutes.operators.graph import Graph, both_members, induced, members, pair_as_category, source_members
from kroutes.operators.sssp import no_floor
from kroutes.plans.lineage import Scratch, small_enough

#: Caps (qid, cap) of open queries -> (state(qid, cap, best, more), nodes(qid, node), edges(qid, src, dst, w)) within them.
Cut = Callable[[DataFrame], tuple[DataFrame, DataFrame, DataFrame]]
ALPHA, GROWTH, MOST_EDGES = 1.1, 1.3, 1_500_000
#: Where fewer routes than wanted were found, the next cut from the arrays has so many times the edges.
MORE_EDGES = 8
#: Methods that search in full for every slice, as soon as it exists: beyond a small graph they are given the bounded subgraph.
IN_FULL, FEW_EDGES = ("deviate", "deviate_tree_one_shot"), 50_000
ROUTES = "qid long, rank int, length long, hops int, dest long, path array<long>"
COUNTED = ", ".join(["qid long", *(f"{c} long" for c in kernel.COUNTERS)])


def _solve_group(method: str, alpha: float, edges: pd.DataFrame, params: pd.DataFrame) -> pd.DataFrame:
    """Routes and counters of one query on its subgraph."""
    p = params.iloc[0]
    out, into = kernel.adjacency(edges["src"].tolist(), edges["dst"].tolist(), edges["w"].tolist())
    table = None
    if "lm" in params.columns and p["lm"] is not None:
        table = {int(x["node"]): list(x["d"]) for x in p["lm"]}
    problem = kernel.Problem(out, into, [int(x) for x in p["starts"]], frozenset(int(x) for x in p["dest"]), int(p["k"]), table)
    routes, count = kernel.METHODS[method](problem, alpha)
    return _rows(int(p["qid"]), routes, count)


def _rows(qid: int, routes: list, count) -> pd.DataFrame:
    """Routes of a query by rank, and its counters as rank 0."""
    rows = [(qid, i + 1, r[0], r[1], r[2][-1], list(r[2]), *[0] * len(kernel.COUNTERS)) for i, r in enumerate(routes)]
    rows.append((qid, 0, None, None, None, [], *[int(count[c]) for c in kernel.COUNTERS]))
    return pd.DataFrame(rows, columns=["qid", "rank", "length", "hops", "dest", "path", *kernel.COUNTERS]).astype({"length": "Int64", "hops": "Int32", "dest": "Int64", "rank": "int32"})


RESULT = "qid long, rank int, length long, hops int, dest long, path array<long>, " + ", ".join(f"{c} long" for c in kernel.COUNTERS)
COLUMNS = ["qid", "rank", "length", "hops", "dest", "path", *kernel.COUNTERS, "cap", "ask"]


def grouped(edges: DataFrame, params: DataFrame, method: str, alpha: float) -> DataFrame:
    """Run a kernel method for every query: edges (qid, src, dst, w), params (qid, k, starts, dest[, lm])."""
    return edges.groupBy("qid").cogroup(params.groupBy("qid")).applyInPandas(lambda e, p: _solve_group(method, alpha, e, p) if len(p) else pd.DataFrame(columns=["qid", "rank", "length", "hops", "dest", "path", *kernel.COUNTERS]), RESULT)


_SHARED: dict[str, tuple] = {}


def shared_graph(token: str, held) -> tuple:
    """(out, into, landmark vectors) of a broadcast graph, built once in each Python worker.

    Workers import this module, so the store outlives tasks; ``token`` names the broadcast.
    """
    if token not in _SHARED:
        _SHARED.clear()
        src, dst, w, d = held.value
        vectors = None if d is None else {v: [None if x is None or x != x else int(x) for x in row] for v, row in zip(*d, strict=True)}
        _SHARED[token] = (*kernel.adjacency(src.tolist(), dst.tolist(), w.tolist()), vectors)
    return _SHARED[token]


def shared(g_edges: DataFrame, params: DataFrame, method: str, alpha: float, lm: DataFrame | None, tasks: int) -> DataFrame:
    """Run a kernel method on a whole small graph: the counted edge list is broadcast, each worker builds its adjacency once.

    ``params``: qid, k, starts, dest. The caller has checked the size of the graph.
    """
    spark = g_edges.sparkSession
    table = g_edges.select("src", "dst", "w").toPandas()
    vectors = None if lm is None else lm.toPandas()
    held = spark.sparkContext.broadcast((table["src"].to_numpy(), table["dst"].to_numpy(), table["w"].to_numpy(), None if vectors is None else (vectors["node"].tolist(), [list(x) for x in vectors["d"]])))
    token = uuid.uuid4().hex

    def run(frames):
        out, into, vectors = shared_graph(token, held)
        for frame in frames:
            for p in frame.itertuples(index=False):
                problem = kernel.Problem(out, into, [int(x) for x in p.starts], frozenset(int(x) for x in p.dest), int(p.k), vectors)
                began = time.perf_counter()
                routes, count = kernel.METHODS[method](problem, alpha)
                count["micros"] = int((time.perf_counter() - began) * 1e6)
                yield _rows(int(p.qid), routes, count)

    return params.repartition(tasks).select("qid", "k", "starts", "dest").mapInPandas(run, RESULT)


def _params(queries: DataFrame, nodes: DataFrame, starts: DataFrame, dest: DataFrame, lm: DataFrame | None) -> DataFrame:
    """One row a query; starts, targets and landmark vectors of its own subgraph only."""
    listed = lambda df, name: df.join(nodes, ["qid", "node"], "left_semi").groupBy("qid").agg(F.sort_array(F.collect_set("node")).alias(name))
    rows = queries.select("qid", "k").join(listed(starts, "starts"), "qid").join(listed(dest, "dest"), "qid")
    if lm is not None:
        vectors = nodes.join(lm, "node").groupBy("qid").agg(F.collect_list(F.struct("node", "d")).alias("lm"))
        rows = rows.join(vectors, "qid", "left")
    return rows


def solve(g: Graph, queries: DataFrame, method: str = "escalate_fore", alpha: float = ALPHA, lm: DataFrame | None = None, whole: bool | None = None, counters: bool = False, most_edges: int = MOST_EDGES, scratch: Scratch | None = None) -> DataFrame:
    """Top-k routes: qid, rank, length, hops, dest, path; with ``counters`` also (as ``rank`` 0) each query's cost counters.

    ``queries``: (qid, source, category, k) or (qid, source_category, category, k).
    ``lm``: landmark table (node, d), or None for zero floors. ``whole`` gives every
    method the entire graph instead of the bounded subgraph; the default for graphs
    of at most ``most_edges`` (for methods of ``IN_FULL`` at most ``FEW_EDGES``), whose counted edge list is broadcast once for all queries.
    """
    if method not in kernel.METHODS:
        raise ValueError(f"unknown method {method!r}; known: {', '.join(kernel.METHODS)}")
    scratch = scratch or Scratch(g.spark, "solve")
    edges = mapped.kept(g.edges)
    queries = scratch.keep(queries)
    asked = F.broadcast(queries) if small_enough(scratch.rows(queries), 128) else queries
    if "source" in queries.columns:
        dest, starts = scratch.keep(members(g, asked)), source_members(g, queries)
    else:
        ends = scratch.keep(both_members(g, asked))
        dest, starts = (ends.where(F.col("start") == is_start).select("qid", "node") for is_start in (False, True))
    use_lm = lm if method not in ("escalate_fore_nl", "deviate", "floor_first_zero") else None
    size = scratch.rows(edges)
    if whole and size > most_edges:
        raise ValueError(f"the graph is over {most_edges} edges; whole=True is for small graphs")
    if whole or (whole is None and size <= (min(most_edges, FEW_EDGES) if method in IN_FULL else most_edges)):
        known = scratch.keep(_known(edges, dest))
        listed = lambda df, name: df.join(known, "node", "left_semi").groupBy("qid").agg(F.sort_array(F.collect_set("node")).alias(name))
        params = queries.select("qid", "k").join(listed(starts, "starts"), "qid").join(listed(dest, "dest"), "qid")
        tasks = max(1, min(scratch.rows(queries), g.spark.sparkContext.defaultParallelism))
        return _only(scratch.keep(shared(edges, params, method, alpha, use_lm, tasks)), counters)

    ahead = mapped.of(g.edges, g.symmetric)
    done = None
    if ahead is not None:
        back = ahead if g.symmetric else mapped.of(g.redges, False)
        listed = lambda df, name: df.groupBy("qid").agg(F.collect_set("node").alias(name))
        params = scratch.keep(queries.select("qid", "k").join(listed(starts, "starts"), "qid").join(listed(dest, "dest"), "qid"))
        open_caps, cut = _cut_by_arrays(ahead, back, params, scratch)
        if use_lm is None:
            tasks = max(1, min(scratch.rows(queries), g.spark.sparkContext.defaultParallelism))
            found = scratch.keep(_at_once(ahead, back, params, method, alpha, most_edges, tasks))
            done, open_caps = found.where("rank >= 0").drop("cap", "ask"), found.where("rank = -1").select("qid", "cap", "ask")
    else:
        starts = scratch.keep(starts.join(_known(edges, dest), "node", "left_semi"))
        open_caps, cut = _cut_by_rounds(edges, starts, dest, use_lm, scratch)
    while scratch.rows(open_caps):
        state, nodes, inside = cut(open_caps)
        ready = state.where("best is not null")
        sizes = inside.groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
        if not sizes.where(F.col("n") > most_edges).isEmpty():
            from kroutes.operators import waves

            wide = sizes.where(F.col("n") > most_edges).select("qid")
            big = waves.solve(g, queries.join(wide, "qid", "left_semi"), method, alpha, lm, counters=True)
            big = scratch.keep(big.select("*", *(F.lit(0).cast("long").alias(c) for c in kernel.COUNTERS if c not in waves.TALLIES)))
            done = big if done is None else done.unionByName(big)
            inside = scratch.keep(inside.join(wide, "qid", "left_anti"))
            ready = ready.join(wide, "qid", "left_anti")
            state = scratch.keep(state.join(wide, "qid", "left_anti"))
        params = _params(queries.join(ready.select("qid"), "qid", "left_semi"), nodes, starts, dest, use_lm)
        found = scratch.keep(grouped(inside, params, method, alpha))
        reached = found.where("rank > 0").groupBy("qid").agg(F.max("rank").alias("n"), F.max("length").alias("longest"))
        judged = state.join(queries.select("qid", "k"), "qid").join(reached, "qid", "left")
        full = (F.col("n") >= F.col("k")) & (F.col("longest") <= F.col("cap"))
        final = F.coalesce(full, F.lit(False)) | F.col("more").isNull()
        # with ``ask`` the edges grow and not the cap by a factor, which may let in most of a large graph
        wanted = F.when(F.col("n") >= F.col("k"), F.col("longest")).when(F.col("ask").isNotNull(), F.lit(None)).when(F.col("best").isNotNull(), F.ceil(F.col("cap") * GROWTH) + 1).otherwise(F.col("cap") * 2)
        half = most_edges // 2  # as in ``_next_ask``
        ask = F.when(F.col("ask") < half, F.least(F.col("ask") * MORE_EDGES, F.lit(half))).otherwise(F.col("ask") * MORE_EDGES)
        judged = scratch.keep(judged.select("qid", final.alias("final"), wanted.cast("long").alias("cap"), ask.cast("long").alias("ask")))
        now = found.join(judged.where("final").select("qid"), "qid", "left_semi")
        done = now if done is None else done.unionByName(now)
        open_caps = scratch.keep(judged.where("not final").select("qid", "cap", "ask"))
    if done is None:
        done = g.spark.createDataFrame([], RESULT)
    return _only(done, counters)


def _known(edges: DataFrame, dest: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("node")).unionByName(dest.select("node")).distinct()


def _cut_by_rounds(edges: DataFrame, starts: DataFrame, dest: DataFrame, lm: DataFrame | None, scratch: Scratch) -> tuple[DataFrame, Cut]:
    """First caps, and the subgraphs of nodes that forward trees settle within the caps."""
    floor = no_floor
    if lm is not None:
        sink = scratch.side(landmarks.sink_vector(lm, dest), 256)
        floor = partial(landmarks.set_floor, lm_dist=lm, sink=sink)
    grown = trees.forward(edges, starts, floor, scratch)
    step = edges.agg(F.coalesce(F.ceil(F.avg("w") * 8), F.lit(1))).first()[0]
    first = grown.first_floors()
    caps = scratch.keep(first.select("qid", F.greatest(F.ceil(F.col("est") * 1.25), F.lit(step), F.lit(1)).cast("long").alias("cap")))

    def cut(open_caps: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
        open_caps = open_caps.select("qid", "cap")
        grown.grow(open_caps)
        settled = scratch.keep(grown.settled(open_caps).select("qid", "node", "dist"))
        met = settled.join(dest, ["qid", "node"], "left_semi").groupBy("qid").agg(F.min("dist").alias("best"))
        # without a settled target there is nothing to solve yet: the cap doubles
        state = scratch.keep(open_caps.join(met, "qid", "left").join(grown.waiting().withColumn("more", F.lit(True)), "qid", "left").withColumn("ask", F.lit(None).cast("long")))
        nodes = settled.join(state.where("best is not null").select("qid"), "qid", "left_semi").select("qid", "node")
        return state, nodes, scratch.keep(induced(edges, nodes, ["qid"]))

    return caps, cut


def _next_ask(ask: int, most_edges: int) -> int:
    """Edges that the next cut asks for where one of ``ask`` held too few routes."""
    return min(ask * MORE_EDGES, most_edges // 2) if ask < most_edges // 2 else ask * MORE_EDGES


def _at_once(ahead: mapped.Mapped, back: mapped.Mapped, params: DataFrame, method: str, alpha: float, most_edges: int, tasks: int) -> DataFrame:
    """Rows of RESULT and (cap, ask) for each query of ``params`` (qid, k, starts, dest): one task cuts its subgraphs from the mapped arrays and solves it there, cap after cap.

    A query with a subgraph of over ``most_edges`` is passed on, as one row of rank -1 with the cap and the ask of that cut.
    """
    def run(frames):
        for frame in frames:
            for p in frame.itertuples(index=False):
                a, b = mapped.view(ahead), mapped.view(back)
                starts, dest = (np.unique(np.asarray(x, np.int64)) for x in (p.starts, p.dest))
                cuts = mapped.Cuts(a, b, starts, dest)
                cap, ask, more = None, mapped.first_ask(int(p.k)), True
                while more:
                    nodes, edges, within, best, more = cuts.within(cap, ask)
                    if len(edges[0]) > most_edges:
                        left = pd.DataFrame({"qid": [int(p.qid)], "rank": [-1], "path": [[]], "cap": [cap], "ask": [ask]})
                        yield left.reindex(columns=COLUMNS).astype({"rank": "int32", "length": "Int64", "hops": "Int32", "dest": "Int64", "cap": "Int64", "ask": "Int64"} | dict.fromkeys(kernel.COUNTERS, "Int64"))
                        break
                    here, there = (x[np.isin(x, nodes)].tolist() for x in (starts, dest))
                    routes, count = [], None
                    if best is not None and here and there:
                        problem = kernel.Problem(*kernel.adjacency(*(x.tolist() for x in edges)), here, frozenset(there), int(p.k), None)
                        routes, count = kernel.METHODS[method](problem, alpha)
                    enough = len(routes) >= p.k
                    more = more and not (enough and routes[-1][0] <= within)
                    if not more and count is not None:
                        yield _rows(int(p.qid), routes, count).assign(cap=pd.NA, ask=pd.NA).astype({"cap": "Int64", "ask": "Int64"})
                    cap, ask = routes[-1][0] if enough else None, _next_ask(ask, most_edges)

    return params.select("qid", "k", "starts", "dest").repartition(tasks).mapInPandas(run, f"{RESULT}, cap long, ask long")


def _cut_by_arrays(ahead: mapped.Mapped, back: mapped.Mapped, params: DataFrame, scratch: Scratch) -> tuple[DataFrame, Cut]:
    """No caps at first: a task a query finds the distance of the nearest target, chooses a cap and cuts the subgraph from the mapped arrays."""
    def cut(open_caps: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
        tasks = max(1, min(scratch.rows(open_caps), params.sparkSession.sparkContext.defaultParallelism))
        found = scratch.keep(mapped.between(ahead, back, params.join(open_caps, "qid"), tasks))
        state = scratch.keep(found.where("src is null").select("qid", "cap", "best", F.when(F.col("more"), True).alias("more")).join(open_caps.select("qid", "ask"), "qid"))
        return state, found.where("src is not null and dst is null").select("qid", F.col("src").alias("node")), found.where("dst is not null").select("qid", "src", "dst", "w")

    return params.select("qid", F.lit(None).cast("long").alias("cap"), mapped.first_ask(F.col("k")).cast("long").alias("ask")), cut


def _only(found: DataFrame, counters: bool) -> DataFrame:
    return found if counters else found.where("rank > 0").select("qid", "rank", "length", "hops", "dest", "path")


def pair(g: Graph, pairs: DataFrame, method: str = "escalate_fore", **options) -> DataFrame:
    """Pair queries (qid, source, target, k) by any method."""
    reduced, queries = pair_as_category(g, pairs)
    return solve(reduced, queries, method, **options)


def group(g: Graph, queries: DataFrame, method: str = "escalate_fore", **options) -> DataFrame:
    """Group queries (qid, source_category, category, k) by any method."""
    return solve(g, queries, method, **options)


def as_text(routes: DataFrame) -> DataFrame:
    """Routes with the path as text, in the columns that the oracles have."""
    return routes.select("qid", "rank", "length", F.col("hops").cast("long").alias("hops"), "dest", route_text(F.col("path")).alias("path_txt")).withColumn("rank", F.col("rank").cast("long"))
