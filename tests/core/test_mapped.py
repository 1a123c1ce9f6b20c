"""Mapped arrays: subgraphs, landmarks and routes from them against brute force and the searches in rounds."""

import random

import numpy as np
import pytest
from kroutes.operators import graph, kernel, landmarks, mapped, solver
from kroutes.plans import lineage
from pyspark.sql import functions as F


def random_graph(spark, seed, nodes, both):
    rng = random.Random(seed)
    edges = [(a * 7, b * 7, rng.randint(0, 30)) for a in range(nodes) for b in range(nodes) if a != b and rng.random() < 2.5 / nodes]
    g = graph.build_graph(spark.createDataFrame(edges, graph.EDGE_SCHEMA), spark.createDataFrame([("A", 21), ("A", 70), ("A", 999), ("B", 14), ("S", 0), ("S", 35), ("S", 999)], graph.CATEGORY_SCHEMA), bidirectional=both)
    return g, kernel.adjacency(*zip(*((r["src"], r["dst"], r["w"]) for r in g.edges.collect()), strict=True))


def rows(df):
    got = {}
    for r in sorted(df.collect(), key=lambda r: (r["qid"], r["rank"])):
        got.setdefault(r["qid"], []).append((r["length"], r["hops"], tuple(r["path"])))
    return got


@pytest.mark.parametrize("form", ["arrays", "rounds"])
@pytest.mark.parametrize("both", [True, False])
def test_routes_from_arrays_and_in_rounds(spark, monkeypatch, both, form):
    g, (out, into) = random_graph(spark, 11, 14, both)
    assert mapped.of(g.edges, both) is not None
    if form == "rounds":
        monkeypatch.setattr(mapped, "of", lambda *_: None)
    q = spark.createDataFrame([(1, 0, "A", 7), (2, 35, "B", 40), (3, 999, "A", 2), (4, 5, "A", 2)], graph.QUERY_SCHEMA)
    want = lambda starts, dest, k: kernel.brute_force(kernel.Problem(out, into, starts, frozenset(dest), k))
    got = rows(solver.solve(g, q, "escalate_fore", lm=landmarks.build(g, 3)[1], whole=False))
    assert got.get(1, []) == want([0], [21, 70], 7) and got.get(2, []) == want([35], [14], 40)
    assert got[3] == [(0, 0, (999,))] and 4 not in got
    grp = spark.createDataFrame([(1, "S", "B", 9)], graph.GROUP_QUERY_SCHEMA)
    assert rows(solver.group(g, grp, "deviate_tree_iterative", whole=False)).get(1, []) == want([0, 35], [14], 9)


def test_a_cut_holds_all_routes_within_its_cap(spark):
    """The subgraph within a cap is smaller than the graph and loses no route that the cap allows."""
    g, (out, into) = random_graph(spark, 3, 40, True)
    m = mapped.of(g.edges, True)
    p = kernel.Problem(out, into, [0], frozenset([21]), 6)
    every = kernel.escalate(p)[0]
    asked = spark.createDataFrame([(1, 6, [0], [21], every[-1][0])], "qid long, k int, starts array<long>, dest array<long>, cap long")
    found = mapped.between(m, m, asked, 1).collect()
    edges = [(r["src"], r["dst"], r["w"]) for r in found if r["dst"] is not None]
    assert 0 < len(edges) < g.edges.count()
    inner = kernel.Problem(*kernel.adjacency(*zip(*edges, strict=True)), [0], frozenset([21]), 6)
    assert kernel.escalate(inner)[0] == every
    head = next(r for r in found if r["src"] is None)
    assert head["best"] == every[0][0] and head["cap"] == every[-1][0] and head["more"]


@pytest.mark.parametrize("both", [True, False])
def test_landmarks_over_arrays(spark, both):
    """Over the bound landmarks come from the arrays, with the rows that the task and the rounds give."""
    g, _ = random_graph(spark, 5, 30, both)
    chosen, table = landmarks.build(g, 4, most_edges=1)
    task, same = landmarks.build(g, 4)
    assert sorted(map(tuple, chosen.collect())) == sorted(map(tuple, task.collect()))
    assert {r["node"]: r["d"] for r in table.collect()} == {r["node"]: r["d"] for r in same.collect()}
    assert table.where(F.size("d") != 4).count() == 0


@pytest.mark.parametrize("few", [True, False])
def test_a_landmark_table_is_not_broadcast(spark, monkeypatch, few):
    """Spark knows the size of a table made from array files, and only a side that was counted is broadcast."""
    line = spark.range(3000).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(2).alias("w"))
    g = graph.build_graph(line.unionByName(spark.createDataFrame([(9000, 9001, 5)], graph.EDGE_SCHEMA)), bidirectional=True)
    dest = spark.createDataFrame([(1, 70), (1, 30), (1, 5555), (2, 9001), (2, 2900), (3, 9000)], "qid long, node long")
    if not few:
        monkeypatch.setattr(lineage, "small_enough", lambda *_: False)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "16k")
    spark.conf.set("spark.sql.adaptive.autoBroadcastJoinThreshold", "-1")
    try:
        table = landmarks.vectors(g, spark.createDataFrame([(0, 10), (1, 9001)], "pos int, node long"), 2)
        assert table._jdf.queryExecution().optimizedPlan().stats().sizeInBytes() > table.count() == 3003
        found = landmarks.sink_vector(table, dest)
        assert {r["qid"]: r["sink"] for r in found.collect()} == {1: [40, None], 2: [5780, 0], 3: [None, 5]}
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert ("BuildLeft" in plan and "BuildRight" not in plan) if few else ("SortMergeJoin" in plan and "Broadcast" not in plan)
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.autoBroadcastJoinThreshold")


@pytest.mark.parametrize("both", [True, False])
def test_share_of_pairs_from_arrays(spark, monkeypatch, both):
    """Pairs in several parts of a graph, counted over the arrays as over all rows of pairs; no row of a pair is made."""
    g, _ = random_graph(spark, 17, 60, both)
    g = graph.build_graph(g.edges.unionByName(spark.createDataFrame([(5000, 5001, 3), (5001, 5002, 0), (5002, 5001, 1)], graph.EDGE_SCHEMA)), bidirectional=both)
    monkeypatch.setattr(mapped, "AT_ONCE", 7)
    monkeypatch.setattr(mapped, "FRONT", 5)
    pairs = landmarks.all_pairs(g.edges, g.nodes).cache()
    with monkeypatch.context() as only:
        only.setattr(landmarks, "all_pairs", None)
        got = {x: landmarks.percentile(g, x).first() for x in (0, 25, 10**6)}
    for x, r in got.items():
        assert tuple(r) == tuple(landmarks.percentile_position(x, pairs).first())


@pytest.mark.parametrize("method", ["deviate", "deviate_tree_one_shot"])
def test_methods_that_search_in_full_get_the_bounded_subgraph(spark, monkeypatch, method):
    g, (out, into) = random_graph(spark, 11, 14, True)
    monkeypatch.setattr(solver, "FEW_EDGES", 3)
    monkeypatch.setattr(solver, "shared", None)
    q = spark.createDataFrame([(1, 0, "A", 7)], graph.QUERY_SCHEMA)
    assert rows(solver.solve(g, q, method))[1] == kernel.brute_force(kernel.Problem(out, into, [0], frozenset([21, 70]), 7))


def test_a_cap_does_not_let_in_most_of_a_graph_at_once(spark, monkeypatch):
    """Dead ends take up the first cut, so it has too few routes; the next one must not hold all that is within a factor."""
    from kroutes.operators import waves

    monkeypatch.setattr(waves, "solve", None)
    near = [(0, 100 + i, 1) for i in range(30)]  # dead ends: walks, but no routes
    far = [(0, 1000 + i, 100 + i // 8) for i in range(480)]
    rows_ = [(0, 1, 1000), (0, 2, 510), (2, 1, 510), *near, *far]
    g = graph.build_graph(spark.createDataFrame(rows_, graph.EDGE_SCHEMA), spark.createDataFrame([("A", 1)], graph.CATEGORY_SCHEMA), bidirectional=True)
    q = spark.createDataFrame([(1, 0, "A", 2)], graph.QUERY_SCHEMA)
    got = rows(solver.solve(g, q, "escalate", whole=False, most_edges=300))
    assert got[1] == [(1000, 1, (0, 1)), (1020, 2, (0, 2, 1))]


def test_what_no_start_reaches_is_nothing_more(spark):
    """Nodes that lead to the target but are reached from no start are no reason for a larger cap."""
    edges = [(0, 1, 5), (7, 1, 1), (8, 7, 1)]
    g = graph.build_graph(spark.createDataFrame(edges, graph.EDGE_SCHEMA), spark.createDataFrame([("A", 1)], graph.CATEGORY_SCHEMA))
    asked = spark.createDataFrame([(1, 3, [0], [1], None)], "qid long, k int, starts array<long>, dest array<long>, cap long")
    found = mapped.between(mapped.of(g.edges, False), mapped.of(g.redges, False), asked, 1).collect()
    assert [(r["src"], r["dst"]) for r in found if r["dst"] is not None] == [(0, 1)]
    head = next(r for r in found if r["src"] is None)
    assert head["best"] == 5 and not head["more"]


def test_other_categories_are_not_shuffled(spark, tmp_path):
    """The category index is cut to the asked categories before its rows are made distinct."""
    spark.createDataFrame([("A", 1), ("B", 2), ("B", 3)], graph.CATEGORY_SCHEMA).write.parquet(f"{tmp_path}/c")
    g = graph.build_graph(spark.createDataFrame([(1, 2, 1)], graph.EDGE_SCHEMA), spark.read.parquet(f"{tmp_path}/c"))
    for q, of in ((spark.createDataFrame([(1, 2, "A", 2)], graph.QUERY_SCHEMA), graph.members), (spark.createDataFrame([(1, "A", "B", 2)], graph.GROUP_QUERY_SCHEMA), graph.source_members)):
        found = of(g, F.broadcast(q))
        assert [tuple(r) for r in found.collect()] == [(1, 1)]
        plan = found._jdf.queryExecution().optimizedPlan().toString()
        assert 0 <= plan.find("Aggregate [category") < plan.find("Join LeftSemi")


@pytest.mark.parametrize("method", ["escalate", "escalate_back", "escalate_fore", "deviate_tree_one_shot"])
def test_a_query_is_cut_and_solved_in_one_task(spark, monkeypatch, method):
    """Without landmarks no subgraph leaves the task that cuts it, however many caps it takes."""
    g, (out, into) = random_graph(spark, 11, 14, True)
    monkeypatch.setattr(mapped, "between", None)
    monkeypatch.setattr(solver, "grouped", None)
    q = spark.createDataFrame([(1, 0, "A", 7), (2, 35, "B", 40), (3, 999, "A", 2), (4, 5, "A", 2)], graph.QUERY_SCHEMA)
    got = rows(solver.solve(g, q, method, whole=False))
    assert got[1] == kernel.brute_force(kernel.Problem(out, into, [0], frozenset([21, 70]), 7))
    assert got.get(2, []) == kernel.brute_force(kernel.Problem(out, into, [35], frozenset([14]), 40))
    assert got[3] == [(0, 0, (999,))] and 4 not in got
    grp = spark.createDataFrame([(1, "S", "B", 9)], graph.GROUP_QUERY_SCHEMA)
    assert rows(solver.group(g, grp, method, whole=False)).get(1, []) == kernel.brute_force(kernel.Problem(out, into, [0, 35], frozenset([14]), 9))


def test_arrays_of_links_are_the_merged_edges(spark, monkeypatch):
    """Links either way, parallel ones and loops give the arrays that the merged edges give."""
    links = spark.createDataFrame([(1, 2, 5), (2, 1, 3), (1, 2, 9), (3, 3, 1), (2, 3, 0), (9, 1, 4), (None, 1, 1)], graph.EDGE_SCHEMA)
    want = sorted(tuple(r) for r in graph.build_graph(links, bidirectional=True).edges.collect())
    g = graph.build_graph(links, bidirectional=True, few_parallel=True)
    with monkeypatch.context() as only:
        only.setattr(graph.DataFrame, "sortWithinPartitions", None)  # the links are dealt once, and sorted in the tasks that write
        m = mapped.of(g.edges, True)
    assert sorted(tuple(r) for r in mapped.rows_of(spark, m).collect()) == want == sorted(tuple(r) for r in g.edges.collect())
    assert (m.nodes, m.edges) == (4, len(want))
    assert mapped.kept(g.edges).count() == len(want)


def test_later_cuts_are_those_of_new_searches(spark):
    """What a search has found serves the next caps, below it and by edges, with the subgraphs of a search of their own."""
    g, _ = random_graph(spark, 3, 40, True)
    v = mapped.View(mapped.of(g.edges, True))
    starts, dest = np.array([0]), np.array([21])
    kept = mapped.Cuts(v, v, starts, dest)
    seen = lambda r: (sorted(r[0].tolist()), sorted(zip(*(x.tolist() for x in r[1]), strict=True)), r[3])
    for cap, ask in ((None, 8), (None, 30), (25, None), (None, 60), (12, 4)):
        again, new = kept.within(cap, ask), mapped.Cuts(v, v, starts, dest).within(cap, ask)
        assert seen(again) == seen(new) and again[2:] == new[2:]
