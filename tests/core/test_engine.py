"""DataFrame engine against the kernels and brute force, registered queries against DuckDB, and plan shapes."""

import glob
import os
import random

import duckdb
import pytest
from kroutes.catalog import relational, routes
from kroutes.operators import graph, kernel, landmarks, slices, solver, sssp, waves
from kroutes.plans import workloads
from kroutes.plans.lineage import Scratch
from kroutes.sources import graphs
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def small(spark):
    rng = random.Random(5)
    edges = [(a, b, rng.randint(0, 9)) for a in range(12) for b in range(12) if a != b and rng.random() < 0.25]
    frame = spark.createDataFrame(edges, graph.EDGE_SCHEMA)
    cats = spark.createDataFrame([("A", 3), ("A", 7), ("B", 11), ("S", 0), ("S", 7)], graph.CATEGORY_SCHEMA)
    return graph.build_graph(frame, cats), edges


def expected(edges, starts, dest, k):
    out, into = kernel.adjacency(*zip(*edges, strict=True))
    return kernel.brute_force(kernel.Problem(out, into, starts, frozenset(dest), k))


def rows(df):
    got = {}
    for r in sorted(df.collect(), key=lambda r: (r["qid"], r["rank"])):
        got.setdefault(r["qid"], []).append((r["length"], r["hops"], tuple(r["path"])))
    return got


def batch(spark):
    return spark.createDataFrame([(1, 0, "A", 6), (2, 5, "B", 4), (3, 7, "A", 3), (4, 99, "A", 2)], graph.QUERY_SCHEMA)


@pytest.mark.parametrize("whole", [True, False])
@pytest.mark.parametrize("method", ["escalate_back", "escalate_fore"])
def test_batch_of_queries(spark, small, method, whole):
    g, edges = small
    lm = landmarks.build(g, 3)[1]
    got = rows(solver.solve(g, batch(spark), method, lm=lm, whole=whole))
    assert got.get(1, []) == expected(edges, [0], [3, 7], 6)
    assert got.get(2, []) == expected(edges, [5], [11], 4)
    assert got.get(3, []) == expected(edges, [7], [3, 7], 3)
    assert 4 not in got


def test_queries_over_the_group_bound_go_to_the_waves(spark, small):
    g, edges = small
    q = spark.createDataFrame([(1, 0, "A", 1)], graph.QUERY_SCHEMA)
    found = solver.solve(g, q, "escalate_back", whole=False, most_edges=2, counters=True)
    assert rows(found.where("rank > 0"))[1] == expected(edges, [0], [3, 7], 1)
    assert found.where("rank = 0 and searches > 0").count() == 1


def test_group_and_pair(spark, small):
    g, edges = small
    q = spark.createDataFrame([(1, "S", "A", 5)], graph.GROUP_QUERY_SCHEMA)
    assert rows(solver.group(g, q, whole=False))[1] == expected(edges, [0, 7], [3, 7], 5)
    pairs = spark.createDataFrame([(1, 0, 9, 3)], "qid long, source long, target long, k int")
    assert rows(solver.pair(g, pairs)).get(1, []) == expected(edges, [0], [9], 3)


@pytest.mark.parametrize("method", ["floor_first", "escalate_fore"])
def test_waves(spark, small, method):
    g, edges = small
    lm = landmarks.build(g, 3)[1]
    q = spark.createDataFrame([(1, 0, "A", 2), (2, 5, "B", 1), (3, 99, "A", 1)], graph.QUERY_SCHEMA)
    log = []
    found = waves.solve(g, q, method, lm=lm, log=log, counters=True)
    got = rows(found.where("rank > 0"))
    assert got[1] == expected(edges, [0], [3, 7], 2) and got.get(2, []) == expected(edges, [5], [11], 1)
    assert log and log[-1]["open"] == 0 and sum(x["searches"] for x in log) == found.agg(F.sum("searches")).first()[0]
    assert found.where("rank = 0").count() == 3


def test_empty_graph_and_queries(spark):
    g = graph.build_graph(spark.createDataFrame([], graph.EDGE_SCHEMA))
    assert solver.solve(g, spark.createDataFrame([(1, 0, "A", 2)], graph.QUERY_SCHEMA)).count() == 0
    assert solver.solve(graphs.toy(spark), spark.createDataFrame([], graph.QUERY_SCHEMA)).count() == 0
    assert landmarks.build(g, 2)[1].count() == 0


def test_graph_assembly(spark):
    raw = spark.createDataFrame([(1, 2, 5), (1, 2, 3), (2, 2, 1)], graph.EDGE_SCHEMA)
    assert [tuple(r) for r in graph.build_graph(raw).edges.collect()] == [(1, 2, 3)]
    for bad in ((1, 2, -1), (1, 2, None), (None, 2, 1)):
        with pytest.raises(ValueError):
            graph.validate_graph(spark.createDataFrame([bad], graph.EDGE_SCHEMA))
    with pytest.raises(ValueError):
        graph.build_graph(spark.createDataFrame([(1, 2, 0.5)], "src long, dst long, w double"))
    assert graph.build_graph(spark.createDataFrame([(1, 2, 0.5)], "src long, dst long, w double"), scale=10).edges.first()["w"] == 5


def test_split_edges(spark):
    g = graph.build_graph(spark.createDataFrame([(1, 3, 3), (3, 4, 5)], graph.EDGE_SCHEMA), bidirectional=True)
    pois = spark.createDataFrame([(1, 3, 1, 50, "P"), (3, 4, 2, 60, "P"), (3, 4, 4, 61, "P")], "src long, dst long, offset long, node long, category string")
    got = {(r["src"], r["dst"]): r["w"] for r in graph.split_edges(g, pois).edges.collect()}
    one = {(1, 50): 1, (50, 3): 2, (3, 60): 2, (60, 61): 2, (61, 4): 1}
    assert got == one | {(b, a): w for (a, b), w in one.items()}


def test_unroll_and_trees(spark):
    g = graphs.toy(spark)
    dest = spark.createDataFrame([(1, t) for t in graphs.TOY_TARGETS], "key long, node long")
    tree = sssp.full_tree(g.redges, dest)
    got = {r["node"]: r["path"] for r in sssp.unroll(tree, tree.select("key", "node")).collect()}
    assert got[1] == [1, 8, 7] and got[3] == [3, 6] and got[4] == [4]


def test_virtual_reductions(spark):
    g = graphs.toy(spark)
    dest = spark.createDataFrame([(t,) for t in graphs.TOY_TARGETS], "node long")
    assert graph.with_sink(g, dest).where("dst = -1").count() == 3
    assert graph.with_source(g, dest).where("src = -2").count() == 3


def test_probe_contract_in_rounds(spark):
    g = graphs.toy(spark)
    dest = graph.members(g, spark.createDataFrame([(1, 1, "H", 1)], graph.QUERY_SCHEMA))
    s = spark.createDataFrame([(1, "a", [1, 3], [6], False, [0, 3], 6), (1, "b", [1, 3], [6], False, [0, 3], 7), (1, "c", [1, 8, 7], [3], True, [0, 2, 5], None)], "qid long, sid string, prefix array<long>, banned array<long>, closed boolean, lens array<long>, tau long")
    got = {r["sid"]: (r["found"] and r["found"]["length"], r["cut"]) for r in slices.probe(s, g.edges, dest).collect()}
    assert got["a"] == (None, True) and got["b"][0] == 7 and got["c"] == (None, False)


def test_workloads(spark):
    g = graphs.order_chain(spark, SF)
    picked = {r["wanted"]: r["size"] for r in workloads.pick_categories(g, (1, 8, 14)).collect()}
    assert picked[8] == 8
    tiled = graphs.tiled(g, 3, 1500)
    assert tiled.edges.count() == 3 * g.edges.count() + 4
    queries = workloads.as_queries(spark.createDataFrame([(5,), (3,)], "node long"), "POI:T1", 4)
    assert [tuple(r) for r in queries.orderBy("qid").collect()] == [(1, 3, "POI:T1", 4), (2, 5, "POI:T1", 4)]


def test_landmarks_in_rounds_and_in_one_task(spark):
    g = graphs.toy(spark)
    rounds, found = landmarks.pick(g, 3)
    task, table = landmarks.build(g, 3)
    assert sorted(map(tuple, rounds.collect())) == sorted(map(tuple, task.collect()))
    assert {r["node"]: r["d"] for r in landmarks.table_of(found, 3).collect()} == {r["node"]: r["d"] for r in table.collect()}


def test_a_search_writes_its_improvements_only(spark):
    """A long thin graph: a label is written when it improves, however many rounds follow, and later seeds touch what they improve."""
    n = 60
    edges = spark.createDataFrame([(i, i + 1, 1) for i in range(n)] + [(0, n, 5 * n)], graph.EDGE_SCHEMA)
    scratch = Scratch(spark, "path")
    found = sssp.Relaxation(scratch.keep(edges), scratch)
    found.run(spark.createDataFrame([(1, 0, 0)], "key long, node long, dist long"))
    assert {r["node"]: r["dist"] for r in found.best().collect()} == {i: i for i in range(n + 1)}
    assert found.log.written == n + 2 and found.rounds <= 20  # the last node improves once
    found.run(spark.createDataFrame([(1, n - 3, 0)], "key long, node long, dist long"))
    assert found.log.written == n + 2 + 4


def test_nearest_is_exact(spark):
    rng = random.Random(1)
    points = [(i, [rng.choice([0.0, 5.0]) + rng.random() for _ in range(3)]) for i in range(150)] + [(150 + i, [1.0, 1.0, 1.0]) for i in range(10)]
    rows_ = spark.createDataFrame(points, "id long, v array<double>")
    got = {}
    for r in graphs.nearest(rows_, 3, Scratch(spark, "nearest"), part_rows=4).collect():
        got.setdefault(r["id"], set()).add(r["other"])
    for i, v in points:
        ranked = sorted((sum((a - b) * (a - b) for a, b in zip(v, u, strict=True)) ** 0.5, j) for j, u in points if j != i)
        assert got[i] == {j for _, j in ranked[:3]}


def plan(df):
    return df._jdf.queryExecution().toString()


def test_scans_are_pruned_and_filters_pushed(spark):
    text = plan(graphs.table(spark, SF, "orders").where("o_orderkey > 5").select("o_orderkey"))
    assert "ReadSchema: struct<o_orderkey:bigint>" in text and "PushedFilters: [IsNotNull(o_orderkey), GreaterThan(o_orderkey,5)]" in text


def test_relaxation_aggregates_before_the_shuffle(spark):
    e = graphs.toy(spark).edges
    text = plan(e.groupBy("dst").agg(F.min(F.struct("w", "src"))))
    assert "partial_min" in text


ON_PARTS = [
    "q_agg_set_floor_eq1", "q_agg_set_floor_eq2", "q_cte_recursive_reach", "q_cte_recursive_routes", "q_cte_recursive_sssp_bounded", "q_divide_toy", "q_floor_onehop", "q_group_deviate_toy",
    "q_group_deviate_tree_iterative_toy", "q_group_escalate_back_toy", "q_group_escalate_fore_nl_toy", "q_group_escalate_fore_toy",
]


@pytest.mark.parametrize("name", ON_PARTS)
def test_small_queries_read_the_parts(spark, tmp_path, name):
    with pytest.raises(Exception, match="part.parquet"):
        (relational.QUERIES | routes.QUERIES)[name](spark, str(tmp_path)).collect()


QUICK = [n for n in relational.ORACLES if not n.startswith(("q_stream", "q_edges_near"))]


@pytest.mark.parametrize("name", [*QUICK, "q_stream_tumbling", "q_stream_edges", "q_stream_state", "q_counters_trees", "q_landmarks_pick", "q_divide_toy", "q_probe_hit", "q_probe_miss", "q_routes_escalate_fore_chain", "q_group_escalate_fore_toy", "q_counters_lemma41"])
def test_query_equals_its_oracle(spark, name):
    queries, oracles = relational.QUERIES | routes.QUERIES, relational.ORACLES | routes.ORACLES
    db = duckdb.connect()
    db.sql("SET timezone = 'UTC'")
    for f in glob.glob(f"{SF}/*.parquet"):
        db.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    found = queries[name](spark, SF)
    want = db.sql(oracles[name])
    columns = sorted(found.columns)
    assert columns == sorted(want.columns)
    key = lambda r: tuple((x is not None, str(x)) for x in r)
    got = sorted((tuple(r[c] for c in columns) for r in found.collect()), key=key)
    assert got == sorted(db.sql(f"SELECT {', '.join(chr(34) + c + chr(34) for c in columns)} FROM want").fetchall(), key=key)
