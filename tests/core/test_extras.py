"""Walks, trie, ablation floors, measures, views, two-sided landmarks, streamed answers."""

import heapq
import os
import uuid

import pytest
from kroutes.catalog import relational
from kroutes.operators import graph, landmarks, slices, solver, sssp, trie, walks
from kroutes.plans import metrics, views
from kroutes.plans.lineage import shared_dir
from kroutes.sources import graphs
from kroutes.streaming import events
from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def toy(spark):
    return graphs.toy(spark)


def query(spark, k=8):
    return spark.createDataFrame([(1, 1, "H", k)], graph.QUERY_SCHEMA)


def test_walks(spark, toy):
    out = {}
    for r in toy.edges.collect():
        out.setdefault(r["src"], []).append((r["dst"], r["w"]))
    heap, want = [(0, 0, [1])], []
    while len(want) < 12:
        length, hops, path = heapq.heappop(heap)
        if path[-1] in graphs.TOY_TARGETS:
            want.append((length, hops, path))
        for v, w in out[path[-1]]:
            heapq.heappush(heap, (length + w, hops + 1, [*path, v]))
    got = sorted((r["length"], r["hops"], r["path"]) for r in walks.k_walks(toy, query(spark, 12)).collect())
    assert got == sorted(want)


def test_trie(spark):
    routes = spark.createDataFrame([(1, [1, 8, 7]), (1, [1, 3, 6])], "qid long, path array<long>")
    made = trie.insert(trie.vertices(routes.limit(0)), routes)
    assert made.count() == 6
    more = spark.createDataFrame([(1, [1, 3, 7]), (1, [2, 3])], "qid long, path array<long>")
    got = {tuple(r["path"]): r["deviation"] for r in trie.deviation_vertex(made, more).collect()}
    assert got == {(1, 3, 7): [1, 3], (2, 3): [2]}
    assert trie.insert(made, routes).count() == made.count()


def test_division_is_a_partition_and_floors_are_floors(spark, toy):
    routes = solver.solve(toy, query(spark))
    starts = spark.createDataFrame([(1, 1)], "qid long, node long")
    best = F.expr("named_struct('length', 5L, 'hops', 2, 'path', array(1L, 8L, 7L), 'lens', array(0L, 2L, 5L))").cast(slices.FOUND)
    kids = slices.divide(slices.root(starts).withColumn("found", best))
    parts = {tuple(r["path"]): r["parts"] for r in slices.check_partition(kids, routes).collect()}
    assert parts.pop((1, 8, 7)) == 0 and set(parts.values()) == {1}
    dest = graph.members(toy, query(spark))
    tree = sssp.full_tree(toy.redges, dest.select(F.col("qid").alias("key"), "node")).select(F.col("key").alias("qid"), "node", F.col("dist").alias("est"))
    estimate = slices.from_tree(tree)
    found = {r["sid"]: r["found"]["length"] for r in slices.probe(kids.withColumn("tau", F.lit(None).cast("long")), toy.edges, dest).where("found is not null").collect()}
    naive = {r["sid"]: r["floor"] for r in slices.floor_naive(kids, estimate).collect()}
    one = {r["sid"]: r["floor"] for r in slices.one_hop(kids, toy.edges, estimate, dest=dest).collect()}
    two = {r["sid"]: r["floor"] for r in slices.floor_hops(kids, toy.edges, estimate, 2, dest).collect()}
    for sid, length in found.items():
        assert naive[sid] <= one[sid] <= two[sid] <= length
    tight = metrics.tightness(slices.one_hop(kids, toy.edges, estimate, dest=dest), slices.probe(kids.withColumn("tau", F.lit(None).cast("long")), toy.edges, dest).where("found is not null"))
    assert tight.where("share > 1").count() == 0


def test_exactness_and_speedups(spark, toy):
    good = solver.solve(toy, query(spark))
    assert all(metrics.exactness(good, toy.edges).first()[1:])
    bad = good.withColumn("length", F.col("length") + 1)
    assert not metrics.exactness(bad, toy.edges).first()["length_right"]
    table = spark.createDataFrame([("a", 1, 10.0), ("b", 1, 2.0)], "method string, k int, ms double")
    assert {r["method"]: r["speedup"] for r in metrics.speedups(table, "a", ["k"]).collect()} == {"a": 1.0, "b": 5.0}


def test_views_and_functions(spark, toy):
    views.register(spark, toy, query(spark), solver.solve(toy, query(spark, 2)))
    assert [r[0] for r in spark.sql("SELECT route_text(path) FROM routes ORDER BY rank").collect()] == ["1>8>7", "1>3>6"]
    got = spark.sql("SELECT r.rank, t.seq, t.node FROM routes r, LATERAL routes_of(r.path) t").collect()
    native = spark.sql("SELECT rank, posexplode(path) AS (seq, node) FROM routes").collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, native))
    v = spark.createDataFrame([([0.0, 3.0], [4.0, 0.0])], "a array<double>, b array<double>")
    assert v.select(views.vector_distance("a", "b")).first()[0] == 5.0


def test_two_sided_landmarks_on_a_directed_graph(spark):
    g = graph.build_graph(spark.createDataFrame([(1, 2, 4), (2, 3, 1), (3, 1, 2), (1, 3, 9)], graph.EDGE_SCHEMA))
    chosen = spark.createDataFrame([(0, 2)], "pos int, node long")
    table = landmarks.two_sided(g, chosen)
    floors = table.alias("u").crossJoin(table.alias("v")).select(F.col("u.node").alias("a"), F.col("v.node").alias("b"), landmarks.two_sided_floor("u", "v").alias("low"))
    true = {(r["key"], r["node"]): r["dist"] for r in sssp.all_pairs(g.edges, g.nodes).collect()}
    assert all(r["low"] <= true[r["a"], r["b"]] for r in floors.collect())
    heavier = g.edges.withColumn("w", F.col("w") + 1)
    assert landmarks.still_valid(g.edges, heavier) and not landmarks.still_valid(heavier, g.edges)


def test_guided_search(spark, toy):
    starts = spark.createDataFrame([(1, 1), (2, 99)], "qid long, node long")
    dest = spark.createDataFrame([(q, t) for q in (1, 2) for t in graphs.TOY_TARGETS], "qid long, node long")
    assert [tuple(r) for r in sssp.guided(toy.edges, starts, dest).collect()] == [(1, 7, 5)]


def test_answers_over_several_batches(spark, tmp_path):
    """The last answers are those of all events, however the stream cuts them, with the link between two batches."""
    seen = spark.createDataFrame([(1, 10, 7), (2, 12, 1), (3, 20, 5), (4, 21, 3)], "event_id long, s long, user_id long").select("event_id", F.timestamp_seconds("s").alias("ts"), "user_id")
    for i, part in enumerate(("event_id <= 2", "event_id > 2")):
        seen.where(part).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
        for f in (tmp_path / "events").glob("*.parquet"):
            os.utime(f, (1_000_000 + i * 100 if f.stat().st_mtime > 2_000_000 else f.stat().st_mtime,) * 2)
    cats = spark.createDataFrame([("C", 3)], graph.CATEGORY_SCHEMA)
    q = spark.createDataFrame([(1, 7, "C", 2)], graph.QUERY_SCHEMA)
    flow = spark.readStream.schema(seen.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events"))
    assert [(r["length"], r["path"]) for r in events.last_answers(flow, q, cats).collect()] == [(11000, [7, 1, 5, 3])]


def test_streamed_answers_stay_within_the_bound_of_their_sql(spark):
    """A best route of length 0 leaves no room for a longer one, as in the SQL."""
    found = spark.createDataFrame([(1, 1, 0), (1, 2, 4), (2, 1, 5), (2, 2, 15), (2, 3, 16)], "qid long, rank int, length long")
    assert sorted(map(tuple, relational._within(found, 3.0).collect())) == [(1, 1, 0), (2, 1, 5), (2, 2, 15)]


def test_streamed_answers(spark):
    root = f"{shared_dir(spark)}/answers-{uuid.uuid4().hex}"
    cats = spark.createDataFrame([("C", u) for u in range(5)], graph.CATEGORY_SCHEMA)
    q = spark.createDataFrame([(1, 7, "C", 2)], graph.QUERY_SCHEMA)
    events.answers(events.stream(spark, SF), q, cats, f"{root}/state", f"{root}/out").awaitTermination()
    got = spark.read.parquet(f"{root}/out").collect()
    assert len(got) == 2 and all(r["path"][0] == 7 and r["dest"] < 5 for r in got)
