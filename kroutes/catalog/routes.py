"""Method queries: every method, variant and baseline on the derived graphs, and their components."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kroutes.catalog import oracle
from kroutes.functions.expressions import pair_floor, route_text, sample_key
from kroutes.operators import kernel, landmarks, mapped, slices, solver, sssp, trees, waves
from kroutes.operators.graph import GROUP_QUERY_SCHEMA, QUERY_SCHEMA, Graph, members
from kroutes.plans import workloads
from kroutes.sources import graphs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
K = 20

#: Graph name -> (graph, source nodes, category), and the same in SQL: edges, targets, sources, bound factor.
FIRST = "SELECT node FROM (SELECT o_orderkey AS node FROM orders) ORDER BY md5('src:' || node), node LIMIT 1"
POI_T2 = oracle.poi(5)
SQL = {
    "toy": (oracle.TOY, oracle.TOY_T, "SELECT CAST(1 AS BIGINT) AS node", None),
    "chain": (oracle.chain(), POI_T2, FIRST, 2.1),
    "star": (oracle.STAR, "SELECT CAST(r_regionkey AS BIGINT) * 8 + 5 AS node FROM region WHERE r_name = 'ASIA'", "SELECT c_custkey * 8 AS node FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders) ORDER BY md5('src:' || c_custkey * 8), node LIMIT 1", None),
    "trade": (oracle.TRADE, "SELECT s_suppkey * 8 + 1 AS node FROM supplier JOIN nation ON s_nationkey = n_nationkey WHERE n_name = 'NATION_7'", "SELECT p_partkey * 8 AS node FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem) ORDER BY md5('src:' || p_partkey * 8), node LIMIT 1", 2.2),
    "vector": (oracle.VECTOR, "SELECT vec_id AS node FROM embeddings WHERE label = 3", "SELECT vec_id AS node FROM embeddings WHERE label <> 3 ORDER BY md5('src:' || vec_id), node LIMIT 1", 6.0),
}


def _first(df: DataFrame, column: str) -> int:
    return df.select(F.col(column).cast("long").alias("node")).orderBy(sample_key("src", F.col("node")), "node").first()["node"]


def case(spark: SparkSession, sf_dir: str, name: str) -> tuple[Graph, int, str]:
    """(graph, source, category) of a named case."""
    t = lambda n: graphs.table(spark, sf_dir, n)
    if name == "toy":
        return graphs.toy(spark), 1, "H"
    if name == "chain":
        return graphs.order_chain(spark, sf_dir), _first(t("orders"), "o_orderkey"), "POI:T2"
    if name == "star":
        return graphs.star(spark, sf_dir), _first(t("orders").select((F.col("o_custkey") * 8).alias("c")), "c"), "region:ASIA"
    if name == "trade":
        return graphs.trade(spark, sf_dir), _first(t("lineitem").select((F.col("l_partkey") * 8).alias("c")), "c"), "supp_nation:NATION_7"
    if name == "vector":
        return graphs.vectors(spark, sf_dir), _first(t("embeddings").where("label <> 3"), "vec_id"), "label:3"
    raise KeyError(name)


def one(spark: SparkSession, source: int, category: str, k: int) -> DataFrame:
    return spark.createDataFrame([(1, source, category, k)], QUERY_SCHEMA)


def routes(method: str, name: str, k: int = K, with_lm: bool = True, **options) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, source, category = case(spark, sf_dir, name)
        lm = landmarks.build(g, 4 if name == "toy" else landmarks.COUNT)[1] if with_lm and method not in ("deviate", "deviate_tree_one_shot", "deviate_tree_iterative", "floor_first_zero", "escalate_fore_nl") else None
        return solver.as_text(solver.solve(g, one(spark, source, category, k), method, lm=lm, **options))

    return run


def register(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


PLAN = {
    "chain": ["escalate_fore", "deviate_tree_one_shot", "deviate_tree_iterative", "floor_first", "escalate", "escalate_back", "escalate_fore_nl"],
    "toy": list(kernel.METHODS),
    "star": ["deviate", "floor_first", "escalate_back", "escalate_fore"],
    "trade": ["deviate_tree_iterative", "escalate_fore"],
    "vector": ["deviate", "deviate_tree_one_shot", "floor_first", "floor_first_exact", "escalate", "escalate_back", "escalate_fore", "escalate_fore_nl"],
}
for _graph, _methods in PLAN.items():
    for _method in _methods:
        _k = 8 if _graph == "toy" else K
        register(f"q_routes_{_method}_{_graph}", routes(_method, _graph, _k), oracle.routes(*SQL[_graph][:3], _k, SQL[_graph][3]))
# the bounded form (forward trees in rounds, grouped solving inside) and the set-at-a-time form
register("q_routes_escalate_fore_bounded_chain", routes("escalate_fore", "chain", K, with_lm=False, whole=False), oracle.routes(*SQL["chain"][:3], K, 2.1))
register("q_routes_escalate_back_bounded_lm_toy", routes("escalate_back", "toy", 8, whole=False), oracle.routes(*SQL["toy"][:3], 8, None))
register("q_routes_escalate_fore_bounded_lm_chain", routes("escalate_fore", "chain", K, whole=False), oracle.routes(*SQL["chain"][:3], K, 2.1))
register("q_routes_escalate_fore_oversize_toy", routes("escalate_fore", "toy", 2, whole=False, most_edges=2), oracle.routes(*SQL["toy"][:3], 2, None))


def q_ties_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weights in days: many routes of one length, told apart by hops and nodes."""
    g = graphs.order_chain(spark, sf_dir, "days")
    source = _first(graphs.table(spark, sf_dir, "orders"), "o_orderkey")
    return solver.as_text(solver.solve(g, one(spark, source, "POI:T2", 10), "escalate_fore"))


register("q_ties_days", q_ties_days, oracle.routes(oracle.chain("days"), POI_T2, FIRST, 10, 1.4))
register("q_starved", routes("escalate_fore", "toy", 9), oracle.routes(*SQL["toy"][:3], 9, None))


def _waves(name: str, k: int, method: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, source, category = case(spark, sf_dir, name)
        lm = None if waves.MODES[method][1] in ("nothing", "tree") else landmarks.build(g, 4)[1]
        return solver.as_text(waves.solve(g, one(spark, source, category, k), method, lm=lm))

    return run


for _method in ("deviate", "floor_first", "escalate_back", "escalate_fore"):
    register(f"q_routes_{_method}_waves_toy", _waves("toy", 3, _method), oracle.routes(*SQL["toy"][:3], 3, None))


def _pair(method: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, source, _ = case(spark, sf_dir, "chain")
        target = g.categories.where("category = 'POI:T1'").agg(F.min("node")).first()[0]
        return solver.as_text(solver.pair(g, spark.createDataFrame([(1, source, target, 10)], "qid long, source long, target long, k int"), method))

    return run


POI_T1 = oracle.poi(1)
for _method in ("deviate_tree_one_shot", "deviate_tree_iterative", "floor_first", "escalate", "escalate_back", "escalate_fore", "escalate_fore_nl"):
    register(f"q_pair_{_method}", _pair(_method), oracle.routes(SQL["chain"][0], f"SELECT min(node) AS node FROM ({POI_T1})", FIRST, 10, 2.1))


#: Methods whose small group query is on the graph of the parts, and that query in SQL.
GIVEN = ("deviate", "deviate_tree_iterative", "escalate_back", "escalate_fore_nl", "escalate_fore")
GROUP_PARTS = oracle.routes(oracle.PARTS, oracle.PARTS_T, "SELECT DISTINCT CAST(substr(p_brand, 7) AS BIGINT) AS node FROM part WHERE p_brand IN ('Brand#3', 'Brand#7')", 6, 3.3)


def _group(method: str, name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        if name == "toy":
            if method in GIVEN:
                g = graphs.parts(spark, sf_dir)
            else:
                g = graphs.toy(spark)
                g = Graph(g.edges, g.categories.unionByName(spark.createDataFrame([("S", 3), ("S", 7)], "category string, node long")), True)
            return solver.as_text(solver.group(g, spark.createDataFrame([(1, "S", "H", 6)], GROUP_QUERY_SCHEMA), method))
        g = workloads.group_sources(graphs.order_chain(spark, sf_dir), graphs.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("node")))
        return solver.as_text(solver.group(g, spark.createDataFrame([(1, "GRP", "POI:T2", K)], GROUP_QUERY_SCHEMA), method))

    return run


GROUP_SOURCES = "SELECT o_orderkey AS node FROM orders ORDER BY md5('grp:' || o_orderkey), o_orderkey LIMIT 4"
for _method in ("escalate_fore", "escalate_fore_nl", "escalate", "escalate_back", "floor_first", "deviate", "deviate_tree_iterative"):
    register(f"q_group_{_method}_toy", _group(_method, "toy"), GROUP_PARTS if _method in GIVEN else oracle.routes(oracle.TOY, oracle.TOY_T, "SELECT CAST(node AS BIGINT) AS node FROM (VALUES (3), (7)) AS v(node)", 6, None))
for _method in ("escalate", "escalate_back", "escalate_fore", "escalate_fore_nl", "deviate_tree_iterative"):
    register(f"q_group_{_method}_chain", _group(_method, "chain"), oracle.routes(oracle.chain(), POI_T2, GROUP_SOURCES, K, 2.2))


def _edge_case(source_sql: str, category: str, k: int, build: Callable) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, source = build(spark, sf_dir)
        return solver.as_text(solver.solve(g, one(spark, source, category, k)))

    return run


register("q_source_in_target", _edge_case("7", "H", 2, lambda s, d: (graphs.toy(s), 7)), oracle.routes(oracle.TOY, oracle.TOY_T, "SELECT CAST(7 AS BIGINT) AS node", 2, None))
register("q_unreachable", _edge_case("0", "end:1", 3, lambda s, d: (graphs.talk(s, d), 0)), oracle.routes(oracle.TALK, "SELECT conv_id * 1000 + max(turn) AS node FROM conversations WHERE conv_id = 1 GROUP BY conv_id", "SELECT CAST(0 AS BIGINT) AS node", 3, None))
register("q_talk_chain", _edge_case("0", "end:0", 3, lambda s, d: (graphs.talk(s, d), 0)), oracle.routes(oracle.TALK, "SELECT conv_id * 1000 + max(turn) AS node FROM conversations WHERE conv_id = 0 GROUP BY conv_id", "SELECT CAST(0 AS BIGINT) AS node", 3, None))


# --- components


def _tree(direction: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, source, category = case(spark, sf_dir, "chain")
        if direction == "forward":
            seeds = spark.createDataFrame([(1, source, 0)], "key long, node long, dist long")
            return sssp.distances(g.edges, seeds).select("node", "dist")
        dest = members(g, one(spark, source, category, 1)).select(F.col("qid").alias("key"), "node")
        return sssp.full_tree(g.redges, dest).select("node", "dist")

    return run


register("q_sssp_forward", _tree("forward"), f"WITH RECURSIVE {oracle.chain()}, s AS ({FIRST}), {oracle.from_sources()} SELECT node, d AS dist FROM f")
register("q_full_tree", _tree("backward"), f"WITH RECURSIVE {oracle.chain()}, t AS ({POI_T2}), {oracle.to_targets()} SELECT node, d AS dist FROM h")


def _toy_landmarks(spark: SparkSession) -> tuple[Graph, DataFrame, DataFrame]:
    g = graphs.toy(spark)
    found = sssp.all_pairs(g.edges, spark.createDataFrame([(1,), (4,)], "node long"))
    table = landmarks.table_of(found.withColumn("key", F.when(F.col("key") == 1, 0).otherwise(1)), 2)
    return g, found, table


TOY_LM = f"WITH RECURSIVE {oracle.TOY}, a1 AS (SELECT CAST(1 AS BIGINT) AS node), a4 AS (SELECT CAST(4 AS BIGINT) AS node), {oracle.from_sources('f1', 'a1')}, {oracle.from_sources('f4', 'a4')}, lm AS (SELECT f1.node, f1.d AS d1, f4.d AS d4 FROM f1 JOIN f4 ON f1.node = f4.node)"
register("q_landmark_table", lambda s, d: _toy_landmarks(s)[2].select("node", F.get("d", F.lit(0)).alias("d1"), F.get("d", F.lit(1)).alias("d4")), f"{TOY_LM} SELECT node, d1, d4 FROM lm")


def q_pair_floor(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, _, table = _toy_landmarks(spark)
    other = F.broadcast(table.select(F.col("node").alias("v"), F.col("d").alias("dv")))
    return table.select(F.col("node").alias("u"), F.col("d").alias("du")).join(other, F.col("u") < F.col("v")).select("u", "v", pair_floor(F.col("dv"), F.col("du")).alias("low"))


register("q_pair_floor", q_pair_floor, f"{TOY_LM} SELECT a.node AS u, b.node AS v, greatest(0, b.d1 - a.d1, b.d4 - a.d4) AS low FROM lm a JOIN lm b ON a.node < b.node")


def _floors(exact: bool) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graphs.parts(spark, sf_dir)
        found = sssp.all_pairs(g.edges, spark.createDataFrame([(1,), (4,)], "node long"))
        table = landmarks.table_of(found.withColumn("key", F.when(F.col("key") == 1, 0).otherwise(1)), 2)
        dest = members(g, one(spark, 1, "H", 1))
        nodes = table.select(F.lit(1).cast("long").alias("qid"), "node")
        made = landmarks.set_floor_exact(nodes, table, dest) if exact else landmarks.set_floor(nodes, table, landmarks.sink_vector(table, dest))
        return made.select("node", "est")

    return run


PARTS_LM = TOY_LM.replace(oracle.TOY, oracle.PARTS)
register("q_agg_set_floor_eq1", _floors(True), f"{PARTS_LM} SELECT a.node, min(greatest(0, b.d1 - a.d1, b.d4 - a.d4)) AS est FROM lm a, lm b WHERE b.node IN ({oracle.PARTS_T}) GROUP BY a.node")
register("q_agg_set_floor_eq2", _floors(False), f"{PARTS_LM}, z AS (SELECT min(d1) AS s1, min(d4) AS s4 FROM lm WHERE node IN ({oracle.PARTS_T})) SELECT node, greatest(0, s1 - d1, s4 - d4) AS est FROM lm, z")


def q_landmarks_pick(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Farthest-point choice in distributed rounds on the toy graph, with the same choice in one task beside it."""
    g = graphs.toy(spark)
    rounds, _ = landmarks.pick(g, 3)
    task, _ = landmarks.build(g, 3)
    return rounds.select(F.col("pos").cast("long").alias("pos"), "node").join(task.select(F.col("pos").cast("long").alias("pos"), F.col("node").alias("node_in_task")), "pos")


EVERY_PAIR = f"""WITH RECURSIVE {{edges}}, ap(a, b, d) USING KEY (a, b) AS (
  SELECT src, src, CAST(0 AS BIGINT) FROM (SELECT DISTINCT src FROM e) UNION
  SELECT ap.a, e.dst, min(ap.d + e.w) FROM ap JOIN e ON e.src = ap.b LEFT JOIN recurring.ap r ON r.a = ap.a AND r.b = e.dst WHERE r.d IS NULL OR ap.d + e.w < r.d GROUP BY ap.a, e.dst)"""
_far = lambda chosen: f"SELECT b AS node FROM (SELECT b, min(d) AS d FROM ap WHERE a IN ({chosen}) GROUP BY b) ORDER BY d DESC, b LIMIT 1"
register(
    "q_landmarks_pick", q_landmarks_pick,
    EVERY_PAIR.format(edges=oracle.TOY) + f", s AS (SELECT src AS node FROM e ORDER BY md5('lm:' || src), src LIMIT 1), l0 AS ({_far('SELECT node FROM s')}), l1 AS ({_far('SELECT node FROM l0')}), l2 AS ({_far('SELECT node FROM l0 UNION ALL SELECT node FROM l1')})"
    " SELECT CAST(pos AS BIGINT) AS pos, node, node AS node_in_task FROM (SELECT 0 AS pos, node FROM l0 UNION ALL SELECT 1, node FROM l1 UNION ALL SELECT 2, node FROM l2)",
)


def q_back_tree_toy(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graphs.toy(spark)
    q = one(spark, 1, "H", 1)
    return trees.backward(g.redges, members(g, q), q.select("qid", F.col("source").alias("node"))).select("node", "dist")


register("q_back_tree_toy", q_back_tree_toy, f"WITH RECURSIVE {oracle.TOY}, t AS ({oracle.TOY_T}), {oracle.to_targets()} SELECT node, d AS dist FROM h WHERE d <= (SELECT d FROM h WHERE node = 1)")


def q_fore_tree_toy_tau7(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graphs.toy(spark)
    grown = trees.forward(g.edges, spark.createDataFrame([(1, 1)], "qid long, node long"))
    caps = spark.createDataFrame([(1, 7)], "qid long, cap long")
    grown.grow(caps)
    return grown.settled(caps).join(members(g, one(spark, 1, "H", 1)), ["qid", "node"], "left_semi").select("node", "dist")


register("q_fore_tree_toy_tau7", q_fore_tree_toy_tau7, f"WITH RECURSIVE {oracle.TOY}, s AS (SELECT CAST(1 AS BIGINT) AS node), {oracle.from_sources()} SELECT node, d AS dist FROM f WHERE d <= 7 AND node IN ({oracle.TOY_T})")


def _best_slice(g: Graph) -> DataFrame:
    """The slice of all routes from brand 1 to brand 4, with its best route found by a probe."""
    root = slices.root(g.spark.createDataFrame([(1, 1)], "qid long, node long"))
    dest = members(g, one(g.spark, 1, "brand:4", 1))
    got = slices.probe(root.withColumn("tau", F.lit(None).cast("long")), g.edges, dest)
    return root.drop("found").join(got.select("qid", "sid", "found"), ["qid", "sid"])


def q_divide_toy(spark: SparkSession, sf_dir: str) -> DataFrame:
    kids = slices.divide(_best_slice(graphs.parts(spark, sf_dir)))
    return kids.select(route_text(F.col("prefix")).alias("prefix"), route_text(F.col("banned")).alias("banned"), "closed", slices.prefix_length().alias("plen"))


# every way from one brand to another leads over one class or more, and two links cost less than four
BEST = f"WITH RECURSIVE {oracle.PARTS}, r AS (SELECT a.dst AS x, a.w AS first, a.w + b.w AS len FROM e a JOIN e b ON b.src = a.dst WHERE a.src = 1 AND b.dst = 4 ORDER BY len, x LIMIT 1), kids AS (SELECT [1] AS path, [x] AS ban, false AS closed, CAST(0 AS BIGINT) AS plen FROM r UNION ALL SELECT [1, x], [4], false, first FROM r UNION ALL SELECT [1, x, 4], [], true, len FROM r)"
register("q_divide_toy", q_divide_toy, f"{BEST} SELECT array_to_string(path, '>') AS prefix, array_to_string(ban, '>') AS banned, closed, plen FROM kids")


def q_floor_onehop(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graphs.parts(spark, sf_dir)
    kids = slices.divide(_best_slice(g))
    tree = sssp.full_tree(g.redges, members(g, one(spark, 1, "brand:4", 1)).select(F.col("qid").alias("key"), "node")).select(F.col("key").alias("qid"), "node", F.col("dist").alias("est"))
    return slices.one_hop(kids, g.edges, tree).select(route_text(F.col("prefix")).alias("prefix"), "floor")


register("q_floor_onehop", q_floor_onehop, f"{BEST}, t AS (SELECT CAST(4 AS BIGINT) AS node), {oracle.to_targets()} SELECT array_to_string(path, '>') AS prefix, plen + min(e.w + h.d) AS floor FROM kids JOIN e ON e.src = path[-1] JOIN h ON h.node = e.dst WHERE NOT list_contains(path, e.dst) AND NOT list_contains(ban, e.dst) GROUP BY path, plen")


def _probe(tau: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graphs.toy(spark)
        s = spark.createDataFrame([(1, "p", [1, 3], [6], False, 3, 3)], "qid long, sid string, prefix array<long>, banned array<long>, closed boolean, plen long, floor long")
        got = slices.probe(s.withColumn("tau", F.lit(tau).cast("long")), g.edges, members(g, one(spark, 1, "H", 1)))
        return got.where("found is not null").select("sid", "found.length", route_text(F.col("found.path")).alias("path_txt"))

    return run


register("q_probe_miss", _probe(6), "SELECT '' AS sid, CAST(0 AS BIGINT) AS length, '' AS path_txt WHERE false")
register("q_probe_hit", _probe(7), "SELECT 'p' AS sid, CAST(7 AS BIGINT) AS length, '1>3>7' AS path_txt")


def q_counters_lemma41(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Searches of each method for the worked example with three answers."""
    g = graphs.toy(spark)
    out = None
    for method in ("deviate", "floor_first_zero", "floor_first"):
        exact = sssp.all_pairs(g.edges, g.nodes)
        lm = landmarks.table_of(exact.withColumn("key", F.col("key") - 1), 8)
        got = solver.solve(g, one(spark, 1, "H", 3), method, lm=lm, counters=True).where("rank = 0").select(F.lit(method).alias("method"), "searches")
        out = got if out is None else out.unionByName(got)
    return out


register("q_counters_lemma41", q_counters_lemma41, "SELECT * FROM (VALUES ('deviate', CAST(9 AS BIGINT)), ('floor_first_zero', 7), ('floor_first', 3)) AS v(method, searches)")


def q_counters_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Work of each tree of the worked example for one answer: nodes settled and edges looked at, trees included."""
    g = graphs.toy(spark)
    out = None
    for method in ("escalate_back", "escalate_fore_nl"):
        got = solver.solve(g, one(spark, 1, "H", 1), method, counters=True).where("rank = 0").select(F.lit(method).alias("method"), "nodes", "edges", "tree")
        out = got if out is None else out.unionByName(got)
    return out


# a tree that stops at the nearest end settles what is no farther; each settled node has its edges looked at once
_WORK = "SELECT '{method}' AS method, count(*) AS nodes, CAST(sum((SELECT count(*) FROM e WHERE e.src = x.node)) AS BIGINT) AS edges, count(*) AS tree FROM {side} x WHERE x.d <= {stop}"
register(
    "q_counters_trees", q_counters_trees,
    f"WITH RECURSIVE {oracle.TOY}, t AS ({oracle.TOY_T}), s AS (SELECT CAST(1 AS BIGINT) AS node), {oracle.to_targets()}, {oracle.from_sources()} "
    + _WORK.format(method="escalate_back", side="h", stop="(SELECT d FROM h WHERE node = 1)") + " UNION ALL " + _WORK.format(method="escalate_fore_nl", side="f", stop="(SELECT min(f.d) FROM f JOIN t ON t.node = f.node)"),
)


def q_percentile_fig11(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Position of the longest distance to the targets within all pair distances (vector graph, all pairs)."""
    g, _, category = case(spark, sf_dir, "vector")
    dest = g.categories.where(F.col("category") == category).select(F.lit(1).cast("long").alias("key"), "node")
    longest = landmarks.farthest_node(sssp.full_tree(mapped.kept(g.edges), dest)).first()["longest"]  # edges go both ways
    return landmarks.percentile(g, longest).select("longest", F.round("share", 9).alias("share"))


register(
    "q_percentile_fig11", q_percentile_fig11,
    EVERY_PAIR.format(edges=oracle.VECTOR) + f", far AS (SELECT max(d) AS longest FROM (SELECT a, min(d) AS d FROM ap WHERE b IN ({SQL['vector'][1]}) GROUP BY a)) SELECT longest, round(avg(CASE WHEN d <= longest THEN 1.0 ELSE 0.0 END), 9) AS share FROM ap, far GROUP BY longest",
)


def _query_set(group: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g, _, category = case(spark, sf_dir, "chain")
        return workloads.query_sets(g, category, per_group=100).where(F.col("band") == group).select("node", "dist", F.col("band").cast("long").alias("band"))

    return run


for _q in (1, 2, 3, 4, 5):
    register(
        f"q_query_set_Q{_q}", _query_set(_q),
        f"WITH RECURSIVE {oracle.chain()}, t AS ({POI_T2}), {oracle.to_targets()}, g AS (SELECT node, d, ntile(5) OVER (ORDER BY d, node) AS band FROM h), p AS (SELECT *, row_number() OVER (PARTITION BY band ORDER BY md5('src:' || node), node) AS rn FROM g) SELECT node, d AS dist, band FROM p WHERE rn <= 100 AND band = {_q}",
    )


def _motive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """In how many of the best routes each node occurs (importance of nodes between two sets)."""
    found = routes("escalate_fore", "vector")(spark, sf_dir)
    return found.select(F.explode(F.split("path_txt", ">")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("routes"))


register("q_agg_node_importance", _motive, f"SELECT node, count(*) AS routes FROM (SELECT unnest(string_split(path_txt, '>')) AS node FROM ({oracle.routes(*SQL['vector'][:3], K, 6.0)})) GROUP BY node")


def _stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = routes("escalate", "vector")(spark, sf_dir)
    return found.groupBy("qid").agg(F.count(F.lit(1)).alias("n"), F.sum("length").alias("total"), F.min("length").alias("shortest"), F.max("length").alias("longest"), F.round(F.avg("hops"), 6).alias("mean_hops"))


register("q_agg_route_stats", _stats, f"SELECT qid, count(*) AS n, CAST(sum(length) AS BIGINT) AS total, min(length) AS shortest, max(length) AS longest, round(avg(hops), 6) AS mean_hops FROM ({oracle.routes(*SQL['vector'][:3], K, 6.0)}) GROUP BY qid")

