"""Operator queries around the methods: scans, sources, sinks, joins, aggregates, windows, sets, functions, streaming."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kroutes.catalog import oracle
from kroutes.functions.expressions import sample_key
from kroutes.operators import graph as gr
from kroutes.operators import labels, landmarks, slices, solver, sssp
from kroutes.plans import metrics
from kroutes.plans.lineage import shared_dir
from kroutes.sources import graphs
from kroutes.streaming import events as streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None, name: str | None = None):
    """Register a query and its oracle under the function's name."""
    def keep(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return keep


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return graphs.table(spark, sf_dir, name)


def chain(spark: SparkSession, sf_dir: str) -> gr.Graph:
    return graphs.order_chain(spark, sf_dir)


CHAIN = f"WITH {oracle.chain()} "
POI_T2 = oracle.poi(5)

# --- scans with column pruning

SCANS = {
    "region": "r_regionkey, r_name", "nation": "n_nationkey, n_regionkey", "customer": "c_custkey, c_mktsegment", "supplier": "s_suppkey, s_nationkey",
    "part": "p_partkey, p_brand", "orders": "o_orderkey, o_orderpriority", "lineitem": "l_orderkey, l_linenumber, l_returnflag", "events": "event_id, event_type",
    "documents": "doc_id, lang", "embeddings": "vec_id, label", "pages": "page_id, url", "benchmark": "item_id, text", "labels": "doc_id, quality", "conversations": "conv_id, turn, role",
}


def _scan(name: str) -> Query:
    return lambda spark, sf_dir: t(spark, sf_dir, name).select(*SCANS[name].split(", "))


for _name, _columns in SCANS.items():
    query(f"SELECT {_columns} FROM {_name}", f"q_scan_{_name}")(_scan(_name))

# --- derived edges


def _edges(build: Callable) -> Query:
    return lambda spark, sf_dir: gr.validate_graph(build(spark, sf_dir).edges).select("src", "dst", "w")


for _name, _build, _sql in (
    ("chain_price", graphs.order_chain, oracle.chain()),
    ("chain_days", lambda s, d: graphs.order_chain(s, d, "days"), oracle.chain("days")),
    ("trade", graphs.trade, oracle.TRADE),
    ("star", graphs.star, oracle.STAR),
    ("vector", graphs.vectors, oracle.VECTOR),
    ("handoff", graphs.handoffs, oracle.HANDOFF),
    ("links", graphs.page_links, oracle.LINKS),
    ("talk", graphs.talk, oracle.TALK),
):
    query(f"WITH {_sql} SELECT src, dst, w FROM e", f"q_edges_{_name}")(_edges(_build))
query(
    r"""WITH d AS (SELECT doc_id, string_split_regex(lower(coalesce(text, '')), '\s+') AS t FROM documents),
      g AS (SELECT doc_id, unnest(list_distinct(list_transform(range(1, len(t) - 3), lambda i: CAST('0x' || substr(md5(array_to_string(t[i : i + 4], ' ')), 1, 12) AS BIGINT)))) AS g FROM d WHERE len(t) >= 5),
      n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id), h AS (SELECT g, list(doc_id ORDER BY doc_id) AS s FROM g GROUP BY g HAVING count(*) > 1),
      c AS (SELECT s, min(g) AS hub, count(*) AS shared FROM h GROUP BY s), m AS (SELECT unnest(s) AS doc_id, hub, shared FROM c),
      u AS (SELECT doc_id * 2 AS src, hub * 2 + 1 AS dst, CAST(floor(1000 * (n - shared) / n) AS BIGINT) + 1 AS w FROM m JOIN n USING (doc_id))
      SELECT src, dst, w FROM u UNION ALL SELECT dst, src, w FROM u""",
    "q_edges_near",
)(_edges(graphs.near_documents))


@query(CHAIN + "SELECT dst AS src, src AS dst, w FROM e")
def q_reverse_edges(spark, sf_dir):
    return gr.reverse(chain(spark, sf_dir)).edges.select("src", "dst", "w")


@query(f"WITH {oracle.STAR} SELECT src AS node, count(*) AS degree FROM e GROUP BY src")
def q_degree_out(spark, sf_dir):
    return gr.degrees(graphs.star(spark, sf_dir).edges)


@query(f"WITH {oracle.STAR} SELECT dst AS node, count(*) AS degree FROM e GROUP BY dst")
def q_degree_in(spark, sf_dir):
    return gr.degrees(graphs.star(spark, sf_dir).edges, "dst")


CATEGORIES = """SELECT 'cust:' || o_custkey AS category, o_orderkey AS node FROM orders UNION SELECT 'day:' || strftime(o_orderdate, '%Y-%m-%d'), o_orderkey FROM orders
  UNION SELECT 'prio:' || o_orderpriority, o_orderkey FROM orders
  UNION SELECT 'POI:T' || i, o_orderkey FROM (SELECT o_orderkey, row_number() OVER (ORDER BY md5('poi:' || o_orderkey), o_orderkey) AS rn, count(*) OVER () AS n FROM orders), (VALUES (1, 1), (2, 5), (3, 10), (4, 15)) AS v(i, c) WHERE rn <= greatest(1, n * c // 10000)"""


@query(f"SELECT category, count(*) AS members, min(node) AS least FROM ({CATEGORIES}) GROUP BY category")
def q_category_members(spark, sf_dir):
    return graphs.order_categories(spark, sf_dir).groupBy("category").agg(F.count(F.lit(1)).alias("members"), F.min("node").alias("least"))


@query(f"SELECT node, string_agg(category, ',' ORDER BY category) AS categories FROM ({CATEGORIES}) GROUP BY node")
def q_node_categories(spark, sf_dir):
    found = graphs.order_categories(spark, sf_dir).groupBy("node").agg(F.array_sort(F.collect_set("category")).alias("c"))
    return found.select("node", F.array_join("c", ",").alias("categories"))


@query(f"SELECT category, node FROM ({CATEGORIES}) WHERE category LIKE 'POI:%'")
def q_pois_nested(spark, sf_dir):
    return graphs.order_categories(spark, sf_dir).where(F.col("category").startswith("POI:"))


@query("SELECT o_orderkey AS node FROM orders ORDER BY md5('src:' || o_orderkey), o_orderkey LIMIT 50")
def q_sample_nodes(spark, sf_dir):
    return t(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("node")).orderBy(sample_key("src", F.col("node")), "node").limit(50)


@query(CHAIN + "SELECT src, dst, w FROM e WHERE w BETWEEN 1000 AND 5000000 AND src NOT IN (0, 1, 2) AND CASE WHEN dst % 2 = 0 THEN w > 2000 ELSE true END")
def q_filter_edges(spark, sf_dir):
    """A graph variant: a weight band, closed nodes, and a least weight for some ends."""
    e = chain(spark, sf_dir).edges
    return e.where(F.col("w").between(1000, 5_000_000) & ~F.col("src").isin(0, 1, 2) & F.when(F.col("dst") % 2 == 0, F.col("w") > 2000).otherwise(True)).select("src", "dst", "w")


@query(CHAIN + "SELECT a.src AS s, b.src AS mid, b.dst AS node FROM e a JOIN e b ON a.dst = b.src WHERE NOT list_contains([a.src, a.dst], b.dst)")
def q_not_prefix(spark, sf_dir):
    e = chain(spark, sf_dir).edges.select("src", "dst")
    a = e.select(F.col("src").alias("s"), F.col("dst").alias("mid"))
    return a.join(e.withColumnRenamed("src", "mid"), "mid").where(~F.array_contains(F.array("s", "mid"), F.col("dst"))).select("s", "mid", F.col("dst").alias("node"))


@query(CHAIN + "SELECT e.src, e.dst FROM e JOIN (SELECT src, min(dst) AS ban FROM e GROUP BY src) m ON m.src = e.src WHERE NOT list_contains([m.ban], e.dst)")
def q_not_banned(spark, sf_dir):
    e = chain(spark, sf_dir).edges.select("src", "dst")
    ban = e.groupBy("src").agg(F.array(F.min("dst")).alias("banned"))
    return e.join(ban, "src").where(~F.array_contains("banned", F.col("dst"))).select("src", "dst")


@query(
    CHAIN + """, p AS (SELECT src, dst, w // 3 AS o, 1000000000 + src AS node, w FROM e WHERE src < dst AND src IN (SELECT o_orderkey FROM orders WHERE o_orderpriority = '1-URGENT') AND dst = (SELECT max(dst) FROM e x WHERE x.src = e.src)),
  k AS (SELECT src, node AS dst, o AS w FROM p UNION ALL SELECT node, dst, w - o FROM p)
  SELECT src, dst, w FROM e WHERE NOT EXISTS (SELECT 1 FROM p WHERE (p.src = e.src AND p.dst = e.dst) OR (p.src = e.dst AND p.dst = e.src)) UNION ALL SELECT src, dst, w FROM k UNION ALL SELECT dst, src, w FROM k"""
)
def q_split_edges(spark, sf_dir):
    """Points of interest in the middle of edges."""
    g = chain(spark, sf_dir)
    last = g.edges.groupBy("src").agg(F.max_by(F.struct("dst", "w"), "dst").alias("m")).select("src", F.col("m.dst").alias("dst"), F.col("m.w").alias("w"))
    urgent = g.categories.where("category = 'prio:1-URGENT'").select(F.col("node").alias("src"))
    pois = last.where("src < dst").join(urgent, "src", "left_semi").select("src", "dst", F.floor(F.col("w") / 3).alias("offset"), (F.col("src") + 1_000_000_000).alias("node"), F.lit("POI:mid").alias("category"))
    return gr.split_edges(g, pois).edges.select("src", "dst", "w")


# --- sources and sinks: written to the shared folder and read back


def _through(kind: str) -> Query:
    def run(spark, sf_dir):
        import uuid

        path = f"{shared_dir(spark)}/edges-{kind}-{uuid.uuid4().hex}"
        e = chain(spark, sf_dir).edges.select("src", "dst", "w")
        if kind == "arcs":
            graphs.write_arcs(e, path)
            return graphs.read_arcs(spark, path)
        if kind == "partitioned":
            gr.spread_cells(e, F.col("src") % 16).write.partitionBy("cell").parquet(path)
            return spark.read.parquet(path).where("cell in (3, 5)").select("src", "dst", "w")
        writer = e.write.option("header", True) if kind == "csv" else e.write
        getattr(writer, kind)(path)
        reader = spark.read.schema(gr.EDGE_SCHEMA)
        return getattr(reader.option("header", True) if kind == "csv" else reader, kind)(path)

    return run


for _kind in ("csv", "json", "orc", "arcs"):
    query(CHAIN + "SELECT src, dst, w FROM e", f"q_src_{_kind}")(_through(_kind))
query(CHAIN + "SELECT src, dst, w FROM e WHERE src % 16 IN (3, 5)", "q_sink_partitioned")(_through("partitioned"))

# --- joins

FRONT = "f AS (SELECT o_orderkey AS node, o_custkey AS d FROM orders WHERE o_orderpriority IN ('1-URGENT', '2-HIGH'))"


def front(spark, sf_dir) -> DataFrame:
    """Labels of a frontier: the members of two categories."""
    return t(spark, sf_dir, "orders").where("o_orderpriority in ('1-URGENT', '2-HIGH')").select(F.col("o_orderkey").alias("node"), F.col("o_custkey").alias("d"))


def frontier(spark, sf_dir) -> DataFrame:
    """The same labels as the searches hold them: (key, node, lab)."""
    lab = F.struct(F.col("d").alias("dist"), F.lit(0).alias("hops"), F.lit(None).cast("long").alias("parent"))
    return front(spark, sf_dir).select(F.lit(1).cast("long").alias("key"), "node", lab.alias("lab"))


@query(CHAIN + f", {FRONT} SELECT e.dst AS node, f.d + e.w AS dist FROM f JOIN e ON e.src = f.node")
def q_join_frontier(spark, sf_dir):
    e = chain(spark, sf_dir).edges.hint("merge")
    return front(spark, sf_dir).withColumnRenamed("node", "src").join(e, "src").select(F.col("dst").alias("node"), (F.col("d") + F.col("w")).alias("dist"))


@query("SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def q_join_broadcast(spark, sf_dir):
    nations = t(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("s_nationkey"), "n_name")  # 25 rows by definition
    return t(spark, sf_dir, "supplier").join(F.broadcast(nations), "s_nationkey").select("s_suppkey", "n_name")


@query(CHAIN + f", {FRONT} SELECT DISTINCT src FROM e WHERE dst IN (SELECT node FROM f)")
def q_join_semi_dest(spark, sf_dir):
    return chain(spark, sf_dir).edges.join(front(spark, sf_dir).select(F.col("node").alias("dst")), "dst", "left_semi").select("src").distinct()


@query(CHAIN + f", {FRONT} SELECT DISTINCT src FROM e WHERE dst NOT IN (SELECT node FROM f)")
def q_join_anti_prefix(spark, sf_dir):
    return chain(spark, sf_dir).edges.join(front(spark, sf_dir).select(F.col("node").alias("dst")), "dst", "left_anti").select("src").distinct()


@query(CHAIN + f", {FRONT} SELECT e.src, e.dst, coalesce(f.d, e.w) AS est FROM e LEFT JOIN f ON f.node = e.dst")
def q_join_left_best(spark, sf_dir):
    own = front(spark, sf_dir).withColumnRenamed("node", "dst")
    return chain(spark, sf_dir).edges.join(own, "dst", "left").select("src", "dst", F.coalesce("d", "w").alias("est"))


@query(f"WITH {FRONT}, g AS (SELECT o_orderkey AS node, o_orderkey % 89 AS x FROM orders WHERE o_orderpriority IN ('2-HIGH', '3-MEDIUM')) SELECT coalesce(f.node, g.node) AS node, least(coalesce(d, x), coalesce(x, d)) AS dist FROM f FULL JOIN g ON f.node = g.node")
def q_join_full_outer_labels(spark, sf_dir):
    new = t(spark, sf_dir, "orders").where("o_orderpriority in ('2-HIGH', '3-MEDIUM')").select(F.col("o_orderkey").alias("node"), (F.col("o_orderkey") % 89).alias("x"))
    return front(spark, sf_dir).join(new, "node", "full_outer").select("node", F.least("d", "x").alias("dist"))


PAIR_LM = "SELECT o_orderkey AS node, row_number() OVER (ORDER BY md5('poi:' || o_orderkey), o_orderkey) AS rn FROM orders QUALIFY rn <= 2"
LM_SQL = f"WITH RECURSIVE {oracle.chain()}, pl AS ({PAIR_LM}), a1 AS (SELECT node FROM pl WHERE rn = 1), a2 AS (SELECT node FROM pl WHERE rn = 2), {oracle.from_sources('f1', 'a1')}, {oracle.from_sources('f2', 'a2')}, lm AS (SELECT f1.node, f1.d AS d1, f2.d AS d2 FROM f1 JOIN f2 ON f1.node = f2.node), z AS (SELECT lm.* FROM lm JOIN ({POI_T2}) t ON t.node = lm.node)"


def two_landmarks(spark, sf_dir) -> tuple[gr.Graph, DataFrame, DataFrame]:
    """(graph, landmark table of two sampled orders, targets of one query)."""
    g = chain(spark, sf_dir)
    picked = t(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("node")).orderBy(sample_key("poi", F.col("node")), "node").limit(2)
    numbered = picked.withColumn("pos", F.row_number().over(Window.orderBy(sample_key("poi", F.col("node")), "node")) - 1)  # two rows
    dest = gr.members(g, spark.range(1).select(F.lit(1).cast("long").alias("qid"), F.lit("POI:T2").alias("category")))
    return g, landmarks.vectors(g, numbered.select("pos", "node"), 2), dest


@query(LM_SQL + " SELECT lm.node, min(greatest(0, z.d1 - lm.d1, z.d2 - lm.d2)) AS est FROM lm, z GROUP BY lm.node")
def q_join_cross_eq1(spark, sf_dir):
    """The literal set floor: every node against every target of a query."""
    _, table, dest = two_landmarks(spark, sf_dir)
    return landmarks.set_floor_exact(table.select(F.lit(1).cast("long").alias("qid"), "node"), table, dest).select("node", "est")


@query(CHAIN + ", q AS (SELECT src AS qid, min(w) * 2 AS tau FROM e GROUP BY src) SELECT q.qid, e.dst, e.w FROM q JOIN e ON e.src = q.qid AND e.w <= q.tau")
def q_join_theta_floor(spark, sf_dir):
    """One round from every node as a query of its own, candidates within the query's bound only."""
    e = chain(spark, sf_dir).edges
    tau = e.groupBy(F.col("src").alias("qid")).agg((F.min("w") * 2).alias("tau"))
    start = F.struct(F.lit(0).cast("long").alias("dist"), F.lit(0).alias("hops"), F.lit(None).cast("long").alias("parent"))
    within = lambda made: made.join(tau, "qid").where(F.col("lab.dist") <= F.col("tau")).withColumn("over", F.lit(False))
    found = labels.relax(tau.select("qid", F.col("qid").alias("node"), start.alias("lab")), e, ["qid"], 1, within)
    return found.select("qid", F.col("node").alias("dst"), F.col("lab.dist").alias("w"))


@query("SELECT o_orderkey, band FROM orders JOIN (VALUES (1, 0, 50000), (2, 50000, 150000), (3, 150000, 900000000)) AS b(band, lo, hi) ON o_totalprice >= lo AND o_totalprice < hi")
def q_join_range_group(spark, sf_dir):
    bands = spark.createDataFrame([(1, 0, 50_000), (2, 50_000, 150_000), (3, 150_000, 900_000_000)], "band int, lo int, hi int")
    return t(spark, sf_dir, "orders").join(F.broadcast(bands), (F.col("o_totalprice") >= F.col("lo")) & (F.col("o_totalprice") < F.col("hi"))).select("o_orderkey", "band")


@query("SELECT e.event_id, p.event_id AS before_id FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN (SELECT ts AS pts, user_id, max(event_id) AS event_id FROM events WHERE event_type <> 'purchase' GROUP BY ts, user_id) p ON e.user_id = p.user_id AND p.pts < e.ts")
def q_join_asof_user(spark, sf_dir):
    """Latest earlier event of another kind of the same user: a window over one sorted stream, no pairs."""
    e = t(spark, sf_dir, "events").select("event_id", "ts", "user_id", (F.col("event_type") == "purchase").alias("own"))
    per = e.groupBy("user_id", "ts").agg(F.max(F.when(~F.col("own"), F.col("event_id"))).alias("other"), F.collect_list(F.when(F.col("own"), F.col("event_id"))).alias("mine"))
    before = F.last("other", ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1))
    return per.withColumn("before_id", before).select(F.explode("mine").alias("event_id"), "before_id")


@query("SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 5 MINUTE")
def q_join_interval(spark, sf_dir):
    """Events of one user within five minutes: an equi join on time buckets, then the exact condition."""
    e = t(spark, sf_dir, "events").select("event_id", "ts", "user_id").withColumn("slot", F.floor(F.unix_timestamp("ts") / 300))
    a = e.select(F.col("event_id").alias("first_id"), F.col("ts").alias("a"), "user_id", F.explode(F.array("slot", F.col("slot") + 1)).alias("slot"))
    b = e.select(F.col("event_id").alias("second_id"), F.col("ts").alias("b"), "user_id", "slot")
    return a.join(b, ["user_id", "slot"]).where("b > a and b <= a + interval 5 minutes").select("first_id", "second_id")


@query("WITH x AS (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM customer JOIN orders ON c_custkey = o_custkey) SELECT c_custkey, o_orderkey FROM x WHERE rn <= 3")
def q_join_lateral_topm(spark, sf_dir):
    o = t(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    at = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey"))
    best = o.withColumn("at", at).where("at <= 3")
    return t(spark, sf_dir, "customer").select("c_custkey").join(best, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@query("SELECT o_custkey, l_suppkey, min(CAST(round(l_extendedprice * 100) AS BIGINT)) AS least FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON p_partkey = l_partkey WHERE p_size <= 10 GROUP BY ALL")
def q_join_star_route(spark, sf_dir):
    items = t(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("long").alias("c"))
    parts = t(spark, sf_dir, "part").where("p_size <= 10").select(F.col("p_partkey").alias("l_partkey"))
    orders = t(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return items.join(parts, "l_partkey").join(orders, "l_orderkey").groupBy("o_custkey", "l_suppkey").agg(F.min("c").alias("least"))


@query(CHAIN + "SELECT a.src, b.dst, min(a.w + b.w) AS w FROM e a JOIN e b ON a.dst = b.src WHERE a.src <> b.dst GROUP BY a.src, b.dst")
def q_join_self_path2(spark, sf_dir):
    e = chain(spark, sf_dir).edges
    a, b = e.select("src", F.col("dst").alias("mid"), F.col("w").alias("wa")), e.select(F.col("src").alias("mid"), "dst", F.col("w").alias("wb"))
    return a.join(b, "mid").where("src <> dst").groupBy("src", "dst").agg(F.min(F.col("wa") + F.col("wb")).alias("w"))


@query(CHAIN + "SELECT a.src, c.dst, min(a.w + b.w + c.w) AS w FROM e a JOIN e b ON a.dst = b.src JOIN e c ON b.dst = c.src WHERE a.src <> b.dst AND a.dst <> c.dst AND a.src <> c.dst GROUP BY a.src, c.dst")
def q_join_self_path3(spark, sf_dir):
    e = chain(spark, sf_dir).edges
    hop = lambda i: e.select(F.col("src").alias(f"n{i}"), F.col("dst").alias(f"n{i + 1}"), F.col("w").alias(f"w{i}"))
    long = hop(0).join(hop(1), "n1").where("n0 <> n2").join(hop(2), "n2").where("n1 <> n3 and n0 <> n3")
    return long.groupBy(F.col("n0").alias("src"), F.col("n3").alias("dst")).agg(F.min(F.col("w0") + F.col("w1") + F.col("w2")).alias("w"))


# --- aggregates


@query(CHAIN + f", {FRONT}, c AS (SELECT e.dst AS node, f.d + e.w AS dist, f.node AS parent FROM f JOIN e ON e.src = f.node) SELECT node, min(dist) AS dist, arg_min(parent, {{'d': dist, 'p': parent}}) AS parent FROM c GROUP BY node")
def q_agg_relax_min(spark, sf_dir):
    """One round of relaxation: the least label of each node reached."""
    made = labels.one_hop(frontier(spark, sf_dir), chain(spark, sf_dir).edges, ["key"])
    return made.select("node", "lab.dist", "lab.parent")


@query(LM_SQL + " SELECT CAST(0 AS BIGINT) AS pos, min(d1) AS least FROM z UNION ALL SELECT 1, min(d2) FROM z")
def q_agg_sink_vector(spark, sf_dir):
    _, table, dest = two_landmarks(spark, sf_dir)
    return landmarks.sink_vector(table, dest).select(F.posexplode("sink").alias("pos", "least")).withColumn("pos", F.col("pos").cast("long"))


@query("SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem")
def q_agg_distinct_nodes(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("SELECT o_orderpriority, count(*) AS n, CAST(sum(CASE WHEN o_totalprice <= 100000 THEN 1 ELSE 0 END) AS BIGINT) AS below FROM orders GROUP BY o_orderpriority")
def q_agg_percentile(spark, sf_dir):
    return t(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum(F.when(F.col("o_totalprice") <= 100_000, 1).otherwise(0)).alias("below"))


CUBE = "l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS total FROM lineitem GROUP BY"


def _levels(kind: str) -> Query:
    def run(spark, sf_dir):
        items = t(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", "l_linenumber")
        kept = {"cube": lambda: items.cube("l_returnflag", "l_linestatus"), "rollup": lambda: items.rollup("l_returnflag", "l_linestatus"), "sets": lambda: items.groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus")}[kind]()
        return kept.agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").cast("long").alias("total"))

    return run


query(f"SELECT {CUBE} CUBE (l_returnflag, l_linestatus)", "q_agg_cube")(_levels("cube"))
query(f"SELECT {CUBE} ROLLUP (l_returnflag, l_linestatus)", "q_agg_rollup")(_levels("rollup"))
query(f"SELECT {CUBE} GROUPING SETS ((l_returnflag), (l_linestatus))", "q_agg_grouping_sets")(_levels("sets"))


@query("SELECT CAST(3 AS BIGINT) AS k, CAST(9 AS BIGINT) AS deviate, CAST(7 AS BIGINT) AS floor_first_zero, CAST(3 AS BIGINT) AS floor_first")
def q_agg_pivot_methods(spark, sf_dir):
    """Searches of the worked example, a column a method."""
    g = graphs.toy(spark)
    exact = landmarks.table_of(sssp.all_pairs(g.edges, g.nodes).withColumn("key", F.col("key") - 1), 8)
    methods = ["deviate", "floor_first_zero", "floor_first"]
    told = [solver.solve(g, spark.createDataFrame([(1, 1, "H", 3)], gr.QUERY_SCHEMA), m, lm=exact, counters=True).where("rank = 0").select(F.lit(m).alias("method"), F.lit(3).cast("long").alias("k"), "searches") for m in methods]
    return metrics.by_method(told[0].unionByName(told[1]).unionByName(told[2]), ["k"], methods, "searches")


@query("SELECT l_orderkey, string_agg(CAST(l_partkey AS VARCHAR), '>' ORDER BY l_linenumber, l_partkey) AS path_txt FROM lineitem GROUP BY l_orderkey")
def q_agg_collect_route(spark, sf_dir):
    held = t(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey"))).alias("s"))
    return held.select("l_orderkey", F.array_join(F.transform("s", lambda x: x["l_partkey"].cast("string")), ">").alias("path_txt"))


# --- windows and order


@query("SELECT o_custkey, o_orderkey, row_number() OVER w AS rank, rank() OVER v AS tied, dense_rank() OVER v AS dense FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def q_win_rank_routes(spark, sf_dir):
    w, v = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", F.row_number().over(w).alias("rank"), F.rank().over(v).alias("tied"), F.dense_rank().over(v).alias("dense"))


@query(CHAIN + "SELECT src, dst, w, lead(w) OVER (PARTITION BY src ORDER BY w, dst) AS next_key FROM e")
def q_win_next_key(spark, sf_dir):
    """Edges as slices of their start node: each with the floor that comes after it in the queue."""
    queue = chain(spark, sf_dir).edges.select(F.col("src").alias("qid"), F.col("dst").alias("sid"), F.col("w").alias("floor"))
    return slices.with_next_key(queue).select(F.col("qid").alias("src"), F.col("sid").alias("dst"), F.col("floor").alias("w"), "next_key")


@query(CHAIN + ", r AS (SELECT src, w, row_number() OVER (PARTITION BY src ORDER BY w, dst) AS rn FROM e) SELECT src, w AS bound FROM r WHERE rn = 3")
def q_win_kth_bound(spark, sf_dir):
    """Edges as found routes of their start node: the length of the third best."""
    e = chain(spark, sf_dir).edges
    route = F.struct(F.col("w").alias("length"), F.lit(1).alias("hops"), F.array("src", "dst").alias("path"), F.array(F.lit(0).cast("long"), F.col("w")).alias("lens"))
    pool = slices.best_found(e.select(F.col("src").alias("qid"), route.alias("found")), e.select(F.col("src").alias("qid")).distinct().withColumn("k", F.lit(3)))
    return slices.kth_bound(pool).select(F.col("qid").alias("src"), "bound")


@query("SELECT o_custkey, o_orderkey, ntile(5) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS band FROM orders")
def q_win_ntile5(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", F.ntile(5).over(Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")).alias("band"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, CAST(sum(CAST(l_quantity AS BIGINT)) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS so_far FROM lineitem")
def q_win_prefix_sum(spark, sf_dir):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey").rowsBetween(Window.unboundedPreceding, 0)
    return t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.sum(F.col("l_quantity").cast("long")).over(w).alias("so_far"))


@query("SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER w AS first, last_value(o_orderkey) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def q_win_lead_lag_first_last(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    every = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    c = "o_orderkey"
    return t(spark, sf_dir, "orders").select(c, F.lag(c).over(w).alias("before"), F.lead(c).over(w).alias("after"), F.first(c).over(w).alias("first"), F.last(c).over(every).alias("last"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1995-01-01', o_orderdate) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS recent FROM orders")
def q_win_range_days(spark, sf_dir):
    day = F.datediff("o_orderdate", F.lit("1995-01-01").cast("date"))
    return t(spark, sf_dir, "orders").select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy(day).rangeBetween(-90, 0)).alias("recent"))


@query("SELECT * FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 2")
def q_topk_per_group(spark, sf_dir):
    at = F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey"))
    return t(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", at.alias("rn")).where("rn <= 2")


@query(CHAIN + "SELECT src, dst, w FROM e ORDER BY w DESC, src, dst LIMIT 25")
def q_topk_global(spark, sf_dir):
    return chain(spark, sf_dir).edges.select("src", "dst", "w").orderBy(F.col("w").desc(), "src", "dst").limit(25)


@query(CHAIN + "SELECT src, dst, w FROM e ORDER BY w, src, dst LIMIT 20 OFFSET 30")
def q_sort_limit_offset(spark, sf_dir):
    return chain(spark, sf_dir).edges.select("src", "dst", "w").orderBy("w", "src", "dst").offset(30).limit(20)


# --- sets


def _sets(how: str) -> Query:
    def run(spark, sf_dir):
        items = t(spark, sf_dir, "lineitem")
        a, b = items.where("l_linenumber <= 2").select("l_partkey"), items.where("l_linenumber >= 2").select("l_partkey")
        return {"union_all": lambda: a.unionByName(b), "union": lambda: a.unionByName(b).distinct(), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}[how]()

    return run


for _how in ("union_all", "union", "intersect", "intersect_all", "except", "except_all"):
    query(f"SELECT l_partkey FROM lineitem WHERE l_linenumber <= 2 {_how.replace('_', ' ').upper()} SELECT l_partkey FROM lineitem WHERE l_linenumber >= 2", f"q_set_{_how}")(_sets(_how))

# --- scalar functions


@query("SELECT l_orderkey, len(a) AS n, array_to_string(list_sort(list_distinct(a)), '>') AS d, list_contains(a, 7) AS has7, CAST(list_sum(a) AS BIGINT) AS total, array_to_string(list_filter(a, lambda x: x % 2 = 0), '>') AS even FROM (SELECT l_orderkey, list(l_partkey ORDER BY l_partkey) AS a FROM lineitem GROUP BY l_orderkey)")
def q_fn_array(spark, sf_dir):
    held = t(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_list("l_partkey")).alias("a"))
    text = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ">")
    total = F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + x)
    return held.select("l_orderkey", F.size("a").cast("long").alias("n"), text(F.array_sort(F.array_distinct("a"))).alias("d"), F.array_contains("a", 7).alias("has7"), total.alias("total"), text(F.filter("a", lambda x: x % 2 == 0)).alias("even"))


@query("SELECT l_orderkey, count(*) AS keys, CAST(sum(w * 2) AS BIGINT) AS doubled FROM (SELECT l_orderkey, l_partkey, min(l_linenumber) AS w FROM lineitem GROUP BY ALL) GROUP BY l_orderkey")
def q_fn_map(spark, sf_dir):
    """Node to distance along a route, as a map."""
    least = t(spark, sf_dir, "lineitem").groupBy("l_orderkey", "l_partkey").agg(F.min("l_linenumber").alias("w"))
    m = least.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_partkey", "w"))).alias("m")).withColumn("m", F.transform_values("m", lambda k, v: v * 2))
    return m.select("l_orderkey", F.size(F.map_keys("m")).cast("long").alias("keys"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, x: s + x).alias("doubled"))


@query("SELECT page_id, regexp_extract(url, '://([^/?#]+)', 1) AS host, upper(substr(url, 1, 5)) AS head, length(url) AS n, concat_ws('|', 'p', page_id) AS tag, lpad(CAST(page_id AS VARCHAR), 8, '0') AS sid FROM pages")
def q_fn_string(spark, sf_dir):
    return t(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]+)", 1).alias("host"), F.upper(F.substring("url", 1, 5)).alias("head"), F.length("url").cast("long").alias("n"), F.concat_ws("|", F.lit("p"), F.col("page_id").cast("string")).alias("tag"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("sid"))


@query("SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, date_diff('day', DATE '1995-01-01', o_orderdate) AS days, strftime(o_orderdate + INTERVAL 36 HOUR, '%Y-%m-%d') AS due FROM orders")
def q_fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    return t(spark, sf_dir, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", d), "yyyy-MM").alias("month"), F.datediff(d, F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.date_format(d + F.expr("interval 36 hours"), "yyyy-MM-dd").alias("due"))


@query("SELECT o_orderkey, CAST(greatest(o_orderkey, 50) AS BIGINT) AS g, CAST(least(o_orderkey, 50) AS BIGINT) AS l, CAST(ceil(o_totalprice * 1.1) AS BIGINT) AS c, md5('src:' || o_orderkey) AS h, o_orderkey % 7 AS m FROM orders")
def q_fn_math(spark, sf_dir):
    k = F.col("o_orderkey")
    return t(spark, sf_dir, "orders").select("o_orderkey", F.greatest(k, F.lit(50)).cast("long").alias("g"), F.least(k, F.lit(50)).cast("long").alias("l"), F.ceil(F.col("o_totalprice") * 1.1).cast("long").alias("c"), sample_key("src", k).alias("h"), F.pmod(k, F.lit(7)).alias("m"))


@query("SELECT o_orderkey, CAST(CAST(o_totalprice AS DECIMAL(18, 4)) * 10000 AS BIGINT) AS w FROM orders")
def q_fn_decimal(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey", (F.col("o_totalprice").cast("decimal(18,4)") * 10000).cast("long").alias("w"))


@query("SELECT event_id, props IS NOT NULL AND json_valid(props) AS valid, json_array_length(json_keys(props)) AS keys FROM events")
def q_fn_json(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", F.coalesce(F.json_object_keys("props").isNotNull(), F.lit(False)).alias("valid"), F.size(F.json_object_keys("props")).cast("long").alias("keys"))


# --- subqueries and recursion, as SQL over registered views


def _sql(text: str) -> Query:
    def run(spark, sf_dir):
        for name in ("orders", "customer", "lineitem", "part"):
            t(spark, sf_dir, name).createOrReplaceTempView(f"kr_{name}")
        return spark.sql(text)

    return run


SUBQUERIES = {
    "q_subq_exists": "SELECT c_custkey FROM {p}customer c WHERE EXISTS (SELECT 1 FROM {p}orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 200000)",
    "q_subq_in": "SELECT o_orderkey FROM {p}orders WHERE o_custkey IN (SELECT c_custkey FROM {p}customer WHERE c_mktsegment = 'BUILDING')",
    "q_subq_scalar": "SELECT o_orderkey FROM {p}orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM {p}orders)",
    "q_subq_correlated": "SELECT o.o_orderkey FROM {p}orders o WHERE o.o_totalprice = (SELECT max(i.o_totalprice) FROM {p}orders i WHERE i.o_custkey = o.o_custkey)",
}
for _name, _text in SUBQUERIES.items():
    query(_text.format(p=""), _name)(_sql(_text.format(p="kr_")))



def _on_parts(text: str) -> Query:
    """SQL over ``links``, the edges of the graph of the parts."""
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        graphs.parts(spark, sf_dir).edges.createOrReplaceTempView("kr_links")
        return spark.sql(text.format(links="kr_links"))

    return run


query(f"WITH RECURSIVE {oracle.PARTS}, r(node) AS (SELECT CAST(1 AS BIGINT) UNION SELECT e.dst FROM r JOIN e ON e.src = r.node) SELECT node FROM r", "q_cte_recursive_reach")(
    _on_parts("WITH RECURSIVE r(node, hops) AS (SELECT 1L, 0 UNION ALL SELECT e.dst, r.hops + 1 FROM r JOIN {links} e ON e.src = r.node WHERE r.hops < 4) SELECT DISTINCT node FROM r")
)
query(f"WITH RECURSIVE {oracle.PARTS}, s AS (SELECT CAST(1 AS BIGINT) AS node), {oracle.from_sources()} SELECT node, d AS dist FROM f WHERE d <= 200000", "q_cte_recursive_sssp_bounded")(
    _on_parts("WITH RECURSIVE r(node, len) AS (SELECT 1L, 0L UNION ALL SELECT e.dst, r.len + e.w FROM r JOIN {links} e ON e.src = r.node WHERE r.len + e.w <= 200000) SELECT node, min(len) AS dist FROM r GROUP BY node")
)
query(  # all loop-free routes of three links at most
    f"WITH RECURSIVE {oracle.PARTS}, t AS ({oracle.PARTS_T}), p(path, node, len) AS (SELECT [CAST(1 AS BIGINT)], CAST(1 AS BIGINT), CAST(0 AS BIGINT) UNION ALL SELECT list_append(p.path, e.dst), e.dst, p.len + e.w FROM p JOIN e ON e.src = p.node WHERE NOT list_contains(p.path, e.dst) AND length(p.path) < 4)"
    " SELECT CAST(1 AS BIGINT) AS qid, row_number() OVER (ORDER BY len, length(path), path) AS rank, CAST(len AS BIGINT) AS length, length(path) - 1 AS hops, node AS dest, array_to_string(path, '>') AS path_txt FROM p WHERE node IN (SELECT node FROM t)",
    "q_cte_recursive_routes",
)(
    _on_parts(
        "WITH RECURSIVE p(path, node, len) AS (SELECT array(1L), 1L, 0L UNION ALL SELECT array_append(p.path, e.dst), e.dst, p.len + e.w FROM p JOIN {links} e ON e.src = p.node WHERE NOT array_contains(p.path, e.dst) AND size(p.path) < 4)"
        " SELECT 1L AS qid, CAST(row_number() OVER (ORDER BY len, size(path), path) AS BIGINT) AS rank, len AS length, CAST(size(path) - 1 AS BIGINT) AS hops, node AS dest, array_join(transform(path, x -> CAST(x AS STRING)), '>') AS path_txt FROM p WHERE node IN (100, 101, 102)"
    )
)

# --- streaming, run to the end of the given file and read back; the batch twin is the oracle

WINDOWED = "SELECT CAST(epoch(time_bucket(INTERVAL '{size}', ts)) AS BIGINT) AS start_s, user_id, count(*) AS n, CAST(max(event_id) AS BIGINT) AS newest FROM events GROUP BY ALL"
query(WINDOWED.format(size="1 hour"), "q_stream_tumbling")(streams.tumbling_counts)
query(f"WITH {oracle.HANDOFF} SELECT src, dst, w FROM e", "q_stream_edges")(streams.streamed_edges)
query(
    "SELECT CAST(epoch(time_bucket(INTERVAL '15 minutes', ts)) AS BIGINT) - 900 * i AS start_s, user_id, count(*) AS n, CAST(max(event_id) AS BIGINT) AS newest FROM events, range(4) AS r(i) GROUP BY ALL",
    "q_stream_sliding",
)(streams.sliding_counts)
query("WITH g AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM g) SELECT user_id, epoch_us(min(ts)) // 1000000 AS start_s, count(*) AS n FROM s GROUP BY user_id, sid", "q_stream_session")(streams.sessions)
query("SELECT event_id, user_id, c_mktsegment AS segment FROM events JOIN customer ON c_custkey = user_id", "q_stream_join")(streams.joined)
query("SELECT event_type, user_id, min(event_id) AS event_id FROM events GROUP BY ALL", "q_stream_dedup")(streams.first_of_kind)
query("SELECT user_id, max(epoch_us(ts) // 1000) AS last_ms, count(*) AS n FROM events GROUP BY user_id", "q_stream_state")(streams.latest_state)


def _talkers(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Account groups, and a query from each of two users to a group."""
    cats = graphs.handoffs(spark, sf_dir).categories
    return cats, spark.createDataFrame([(1, 7, "group:3", 5)], gr.QUERY_SCHEMA)


def _within(found: DataFrame, factor: float) -> DataFrame:
    """Routes at most ``factor`` times as long as their query's best one, which is what the SQL asks for."""
    best = F.min("length").over(Window.partitionBy("qid"))  # k rows a query
    return found.withColumn("best", best).where(F.col("length") <= F.floor(F.col("best") * factor)).drop("best")


query(oracle.routes(oracle.HANDOFF, "SELECT DISTINCT user_id AS node FROM events WHERE user_id % 10 = 3", "SELECT CAST(7 AS BIGINT) AS node", 5, 3.0), "q_stream_answers")(
    lambda spark, sf_dir: solver.as_text(_within(streams.streamed_answers(spark, sf_dir, *_talkers(spark, sf_dir)), 3.0))
)
_SOFAR = oracle.HANDOFF.replace("FROM events)", "FROM events WHERE ts < (SELECT min(ts) + INTERVAL 7 DAY FROM events))").replace("u AS (", "u0 AS (").replace(" e AS (", " e0 AS (").replace("FROM u WHERE", "FROM u0 WHERE")


@query(f"WITH {oracle.HANDOFF}, {_SOFAR}, b AS (SELECT e.* FROM e LEFT JOIN e0 ON e0.src = e.src AND e0.dst = e.dst WHERE e0.w IS NULL OR e.w < e0.w) SELECT (SELECT count(*) FROM b) AS outdated, (SELECT count(*) = 0 FROM b) AS still_valid")
def q_stream_stale_landmarks(spark, sf_dir):
    """Landmarks made on the edges of the stream's first week, held against all edges."""
    events = t(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id")
    start = events.agg((F.min("ts") + F.expr("interval 7 days")).alias("until"))
    early = events.join(F.broadcast(start), F.col("ts") < F.col("until")).drop("until")
    old, new = (gr.build_graph(graphs.handoff_links(x)).edges for x in (early, events))
    return landmarks.outdated(old, new).agg(F.count(F.lit(1)).alias("outdated")).withColumn("still_valid", F.col("outdated") == 0)


# --- reductions


@query(CHAIN + f"SELECT src, dst, w FROM e UNION ALL SELECT node, CAST(-1 AS BIGINT), CAST(0 AS BIGINT) FROM ({POI_T2})")
def q_virtual_sink(spark, sf_dir):
    g = chain(spark, sf_dir)
    return gr.with_sink(g, g.categories.where("category = 'POI:T2'").select("node"))


@query(f"SELECT 'prio:1-URGENT' AS category, o_orderkey AS node FROM orders WHERE o_orderpriority = '1-URGENT'")
def q_restrict_category(spark, sf_dir):
    return gr.restrict_category(chain(spark, sf_dir), "prio:1-URGENT").categories.select("category", "node")


@query(f"WITH {oracle.TOY} SELECT a.src AS node, b.dst AS other FROM e a, e b WHERE false UNION ALL SELECT * FROM (VALUES (CAST(1 AS BIGINT), CAST(7 AS BIGINT)), (3, 6), (4, 4), (5, 6), (6, 6), (7, 7), (8, 7))")
def q_unroll_tree_toy(spark, sf_dir):
    """The target that each node's tree route ends at."""
    g = graphs.toy(spark)
    tree = sssp.full_tree(g.redges, spark.createDataFrame([(1, x) for x in graphs.TOY_TARGETS], "key long, node long"))
    return sssp.unroll(tree, tree.select("key", "node")).select("node", F.element_at("path", -1).alias("other"))
