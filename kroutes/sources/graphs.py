"""Graphs derived from the given tables, and readers for edge lists."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kroutes.functions.expressions import sample_key
from kroutes.operators.graph import CATEGORY_SCHEMA, EDGE_SCHEMA, Graph, build_graph
from kroutes.plans.lineage import Scratch
from kroutes.sources.neighbours import by_blocks
from kroutes.sources.shingles import shared_classes

#: The small worked example: undirected edges and the target set.
TOY_EDGES = [(1, 8, 2), (8, 7, 3), (1, 3, 3), (3, 6, 3), (3, 7, 4), (3, 4, 5), (3, 5, 2), (5, 6, 2)]
TOY_TARGETS = [4, 6, 7]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def toy(spark: SparkSession) -> Graph:
    edges = spark.createDataFrame(TOY_EDGES, EDGE_SCHEMA)
    return build_graph(edges, spark.createDataFrame([("H", t) for t in TOY_TARGETS], CATEGORY_SCHEMA), bidirectional=True)


def following(rows: DataFrame, group: list[str], cell: list[str], order: list[str], carried: list[str]) -> DataFrame:
    """(this, after): each row of a group and the one after it by ``order``, as structs of ``carried``.

    ``cell`` rises with the order inside a group and cuts it into windows of bounded size;
    the last row of a cell meets the first one of the next over a table of one row a cell.
    """
    own = F.struct(*carried)
    key = F.struct(*(F.col(c).alias(f"o{i}") for i, c in enumerate(order)), own.alias("row"))
    inside = rows.select(own.alias("this"), F.lead(own).over(Window.partitionBy(*group, *cell).orderBy(*order)).alias("after"))
    inner = [c for c in order if c not in cell]
    if len(inner) == 1:  # one plain column orders a cell: no structs are compared, so cells are met by hash
        end = lambda by, name: F.struct(*(F.col(c).alias(f"o{i}") if c in cell else by(c, inner[0]).alias(f"o{i}") for i, c in enumerate(order)), F.struct(*(by(c, inner[0]).alias(c) for c in carried)).alias("row")).alias(name)
        ends = rows.groupBy(*group, *cell).agg(end(F.min_by, "first"), end(F.max_by, "last"))
    else:
        ends = rows.groupBy(*group, *cell).agg(F.min(key).alias("first"), F.max(key).alias("last"))
    nxt = F.lead("first").over(Window.partitionBy(*group).orderBy(*cell))
    over = ends.withColumn("next", nxt).where("next is not null").select(F.col("last.row").alias("this"), F.col("next.row").alias("after"))
    return inside.where("after is not null").unionByName(over)


def order_chain(spark: SparkSession, sf_dir: str, weight: str = "price") -> Graph:
    """Orders linked to the next one of their customer and to the next one of their month; sparse and connected.

    A month is cut into cells by day and range of order keys, so no task sorts a month.
    """
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    orders = orders.withColumn("month", F.trunc("o_orderdate", "month")).withColumn("range", F.floor(F.col("o_orderkey") / (1 << 20)))
    order, carried = ["o_orderdate", "o_orderkey"], ["o_orderkey", "o_orderdate", "cents"]
    by_customer = F.lead(F.struct(*carried)).over(Window.partitionBy("o_custkey").orderBy(*order))
    links = orders.select(F.struct(*carried).alias("this"), by_customer.alias("after")).where("after is not null")
    links = links.unionByName(following(orders, ["month"], ["o_orderdate", "range"], order, carried))
    w = F.abs(F.col("after.cents") - F.col("this.cents")) if weight == "price" else F.datediff("after.o_orderdate", "this.o_orderdate").cast("long")
    edges = links.select(F.col("this.o_orderkey").alias("src"), F.col("after.o_orderkey").alias("dst"), (w + 1).alias("w"))
    return build_graph(edges, order_categories(spark, sf_dir), bidirectional=True, few_parallel=True)


def order_categories(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Categories of orders: customer, day, priority, and four nested sets of sampled points of interest."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("node"), "o_custkey", "o_orderdate", "o_orderpriority")
    tag = lambda name, c: F.concat(F.lit(f"{name}:"), c.cast("string"))
    own = orders.select("node", F.explode(F.array(tag("cust", F.col("o_custkey")), tag("day", F.date_format("o_orderdate", "yyyy-MM-dd")), tag("prio", F.col("o_orderpriority")))).alias("category"))
    return own.select("category", "node").unionByName(nested_pois(orders.select("node")))


def nested_pois(nodes: DataFrame) -> DataFrame:
    """T1 to T4: the first n * {1, 5, 10, 15} / 10000 nodes (one at least) in sampling order.

    Only the head of the order is kept, found by a distributed top-n.
    """
    n = nodes.count()
    sizes = {f"POI:T{i + 1}": max(1, n * c // 10000) for i, c in enumerate((1, 5, 10, 15))}
    head = nodes.select("node", sample_key("poi", F.col("node")).alias("key")).orderBy("key", "node").limit(max(sizes.values()))
    ranked = head.withColumn("at", F.row_number().over(Window.orderBy("key", "node")))  # 15 nodes in 10,000 at most
    return ranked.select(F.explode(F.array(*(F.when(F.col("at") <= s, F.lit(t)) for t, s in sizes.items()))).alias("category"), "node").where("category is not null")


def parts(spark: SparkSession, sf_dir: str) -> Graph:
    """Brands (1 to 25) and size classes (100 to 105) of all parts, linked both ways by the least price in cents: a small graph of a large table.

    ``H`` are the first three classes, ``S`` the brands 3 and 7; every brand is a category of its own.
    """
    rows = table(spark, sf_dir, "part").select(F.substring("p_brand", 7, 10).cast("long").alias("src"), (F.col("p_size") % 6 + 100).cast("long").alias("dst"), F.round(F.col("p_retailprice") * 100).cast("long").alias("w"))
    edges = rows.groupBy("src", "dst").agg(F.min("w").alias("w"))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("node"))
    own = F.when(F.col("node") < 100, F.concat(F.lit("brand:"), F.col("node").cast("string"))).when(F.col("node") < 103, F.lit("H"))
    cats = ends.select(own.alias("category"), "node").unionByName(ends.where("node in (3, 7)").select(F.lit("S").alias("category"), "node"))
    return build_graph(edges, cats.where("category is not null"), bidirectional=True)


def trade(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts and suppliers linked by their line items; weight is the least unit price in cents. Dense, with hubs."""
    items = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100 / F.col("l_quantity")).cast("long").alias("w"))
    edges = items.select((F.col("l_partkey") * 8).alias("src"), (F.col("l_suppkey") * 8 + 1).alias("dst"), "w")
    nations = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    suppliers = table(spark, sf_dir, "supplier").join(nations, F.col("s_nationkey") == F.col("n_nationkey")).select(F.concat(F.lit("supp_nation:"), "n_name").alias("category"), (F.col("s_suppkey") * 8 + 1).alias("node"))
    brands = table(spark, sf_dir, "part").select(F.concat(F.lit("brand:"), "p_brand").alias("category"), (F.col("p_partkey") * 8).alias("node"))
    return build_graph(edges, suppliers.unionByName(brands), bidirectional=True)


def star(spark: SparkSession, sf_dir: str) -> Graph:
    """Customer, order, part, supplier, nation, region along the foreign keys: directed, of fixed depth."""
    t = lambda n: table(spark, sf_dir, n)
    ident = lambda c, kind: (F.col(c).cast("long") * 8 + kind)
    parts = [
        t("orders").select(ident("o_custkey", 0).alias("src"), ident("o_orderkey", 1).alias("dst"), F.round(F.col("o_totalprice") * 100).cast("long").alias("w")),
        t("lineitem").select(ident("l_orderkey", 1).alias("src"), ident("l_partkey", 2).alias("dst"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("w")),
        t("lineitem").select(ident("l_partkey", 2).alias("src"), ident("l_suppkey", 3).alias("dst"), F.round(F.col("l_extendedprice") * 100 / F.col("l_quantity")).cast("long").alias("w")),
        t("supplier").select(ident("s_suppkey", 3).alias("src"), ident("s_nationkey", 4).alias("dst"), F.lit(1).cast("long").alias("w")),
        t("nation").select(ident("n_nationkey", 4).alias("src"), ident("n_regionkey", 5).alias("dst"), F.lit(1).cast("long").alias("w")),
    ]
    edges = parts[0]
    for p in parts[1:]:
        edges = edges.unionByName(p)
    regions = t("region").select(F.concat(F.lit("region:"), "r_name").alias("category"), ident("r_regionkey", 5).alias("node"))
    return build_graph(edges, regions)


def vectors(spark: SparkSession, sf_dir: str, near: int = 4) -> Graph:
    """Each vector and its nearest others by Euclidean distance in millionths, both ways; exact."""
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    found = nearest(rows, near, Scratch(spark, "vectors"))
    labels = table(spark, sf_dir, "embeddings").select(F.concat(F.lit("label:"), F.col("label").cast("string")).alias("category"), F.col("vec_id").alias("node"))
    return build_graph(found.select(F.col("id").alias("src"), F.col("other").alias("dst"), F.round(F.col("d") * 1e6).cast("long").alias("w")), labels, bidirectional=True)


def euclidean(a: str, b: str) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))


def nearest(rows: DataFrame, near: int, scratch: Scratch, part_rows: int = 2000) -> DataFrame:
    """(id, other, d): the ``near`` nearest other rows of each row (id, v); ties go to the least id. Exact, not all pairs.

    Where the shared folder is mounted, arrays of the rows are met block by block (``neighbours``). Elsewhere
    about sqrt(n) sampled rows are centres, and each row lies in the cell of its nearest one. A row's neighbours
    inside its cell bound how far it must look: by the triangle inequality a cell whose centre is
    farther than that bound plus the cell's radius holds none nearer. Cells are
    dealt in parts of about ``part_rows``, so a hot cell fills no task.
    """
    rows = scratch.keep(rows)
    n = scratch.rows(rows)
    if n < 2:
        return rows.select("id", F.col("id").alias("other"), F.lit(0.0).alias("d")).limit(0)
    if (found := by_blocks(rows, near)) is not None:
        return scratch.keep(found)
    picked = rows.select(F.col("id").alias("cell"), F.col("v").alias("c"), F.xxhash64("id").alias("draw")).orderBy("draw", "cell").limit(math.isqrt(n)).drop("draw")
    centres = scratch.side(picked, 2048)
    apart = rows.join(centres, how="cross").select("id", "v", F.struct(euclidean("v", "c").alias("d"), "cell").alias("to"))  # sqrt(n) centres
    placed = scratch.keep(apart.groupBy("id").agg(F.first("v").alias("v"), F.min("to").alias("own"), F.collect_list("to").alias("all")))
    cells = scratch.keep(placed.groupBy(F.col("own.cell").alias("cell")).agg(F.max("own.d").alias("radius"), F.ceil(F.count(F.lit(1)) / part_rows).cast("int").alias("parts")))
    cell_side = scratch.side(cells, 24)
    targets = placed.select(F.col("id").alias("other"), F.col("v").alias("u"), F.col("own.cell").alias("cell")).join(cell_side, "cell").withColumn("part", F.pmod(F.xxhash64("other"), F.col("parts")).cast("int")).select("cell", "part", "other", "u")
    at = F.row_number().over(Window.partitionBy("id").orderBy("d", "other"))

    def met(visits: DataFrame) -> DataFrame:
        """The nearest of each visit (id, v, cell, parts)."""
        spread = visits.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
        pairs = spread.join(targets, ["cell", "part"]).where("id <> other").select("id", "other", euclidean("v", "u").alias("d"))
        return pairs.withColumn("at", at).where(F.col("at") <= near).drop("at")

    first = scratch.keep(met(placed.select("id", "v", F.col("own.cell").alias("cell")).join(cell_side, "cell")))
    bound = first.groupBy("id").agg(F.when(F.count(F.lit(1)) == near, F.max("d")).alias("bound"))
    seek = placed.join(bound, "id", "left").select("id", "v", "own", "bound", F.explode("all").alias("to")).where("to.cell <> own.cell")
    seek = seek.select("id", "v", "bound", F.col("to.cell").alias("cell"), F.col("to.d").alias("far")).join(cell_side, "cell")
    second = met(seek.where(F.col("bound").isNull() | (F.col("far") - F.col("radius") <= F.col("bound") * (1 + 1e-9))).select("id", "v", "cell", "parts"))
    return first.unionByName(second).withColumn("at", at).where(F.col("at") <= near).drop("at")


def handoff_links(events: DataFrame) -> DataFrame:
    """(src, dst, w): the user of each event and of the next one, with the gap in milliseconds. ``events``: event_id, ts, user_id."""
    seen = events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id").withColumn("day", F.to_date("ts")).withColumn("hour", F.hour("ts")).withColumn("all", F.lit(1))
    links = following(seen, ["all"], ["day", "hour"], ["ts", "event_id"], ["ts", "user_id"])
    return links.select(F.col("this.user_id").alias("src"), F.col("after.user_id").alias("dst"), (F.unix_millis("after.ts") - F.unix_millis("this.ts")).alias("w"))


def handoffs(spark: SparkSession, sf_dir: str) -> Graph:
    """Users linked to the user of the next event; weight is the least gap in milliseconds. Directed, with zero weights. Every user is in a group by the last digit of the id."""
    events = table(spark, sf_dir, "events")
    users = events.select(F.concat(F.lit("group:"), F.pmod("user_id", F.lit(10)).cast("string")).alias("category"), F.col("user_id").alias("node"))
    return build_graph(handoff_links(events), users)


def page_links(spark: SparkSession, sf_dir: str) -> Graph:
    """Pages and the link targets in their markup, both ways; weight is the position of the link on the page."""
    found = table(spark, sf_dir, "pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("at", "target"))
    targets = F.conv(F.substring(F.md5(F.col("target").cast("binary")), 1, 12), 16, 10).cast("long") * 8 + 1
    return build_graph(found.select((F.col("page_id") * 8).alias("src"), targets.alias("dst"), (F.col("at") + 1).alias("w")), bidirectional=True)


def talk(spark: SparkSession, sf_dir: str) -> Graph:
    """Turns of conversations in order, weight the text length: many short directed chains."""
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.length(F.coalesce("text", F.lit(""))).alias("n"))
    node = F.col("conv_id") * 1000 + F.col("turn")
    after = F.lead(node).over(Window.partitionBy("conv_id").orderBy("turn"))
    edges = rows.select(node.alias("src"), after.alias("dst"), F.col("n").cast("long").alias("w")).where("dst is not null")
    ends = rows.groupBy("conv_id").agg(F.max("turn").alias("turn")).select(F.concat(F.lit("end:"), F.col("conv_id").cast("string")).alias("category"), node.alias("node"))
    return build_graph(edges, ends)


def near_documents(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents and the classes of five-word shingles that the same documents share; linear in the shingles.

    Shingles held by exactly the same documents, two at least, are one class, however many documents these are. A document is
    linked to each of its classes, both ways; the weight falls with the share of the document's shingles that the class has. Two
    documents that share much are near through a class, without any pair of documents being made. Document d
    is node 2 * d; a class is named after the least digest of its shingles.
    """
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    w = F.floor(F.lit(1000) * (F.col("n") - F.col("both")) / F.col("n")).cast("long") + 1
    links = Scratch(spark, "near").keep(shared_classes(docs.select("doc_id", "text")).select((F.col("doc_id") * 2).alias("src"), (F.col("hub") * 2 + 1).alias("dst"), w.alias("w")))
    return build_graph(links, docs.select(F.concat(F.lit("lang:"), "lang").alias("category"), (F.col("doc_id") * 2).alias("node")), bidirectional=True)


def read_arcs(spark: SparkSession, path: str) -> DataFrame:
    """Edge lines ``a u v w`` of the common road-network text format; other lines are comments."""
    parts = F.split(F.trim("value"), r"\s+")
    return spark.read.text(path).where(F.col("value").startswith("a ")).select(*(parts[i + 1].cast("long").alias(c) for i, c in enumerate(("src", "dst", "w"))))


def write_arcs(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws(" ", F.lit("a"), *(F.col(c).cast("string") for c in ("src", "dst", "w"))).alias("value")).write.text(path)


def tiled(g: Graph, copies: int, width: int) -> Graph:
    """``copies`` shifted copies of a graph whose ids are below ``width``, joined to the next copy at node 0 by an edge of the mean weight."""
    shift = F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("c")
    moved = lambda x: (F.col(x) + F.col("c") * width).alias(x)
    mean = g.edges.agg(F.round(F.avg("w")).cast("long")).first()[0] or 1
    inner = g.edges.select("*", shift).select(moved("src"), moved("dst"), "w")
    seam = g.spark.range(max(0, copies - 1)).select((F.col("id") * width).alias("src"), ((F.col("id") + 1) * width).alias("dst"), F.lit(mean).alias("w"))
    seam = seam.unionByName(seam.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
    return Graph(inner.unionByName(seam), g.categories.select("*", shift).select("category", moved("node")), g.symmetric)
