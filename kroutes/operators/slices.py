"""Slices as DataFrame rows: division, one-hop floors, and threshold probes in set-at-a-time rounds.

A slice row has qid, sid, prefix, lens (route length at each prefix node),
banned, closed. Its routes start with the prefix, do not go on to a banned
node, and, if closed, do not end at the prefix. A row per slice keeps all state
in tables; nothing of a query meets in one task.

With ``back`` everything runs from the targets on the reversed edges: a prefix
is a route ending, target first, while paths of labels and routes are always in
route order, so that ties are broken alike from both sides. ``lens`` follow the prefix.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kroutes.operators.labels import LabelLog
from kroutes.plans.lineage import Scratch

FOUND = "struct<length:bigint,hops:int,path:array<bigint>,lens:array<bigint>>"
LABEL = "struct<dist:bigint,hops:int,path:array<bigint>,lens:array<bigint>>"
EMPTY = "array<bigint>"
Estimate = Callable[[DataFrame], DataFrame]


def zero(rows: DataFrame) -> DataFrame:
    return rows.withColumn("est", F.lit(0).cast("long"))


def from_tree(tree: DataFrame) -> Estimate:
    """Estimate from a table (qid, node, est) of exact distances; nodes outside it cannot reach a target."""
    return lambda rows: rows.join(tree.select("qid", "node", "est"), ["qid", "node"])


def with_default(tree: DataFrame, other: Estimate) -> Estimate:
    """Tree distance where the tree has the node, the other floor elsewhere."""
    def both(rows: DataFrame) -> DataFrame:
        own = tree.select("qid", "node", F.col("est").alias("known"))
        return other(rows.join(own, ["qid", "node"], "left")).withColumn("est", F.coalesce("known", "est")).drop("known")

    return both


def inside(tree: DataFrame, growing: DataFrame) -> Estimate:
    """Estimate from the settled nodes of a tree that still grows for the queries in ``growing``.

    Nodes outside get a null estimate while they may still come inside, and are dropped when they cannot.
    """
    def only(rows: DataFrame) -> DataFrame:
        seen = rows.join(tree.select("qid", "node", "est"), ["qid", "node"], "left").join(growing.select("qid", F.lit(True).alias("grows")), "qid", "left")
        return seen.where("est is not null or grows").drop("grows")

    return only


def root(starts: DataFrame, back: bool = False) -> DataFrame:
    """The slice of all routes of each query: a lone start node is the prefix, a set (and any target set) is chosen from by the first division."""
    per = starts.groupBy("qid").agg(F.sort_array(F.collect_set("node")).alias("s"))
    lone = F.lit(False) if back else F.size("s") == 1
    none = F.array().cast(EMPTY)
    return per.select("qid", F.lit("r").alias("sid"), F.when(lone, F.col("s")).otherwise(none).alias("prefix"), F.when(lone, F.array(F.lit(0).cast("long"))).otherwise(none).alias("lens"), none.alias("banned"), F.lit(False).alias("closed"))


def divide(parents: DataFrame, back: bool = False) -> DataFrame:
    """Children of slices whose best route ``found`` is known; the route itself is dropped. No shuffle.

    One child keeps the prefix and bans the route's next node; one child for
    each later node of the route, the last one closed.
    """
    path, size = F.reverse("found.path") if back else F.col("found.path"), F.size("prefix")
    steps = parents.withColumn("j", F.explode(F.sequence(size, F.size(path))))
    same, last = F.col("j") == size, F.col("j") == F.size(path)
    kept = F.when(same, F.col("banned")).otherwise(F.array().cast(EMPTY))
    return steps.select(
        "qid",
        F.concat("sid", F.lit("."), F.col("j").cast("string")).alias("sid"),
        F.slice(path, F.lit(1), F.col("j")).alias("prefix"),
        F.slice("found.lens", F.lit(1), F.col("j")).alias("lens"),
        F.when(last, kept).otherwise(F.array_append(kept, F.get(path, F.col("j")))).alias("banned"),
        (last | (same & F.col("closed"))).alias("closed"),
        F.col("found.length").alias("parent_length"),
    )


def prefix_length() -> Column:
    return F.when(F.size("lens") > 0, F.try_element_at("lens", F.lit(-1))).otherwise(F.lit(0)).cast("long")


def _tail(back: bool) -> Column:
    """The label of a slice's own prefix."""
    path = F.reverse("prefix") if back else F.col("prefix")
    return F.struct(prefix_length().alias("dist"), (F.size("prefix") - 1).alias("hops"), path.alias("path"), F.col("lens").alias("lens")).cast(LABEL)


def first_labels(slices: DataFrame, starts: DataFrame, back: bool = False) -> DataFrame:
    """(qid, sid, node, lab): the label of each prefix's tail, or of all admissible start nodes of an empty prefix."""
    tail = slices.where(F.size("prefix") > 0).select("qid", "sid", F.try_element_at("prefix", F.lit(-1)).alias("node"), _tail(back).alias("lab"))
    free = slices.where(F.size("prefix") == 0).select("qid", "sid", "banned").join(starts, "qid").where(~F.array_contains("banned", F.col("node")))
    zero_at = F.lit(0).cast("long")
    return tail.unionByName(free.select("qid", "sid", "node", F.struct(zero_at.alias("dist"), F.lit(0).alias("hops"), F.array("node").alias("path"), F.array(zero_at).alias("lens")).cast(LABEL).alias("lab")))


def extend(labels: DataFrame, edges: DataFrame, back: bool = False) -> DataFrame:
    """One hop from labels (qid, sid, node, lab, prefix_size, banned, ...) along admissible edges."""
    step = labels.withColumnRenamed("node", "src").join(edges, "src")
    fresh = ~F.array_contains("lab.path", F.col("dst")) & ((F.size("lab.path") > F.col("prefix_size")) | ~F.array_contains("banned", F.col("dst")))
    dist = F.col("lab.dist") + F.col("w")
    path = F.array_prepend("lab.path", F.col("dst")) if back else F.array_append("lab.path", F.col("dst"))
    lab = F.struct(dist.alias("dist"), (F.col("lab.hops") + 1).alias("hops"), path.alias("path"), F.array_append("lab.lens", dist).alias("lens"))
    return step.where(fresh).withColumn("lab", lab.cast(LABEL)).withColumnRenamed("dst", "node").drop("src", "w")


def one_hop(slices: DataFrame, edges: DataFrame, tree: DataFrame | Estimate = zero, starts: DataFrame | None = None, dest: DataFrame | None = None) -> DataFrame:
    """Slices with ``floor``: least (length + weight + estimate) over the admissible next nodes. Slices without any are dropped."""
    estimate = from_tree(tree) if isinstance(tree, DataFrame) else tree
    sized = slices.withColumn("prefix_size", F.size("prefix"))
    some = sized.where("prefix_size > 0").select("qid", "sid", "prefix_size", "banned", F.try_element_at("prefix", F.lit(-1)).alias("node"), _tail(False).alias("lab"))
    ahead = estimate(extend(some, edges).select("qid", "sid", "node", "lab.dist"))
    if starts is not None:
        ahead = ahead.select("qid", "sid", "node", "dist", "est").unionByName(estimate(first_labels(slices.where(F.size("prefix") == 0), starts).select("qid", "sid", "node", "lab.dist")).select("qid", "sid", "node", "dist", "est"))
    low = ahead.groupBy("qid", "sid").agg(F.min(F.col("dist") + F.col("est")).alias("low"))
    out = slices.join(low, ["qid", "sid"], "left")
    floor = F.col("low")
    if dest is not None:
        goal = dest.select("qid", F.col("node").alias("tail"), F.lit(True).alias("at_goal"))
        out = out.withColumn("tail", F.when(F.size("prefix") > 0, F.try_element_at("prefix", F.lit(-1)))).join(goal, ["qid", "tail"], "left")
        floor = F.when(F.col("at_goal") & ~F.col("closed"), prefix_length()).otherwise(F.col("low"))
    return out.withColumn("floor", floor).where("floor is not null").drop("low", "tail", "at_goal")


#: Hops of one probe round while the frontier has at most so many rows.
PROBE_HOPS, PROBE_FEW = 1, 4000


def probe(slices: DataFrame, edges: DataFrame, dest: DataFrame, estimate: Estimate = zero, starts: DataFrame | None = None, scratch: Scratch | None = None, back: bool = False, tally: list[DataFrame] | None = None) -> DataFrame:
    """Search each slice no further than its ``tau`` (null: without bound): adds ``found`` (null if none) and ``cut``.

    ``found`` is the canonical least route of the slice if its length is at most
    tau. ``cut`` tells whether the bound stopped anything, so a slice without a find
    and without a cut is empty. A null estimate counts as beyond every bound.
    A round writes the labels that improved. ``tally`` receives (qid, nodes), the labels expanded.
    """
    scratch = scratch or Scratch(edges.sparkSession, "probe")
    slices = slices if "lens" in slices.columns else slices.withColumn("lens", F.array_append(F.array_repeat(F.lit(0).cast("long"), F.size("prefix") - 1), F.col("plen")))
    slices = scratch.keep(slices)
    starts = dest.limit(0) if starts is None else starts
    about = slices.select("qid", "sid", F.size("prefix").alias("prefix_size"), "banned", "closed", "tau")
    carried = ["prefix_size", "banned", "tau"]
    goal = dest.select("qid", "node", F.lit(True).alias("is_goal"))
    over = F.col("est").isNull() | F.coalesce(F.col("lab.dist") + F.col("est") > F.col("tau"), F.lit(False))
    ends = F.coalesce("is_goal", F.lit(False)) & ~(F.coalesce("closed", F.lit(False)) & (F.size("lab.path") == F.col("prefix_size")))

    def judged(rows: DataFrame) -> DataFrame:
        return estimate(rows).withColumn("over", over).join(goal, ["qid", "node"], "left").withColumn("goal", ends).drop("is_goal")

    log = LabelLog(scratch, ("qid", "sid", "node"), ("goal",))
    made = scratch.keep(judged(first_labels(slices, starts, back).join(about, ["qid", "sid"])).withColumn("wait", F.lit(True)))
    cuts = [made.where("over").select("qid", "sid")]
    better = scratch.keep(made.where("not over"))
    n = scratch.rows(better)
    while n:
        log.append(better)
        best = log.all().where("goal").groupBy("qid", "sid").agg(F.min("lab.dist").alias("best"))
        front = better.where("wait and not goal").join(best, ["qid", "sid"], "left").where("best is null or lab.dist + est <= best")
        front = front.select("qid", "sid", "node", "lab", *carried, "best")
        n = front.count()
        if not n:
            break
        if tally is not None:
            tally.append(front.groupBy("qid").agg(F.count(F.lit(1)).alias("nodes")))
        hops = PROBE_HOPS if n <= PROBE_FEW else 1
        found, at = None, front
        for i in range(hops):
            step = extend(at, edges, back).withColumn("closed", F.lit(None).cast("boolean"))
            step = step.groupBy("qid", "sid", "node").agg(F.min("lab").alias("lab"), *(F.first(c).alias(c) for c in (*carried, "best", "closed")))
            step = judged(step)
            at = step.where("not over and not goal and (best is null or lab.dist + est <= best)").select("qid", "sid", "node", "lab", *carried, "best")
            step = step.withColumn("wait", F.lit(i == hops - 1))
            found = step if found is None else found.unionByName(step)
        order = F.struct("over", "lab", "wait")
        others = [*carried, "est", "goal"]
        least = found.groupBy("qid", "sid", "node").agg(F.min(order).alias("m"), F.max("over").alias("any_over"), *(F.min_by(c, order).alias(c) for c in others))
        made = scratch.keep(least.select("qid", "sid", "node", "m.lab", "m.over", "m.wait", "any_over", *others))
        cuts.append(made.where("any_over").select("qid", "sid"))
        # labels over the bound are never expanded: they leave a mark in ``cuts`` only
        better = scratch.keep(log.improving(made.where("not over"), scratch.rows(made)))
        n = scratch.rows(better)
    route = F.struct(F.col("lab.dist").alias("length"), F.col("lab.hops").alias("hops"), F.col("lab.path").alias("path"), F.col("lab.lens").alias("lens"))
    every = cuts[0]
    for c in cuts[1:]:
        every = every.unionByName(c)
    cut = every.distinct().withColumn("cut", F.lit(True))
    out = slices
    if log.parts:
        hits = log.all().where("goal").groupBy("qid", "sid").agg(F.min(route).cast(FOUND).alias("found"))
        out = out.join(hits, ["qid", "sid"], "left")
    else:
        out = out.withColumn("found", F.lit(None).cast(FOUND))
    return out.join(cut, ["qid", "sid"], "left").withColumn("cut", F.coalesce("cut", F.lit(False)))


def with_next_key(queue: DataFrame) -> DataFrame:
    """Queued slices (qid, sid, floor) with the floor that follows in their query's order, null for the last."""
    return queue.withColumn("next_key", F.lead("floor").over(Window.partitionBy("qid").orderBy("floor", "sid")))


def best_found(pool: DataFrame, wanted: DataFrame) -> DataFrame:
    """Found routes (qid, found, ...) ranked in canonical order, the k best of each query. ``wanted``: qid, k."""
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("found.length", "found.hops", "found.path"))
    return pool.withColumn("rank", rank).join(wanted, "qid").where(F.col("rank") <= F.col("k"))


def kth_bound(ranked: DataFrame) -> DataFrame:
    """(qid, bound): the length of each query's k-th route, for queries that have as many."""
    return ranked.where("rank = k").select("qid", F.col("found.length").alias("bound"))


def floor_naive(slices: DataFrame, estimate: Estimate = zero) -> DataFrame:
    """Slices with ``floor`` from their tail alone: prefix length plus the tail's estimate (ablation)."""
    tails = slices.withColumn("node", F.when(F.size("prefix") > 0, F.try_element_at("prefix", F.lit(-1))))
    return estimate(tails).withColumn("floor", prefix_length() + F.when(F.col("closed"), 0).otherwise(F.col("est"))).drop("node", "est")


def floor_hops(slices: DataFrame, edges: DataFrame, estimate: Estimate, hops: int, dest: DataFrame) -> DataFrame:
    """Slices with ``floor`` from looking ``hops`` edges out; a route that ends earlier counts with its length.

    Tighter with every hop and never over the true length; the rows grow with the degree.
    """
    front = first_labels(slices.where(F.size("prefix") > 0), dest.limit(0)).join(slices.select("qid", "sid", F.size("prefix").alias("prefix_size"), "banned", "closed"), ["qid", "sid"])
    goal = dest.select("qid", "node", F.lit(True).alias("at_goal"))
    ended = None
    for _ in range(hops):
        here = front.join(goal, ["qid", "node"], "left")
        stop = here.where(F.col("at_goal") & ~(F.col("closed") & (F.size("lab.path") == F.col("prefix_size")))).select("qid", "sid", F.col("lab.dist").alias("low"))
        ended = stop if ended is None else ended.unionByName(stop)
        front = extend(front, edges)
    ahead = estimate(front.select("qid", "sid", "node", "lab.dist")).select("qid", "sid", (F.col("dist") + F.col("est")).alias("low"))
    low = (ahead if ended is None else ahead.unionByName(ended)).groupBy("qid", "sid").agg(F.min("low").alias("floor"))
    return slices.drop("floor").join(low, ["qid", "sid"])


def holds(route: Column, size: Column) -> Column:
    """Whether a route (array of nodes) lies in the slice of the current row."""
    starts = F.slice(route, F.lit(1), size) == F.col("prefix")
    onward = F.get(route, size)
    return starts & F.when(onward.isNull(), ~F.col("closed")).otherwise(~F.array_contains("banned", onward))


def check_partition(kids: DataFrame, routes: DataFrame) -> DataFrame:
    """(qid, path, parts): in how many of the slices each route lies; 1 everywhere for a right division."""
    both = routes.select("qid", "path").join(kids, "qid").where(holds(F.col("path"), F.size("prefix")))
    counted = both.groupBy("qid", "path").agg(F.count(F.lit(1)).alias("parts"))
    return routes.select("qid", "path").join(counted, ["qid", "path"], "left").fillna(0, ["parts"])
