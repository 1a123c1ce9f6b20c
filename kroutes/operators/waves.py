"""The set-at-a-time engine: slice queues of all queries as one table, worked off in waves.

A wave searches all due slices of all queries together, divides the routes
found that can be among the k best, and prunes by each query's k-th length so
far. Splitting a slice whose best route is known is always legal, so the order of
pops does not matter to the answer; it only costs or saves searches.

Every method of the sequential kernel runs here. ``MODES`` says how slices come due: ``eager`` searches
every new slice at once (deviation baselines), ``full`` searches the slices of
least floor without a bound (best-first), and ``threshold`` searches them no
further than a bound that grows by ``alpha``. What a method knows of the way ahead is an estimate:
nothing, the exact backward tree, landmark floors, a partial backward tree over landmark floors, or, for
the methods on the reverse graph, a forward tree that grows with the bounds and that searches do not leave.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kroutes.operators import landmarks, slices, sssp, trees
from kroutes.operators.graph import Graph, members, source_members
from kroutes.plans.lineage import Scratch

#: method -> (mode, what the estimates come from)
MODES = {
    "deviate": ("eager", "nothing"),
    "deviate_tree_one_shot": ("eager", "tree"),
    "deviate_tree_iterative": ("eager", "tree"),
    "floor_first": ("full", "landmarks"),
    "floor_first_naive": ("full", "landmarks"),
    "floor_first_zero": ("full", "nothing"),
    "floor_first_exact": ("full", "exact"),
    "escalate": ("threshold", "landmarks"),
    "escalate_back": ("threshold", "back"),
    "escalate_fore": ("threshold", "fore"),
    "escalate_fore_nl": ("threshold", "fore"),
    "escalate_fore_outside": ("threshold", "fore"),
    "full_tree": ("threshold", "tree"),
}
TALLIES = ("searches", "probes_hit", "probes_miss", "queued", "nodes", "tree", "tau_steps")
BASE = ["qid", "sid", "prefix", "lens", "banned", "closed"]


class Guide:
    """Estimates and floors of one batch for a method."""

    def __init__(self, method: str, g: Graph, starts: DataFrame, dest: DataFrame, lm: DataFrame | None, edges: DataFrame, scratch: Scratch):
        self.mode, self.kind = MODES[method]
        self.method, self.scratch, self.back = method, scratch, self.kind == "fore"
        self.edges, self.starts, self.dest = edges, starts, dest
        if method == "escalate_fore_nl":
            lm = None
        to_set: sssp.Floor = sssp.no_floor
        if lm is not None and self.kind in ("landmarks", "back", "fore"):
            to_set = partial(landmarks.set_floor, lm_dist=lm, sink=scratch.side(landmarks.sink_vector(lm, dest), 256))
        self.settled = self.grown = None
        if self.kind == "tree":
            exact = sssp.full_tree(g.redges, dest.select(F.col("qid").alias("key"), "node"), scratch)
            self.settled = scratch.keep(exact.select(F.col("key").alias("qid"), "node", F.col("dist").alias("est")))
            self.estimate = slices.from_tree(self.settled)
        elif self.kind == "exact" and lm is not None:
            self.estimate = lambda rows: _joined(rows, landmarks.set_floor_exact(rows.select("qid", "node").distinct(), lm, dest))
        elif self.kind == "back":
            from_set = partial(landmarks.source_floor, lm_dist=lm, origin=scratch.side(landmarks.source_vector(lm, starts), 256)) if lm is not None else sssp.no_floor
            tree = trees.backward(g.redges, dest, starts, from_set, scratch=scratch)
            self.settled = scratch.keep(tree.select("qid", "node", F.col("dist").alias("est")))
            self.estimate = slices.with_default(self.settled, to_set)
        elif self.back:
            self.from_set = partial(landmarks.source_floor, lm_dist=lm, origin=scratch.side(landmarks.source_vector(lm, starts), 256)) if lm is not None else sssp.no_floor
            self.grown = trees.forward(edges, starts, to_set, scratch)
            self._reach_first()
        else:
            self.estimate = to_set

    def _reach_first(self) -> None:
        """Grow every forward tree until a target is settled or nothing is left; caps then lie at the nearest target."""
        unit = self.edges.agg(F.coalesce(F.ceil(F.avg("w") * 8), F.lit(1))).first()[0]
        cap = F.greatest(F.ceil(F.col("est") * 1.25), F.lit(unit), F.lit(1)).cast("long")
        caps = self.scratch.keep(self.grown.first_floors().select("qid", cap.alias("cap")))
        while True:
            self.grown.grow(caps)
            met = self.grown.settled(caps).join(self.dest, ["qid", "node"], "left_semi").groupBy("qid").agg(F.min("dist").alias("best"))
            state = self.scratch.keep(caps.join(met, "qid", "left").join(self.grown.waiting().withColumn("more", F.lit(True)), "qid", "left"))
            if state.where("best is null and more").isEmpty():
                break
            caps = self.scratch.keep(state.select("qid", F.when(F.col("best").isNull(), F.col("cap") * 2).otherwise(F.col("cap")).alias("cap")))
        self.caps = self.scratch.keep(state.where("best is not null").select("qid", F.col("best").alias("cap")))
        self._take()

    def _take(self) -> None:
        self.settled = self.scratch.keep(self.grown.settled(self.caps).select("qid", "node", F.col("dist").alias("est")))
        self.growing = self.scratch.keep(self.grown.open_beyond(self.caps))
        known = slices.with_default(self.settled, self.from_set)
        self.floors = known
        self.estimate = known if self.method == "escalate_fore_outside" else slices.inside(self.settled, self.growing)

    def grow(self, taus: DataFrame) -> None:
        """Before a wave: forward trees grow to its bounds. ``taus``: qid, tau."""
        if not self.back:
            return
        self.caps = self.scratch.keep(self.caps.join(taus, "qid", "left").select("qid", F.greatest("cap", F.coalesce("tau", "cap")).alias("cap")))
        self.grown.grow(self.caps)
        self._take()

    def probe(self, due: DataFrame, steps: DataFrame, tally: list[DataFrame]) -> DataFrame:
        first, goals = (self.dest, self.starts) if self.back else (self.starts, self.dest)
        return slices.probe(due, steps, goals, self.estimate, first, self.scratch, self.back, tally)

    def floored(self, kids: DataFrame, steps: DataFrame) -> DataFrame:
        """kids with ``floor``; those without any admissible next node are dropped."""
        if self.method == "floor_first_zero" or self.mode == "eager":
            return kids.withColumn("floor", F.lit(0).cast("long"))
        if self.method == "floor_first_naive":
            some = slices.floor_naive(kids.where(F.size("prefix") > 0), self.estimate)
            return some.unionByName(kids.where(F.size("prefix") == 0).withColumn("floor", F.lit(0).cast("long")))
        if not self.back:
            return slices.one_hop(kids, steps, self.estimate, self.starts, self.dest)
        # a set of targets is chosen from: only those inside the tree have a known distance; others keep the slice alive
        reached = self.scratch.keep(self.dest.join(self.settled.select("qid", "node"), ["qid", "node"], "left_semi"))
        out = slices.one_hop(kids, steps, self.floors, reached, self.starts)
        every, inside = (x.groupBy("qid").agg(F.count(F.lit(1)).alias(n)) for x, n in ((self.dest, "all"), (reached, "in")))
        unsure = every.join(inside, "qid", "left").where(F.coalesce("in", F.lit(0)) < F.col("all")).select("qid")
        free = kids.where(F.size("prefix") == 0).join(unsure, "qid", "left_semi").join(out.select("qid", "sid"), ["qid", "sid"], "left_anti")
        return out.unionByName(free.withColumn("floor", F.lit(0).cast("long")), allowMissingColumns=True)


def _joined(rows: DataFrame, floors: DataFrame) -> DataFrame:
    return rows.join(floors, ["qid", "node"], "left").withColumn("est", F.coalesce("est", F.lit(0).cast("long")))


def solve(g: Graph, queries: DataFrame, method: str = "full_tree", alpha: float = 1.1, lm: DataFrame | None = None, scratch: Scratch | None = None, log: list | None = None, counters: bool = False) -> DataFrame:
    """Top-k routes: qid, rank, length, hops, dest, path; with ``counters`` also TALLIES, in a row of rank 0 a query.

    ``log`` receives one dict a wave: searches, open slices, routes, rounds of tree growth so far, bytes kept in the shared folder.
    """
    if method not in MODES:
        raise ValueError(f"unknown method {method!r}; known: {', '.join(MODES)}")
    scratch = scratch or Scratch(g.spark, "waves")
    edges = scratch.keep(g.edges)
    queries = scratch.keep(queries)
    wanted = scratch.side(queries.select("qid", "k"), 12)
    dest = scratch.keep(members(g, queries))
    known = edges.select(F.explode(F.array("src", "dst")).alias("node")).unionByName(dest.select("node")).distinct()
    starts = scratch.keep(source_members(g, queries).join(known, "node", "left_semi"))
    dest = scratch.keep(dest.join(starts.select("qid"), "qid", "left_semi"))
    starts = scratch.keep(starts.join(dest.select("qid"), "qid", "left_semi"))
    shape = "qid long, rank int, length long, hops int, dest long, path array<long>"
    if not scratch.rows(starts):
        return g.spark.createDataFrame([], shape + ", " + ", ".join(f"{t} long" for t in TALLIES) if counters else shape)
    guide = Guide(method, g, starts, dest, lm, edges, scratch)
    steps = scratch.keep(g.redges) if guide.back and not g.symmetric else edges
    first = slices.root(dest if guide.back else starts, guide.back)
    if guide.back:
        first = first.join(guide.caps.select("qid"), "qid", "left_semi")
    open_slices = scratch.keep(guide.floored(first, steps).select(*BASE, F.greatest("floor", F.lit(0)).cast("long").alias("floor")))
    tallies: list[DataFrame] = []
    nodes: list[DataFrame] = []
    pool = None  # found routes with the slice they came from
    wave = 0
    order = ("found.length", "found.hops", "found.path")
    while scratch.rows(open_slices):
        wave += 1
        low = scratch.side(open_slices.groupBy("qid").agg(F.min("floor").alias("low")), 16)
        step = F.greatest(F.ceil(F.col("low") * alpha), F.col("low") + 1).cast("long")
        due = open_slices.join(low, "qid")
        if guide.mode == "full":
            due = due.where(F.col("floor") <= F.col("low"))
        elif guide.mode == "threshold":
            due = due.where(F.col("floor") <= step)
        due = scratch.keep(due.withColumn("tau", step if guide.mode == "threshold" else F.lit(None).cast("long")).drop("low"))
        if guide.back:
            guide.grow(due.groupBy("qid").agg(F.max("tau").alias("tau")))
        probed = scratch.keep(guide.probe(due, steps, nodes))
        tallies.append(probed.select("qid", F.lit(1).alias("searches"), F.col("found").isNotNull().cast("int").alias("probes_hit"), F.col("found").isNull().cast("int").alias("probes_miss")))
        hits = probed.where("found is not null").select(*BASE, "found", F.lit(False).alias("divided"))
        pool = hits if pool is None else pool.unionByName(hits)
        # beyond the k best a route can never be an answer: the pool keeps at most k rows a query
        ranked = scratch.keep(slices.best_found(pool, wanted))
        bound = scratch.side(slices.kth_bound(ranked), 16)
        kids = slices.divide(ranked.where("not divided"), guide.back)
        kids = guide.floored(kids, steps).select(*BASE, F.greatest("floor", "parent_length").alias("floor"))
        missed = probed.where("found is null and cut").select(*BASE, (F.col("tau") + 1).alias("floor"))
        rest = open_slices.join(due.select("qid", "sid"), ["qid", "sid"], "left_anti").select(*BASE, "floor")
        following = rest.unionByName(missed).unionByName(kids).join(bound, "qid", "left").where("bound is null or floor <= bound").drop("bound")
        following = scratch.keep(following)
        if log is not None:
            log.append({"wave": wave, "searches": scratch.rows(probed), "open": scratch.rows(following), "routes": scratch.rows(ranked), "tree_rounds": guide.grown.rounds if guide.grown else 0, "kept_bytes": scratch.written()})
        pool = scratch.keep(ranked.select(*BASE, "found", F.lit(True).alias("divided")))
        open_slices = following
    found = g.spark.createDataFrame([], shape)
    if pool is not None:
        rank = F.row_number().over(Window.partitionBy("qid").orderBy(*order))
        found = pool.select("qid", rank.alias("rank"), "found.length", "found.hops", F.element_at("found.path", -1).alias("dest"), "found.path")
    return _counted(found, queries, tallies, nodes, guide.settled) if counters else found


def _counted(found: DataFrame, queries: DataFrame, tallies: list[DataFrame], nodes: list[DataFrame], settled: DataFrame | None) -> DataFrame:
    """Routes and a row of rank 0 with the counters of each query."""
    def sums(parts: list[DataFrame], plus: Callable[[DataFrame], DataFrame]) -> DataFrame:
        every = parts[0]
        for p in parts[1:]:
            every = every.unionByName(p)
        return plus(every)

    zero = F.lit(0).cast("long")
    per = queries.select("qid")
    if tallies:
        waves = [t.select("qid").distinct().withColumn("tau_steps", F.lit(1)) for t in tallies]
        per = per.join(sums(tallies, lambda e: e.groupBy("qid").agg(*(F.sum(c).alias(c) for c in ("searches", "probes_hit", "probes_miss")))), "qid", "left")
        per = per.join(sums(waves, lambda e: e.groupBy("qid").agg(F.sum("tau_steps").alias("tau_steps"))), "qid", "left")
    if nodes:
        per = per.join(sums(nodes, lambda e: e.groupBy("qid").agg(F.sum("nodes").alias("probed"))), "qid", "left")
    if settled is not None:
        per = per.join(settled.groupBy("qid").agg(F.count(F.lit(1)).alias("tree")), "qid", "left")
    have = per.columns
    get = lambda c: F.coalesce(F.col(c), zero) if c in have else zero
    value = {"nodes": get("probed") + get("tree"), "queued": get("searches")} | {c: get(c) for c in ("searches", "probes_hit", "probes_miss", "tree", "tau_steps")}
    none = F.lit(None)
    costs = per.select("qid", F.lit(0).alias("rank"), none.cast("long").alias("length"), none.cast("int").alias("hops"), none.cast("long").alias("dest"), F.array().cast("array<long>").alias("path"), *(value[t].cast("long").alias(t) for t in TALLIES))
    return found.select("*", *(zero.alias(t) for t in TALLIES)).unionByName(costs)
