"""Chat formatting of reply trees.

Messages are nodes with a parent. Root-to-leaf paths are enumerated by
iterative self-joins that double their reach: after k joins every leaf knows
its ancestors up to distance 2**k, so a thread of n messages takes log2(n)
rounds. Branches of a root are ranked by score, and each chosen path becomes
one conversation.

A turn is written as ``### role:``, the text, and ``</turn>`` on lines of
their own. Inside texts a backslash is doubled and both control strings are
broken by a backslash; dropping each escaping backslash restores the text.
Roles are percent-encoded. The loss mask is a list of code-point ranges
of the formatted text, one for each assistant text.

A node whose parent is missing is a root. In a cycle of parents the least node
loses its parent and becomes a root. Rows of one node id are one message, the
least by (parent, role, text, score). Null texts and roles count as empty. Rows of one conversation are ordered by
turn, then role, then text, so ties and repeated rows keep their place; null
turns come first. A null conv_id is a conversation of its own. Empty tables
give empty results; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kroutes.llm.arrays import between, chunked, let, scan
from kroutes.plans.lineage import Scratch

OPEN, CLOSE = "### ", "</turn>"
FOOT = f"\n{CLOSE}\n"


def escape(text: Column) -> Column:
    doubled = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    return F.replace(F.replace(doubled, F.lit(OPEN), F.lit("#\\## ")), F.lit(CLOSE), F.lit("<\\/turn>"))


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def thread(conversations: DataFrame) -> DataFrame:
    """Linear conversations as reply trees: (root, node, parent, depth, role, text, score)."""
    rows = conversations.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    at = F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text"))
    placed = rows.withColumn("at", at)
    node = lambda n: F.struct(F.col("conv_id").alias("conv"), n.alias("at"))
    return placed.select(F.col("conv_id").alias("root"), node(F.col("at")).alias("node"), F.when(F.col("at") > 1, node(F.col("at") - 1)).alias("parent"), "role", "text", F.length("text").cast("double").alias("score"))


def ancestry(nodes: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame | None]:
    """((leaf, node, back) of every node on the way from each leaf to its root, None), or (those, nodes on cycles).

    Reach doubles with each join. A way that goes on after as many steps as there are nodes runs in a cycle.
    """
    known = nodes.select("node", "parent")
    most = scratch.rows(nodes)
    jump = scratch.keep(known.where("parent is not null").join(known.select(F.col("node").alias("parent")), "parent", "left_semi").select("node", F.col("parent").alias("up")))
    leaves = known.select("node").join(jump.select(F.col("up").alias("node")).distinct(), "node", "left_anti")
    seen = scratch.keep(leaves.select(F.col("node").alias("leaf"), "node", F.lit(0).cast("long").alias("back")))
    reach = 1
    while scratch.rows(jump) and reach <= most:
        onward = seen.join(jump, "node").select("leaf", F.col("up").alias("node"), (F.col("back") + reach).alias("back"))
        seen_next = scratch.keep(seen.unionByName(onward))
        jump_next = scratch.keep(jump.join(jump.select(F.col("node").alias("up"), F.col("up").alias("far")), "up").select("node", F.col("far").alias("up")))
        scratch.drop(seen, jump)
        seen, jump, reach = seen_next, jump_next, 2 * reach
    return seen, jump.select(F.col("up").alias("node")).distinct() if scratch.rows(jump) else None


def cut_cycles(nodes: DataFrame, rings: DataFrame, scratch: Scratch) -> DataFrame:
    """nodes (node, parent) with the least node of each cycle made a root. ``rings``: the nodes that lie on cycles."""
    state = scratch.keep(nodes.join(rings, "node", "left_semi").select("node", F.col("parent").alias("up"), F.col("node").alias("low")))
    reach, most = 1, scratch.rows(state)
    while reach <= most:
        far = state.select(F.col("node").alias("up"), F.col("up").alias("far"), F.col("low").alias("other"))
        following = scratch.keep(state.join(far, "up").select("node", F.col("far").alias("up"), F.least("low", "other").alias("low")))
        scratch.drop(state)
        state, reach = following, 2 * reach
    roots = state.where("node = low").select("node", F.lit(True).alias("cut"))
    return scratch.keep(nodes.join(roots, "node", "left").select("node", F.when(F.col("cut").isNull(), F.col("parent")).alias("parent")))


def paths(nodes: DataFrame, scratch: Scratch) -> DataFrame:
    """(leaf, node, back): every node on the way from each leaf to its root, ``back`` steps above the leaf.

    ``nodes`` (node, parent) has each node once.
    """
    nodes = scratch.keep(nodes.select("node", "parent"))
    found, rings = ancestry(nodes, scratch)
    return found if rings is None else ancestry(cut_cycles(nodes, rings, scratch), scratch)[0]


def best_paths(nodes: DataFrame, branches: int = 1, distinct: bool = False) -> DataFrame:
    """(root, leaf, branch, turns): the ``branches`` best paths of each root by mean score, turns in order.

    ``root`` of a path is the one of its topmost node. ``distinct`` promises that no node id repeats.
    """
    scratch = Scratch(nodes.sparkSession, "reply-trees")
    if not distinct:
        row = F.struct("parent", "role", "text", "score", "root")
        nodes = nodes.groupBy("node").agg(F.min(row).alias("m")).select("node", "m.*")
    nodes = scratch.keep(nodes)
    steps = scratch.keep(paths(nodes, scratch))
    top = F.max_by("root", "back")
    scored = steps.join(nodes.select("node", "root", "score"), "node").groupBy("leaf").agg(top.alias("root"), F.avg("score").alias("score"), F.max("back").alias("depth"))
    ranked = scored.withColumn("branch", F.row_number().over(Window.partitionBy("root").orderBy(F.col("score").desc_nulls_last(), "leaf"))).where(F.col("branch") <= branches)
    chosen = steps.join(ranked.select("leaf", "depth", "branch", "root"), "leaf").join(nodes.select("node", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")), "node")
    turns = F.array_sort(F.collect_list(F.struct((F.col("depth") - F.col("back")).alias("at"), "role", "text")))
    return chosen.groupBy("root", "leaf", "branch").agg(turns.alias("turns"))


def formatted(chosen: DataFrame) -> DataFrame:
    """Add ``formatted`` and ``loss`` (start and length in code points of every assistant text)."""
    head = lambda t: F.concat(F.lit(OPEN), F.url_encode(t["role"]), F.lit(":\n"))
    render = lambda t: F.concat(head(t), escape(t["text"]), F.lit(FOOT))
    taken = lambda t: (F.length(head(t)) + F.length(escape(t["text"])) + len(FOOT)).cast("bigint")

    def spans(turns: Column) -> Column:
        before = scan(F.transform(turns, taken), 0, lambda a, b: a + b)
        here = lambda t, at: F.struct((at + 1 + F.length(head(t))).alias("start"), F.length(escape(t["text"])).cast("bigint").alias("length"), (t["role"] == "assistant").alias("learn"))
        learned = F.filter(F.zip_with(turns, before, here), lambda s: s["learn"])
        return F.transform(learned, lambda s: F.struct(s["start"].alias("start"), s["length"].alias("length")))

    return chosen.withColumn("formatted", F.array_join(F.transform("turns", render), "")).withColumn("loss", spans(F.col("turns")))


def parsed(text: Column) -> Column:
    """The (role, text) turns of a formatted conversation."""
    segments = F.filter(F.split(text, FOOT, -1), lambda s: s != "")

    def turn(s: Column) -> Column:
        # a role is percent-encoded, so the first colon and line feed end it
        return F.struct(F.url_decode(F.substring(s, F.lit(len(OPEN) + 1), F.locate(":\n", s) - len(OPEN) - 1)).alias("role"), unescape(F.substring(s, F.locate(":\n", s) + 2, F.length(s))).alias("text"))

    return F.transform(segments, turn)


def conversation_digests(conversations: DataFrame) -> DataFrame:
    """Format every conversation and read it back: counts and digests of turns and of text under the loss mask."""
    learned = let(chunked(F.col("formatted")), lambda c: F.array_join(F.transform("loss", lambda s: unescape(between(c, s["start"] - 1, s["start"] - 1 + s["length"]))), ""))
    made = formatted(best_paths(thread(conversations), distinct=True))
    read = made.select(F.col("root").alias("conv_id"), "formatted", parsed(F.col("formatted")).alias("turns"), learned.alias("learned"))
    text = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(text, 256).alias("turns_sha256"), F.length("learned").cast("long").alias("loss_chars"), F.sha2("learned", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"))
