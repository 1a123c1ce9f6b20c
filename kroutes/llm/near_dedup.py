"""Near-duplicate detection: ProbMinHash signatures, banding, exact verification.

A shingle is five words (runs of letters and digits, lower-cased). Every
distinct shingle emits a Poisson process whose rate is its weight; each arrival
falls on one register, which keeps the shingle that arrived first. A shingle
stops as soon as its next arrival is later than all registers. Two texts agree
in a register with the probability Jaccard similarity of their weighted
shingles. All weights are 1 here, however often a text repeats a shingle, so
that is the Jaccard of the shingle sets, by which links are verified too.

Registers are hashed in bands. In every bucket of a band each member is first
compared with the bucket's leader (its least doc_id), which joins a group of
copies in as many comparisons as it has members. Buckets whose members then
lie in more than one class stay whole, leaders and joined members included,
since a member unlike the leader may be like another one. The signatures of
members of different classes are compared (``ESTIMATE`` lies four deviations
below the threshold) and likely pairs are verified; no more links are emitted
than join the classes. A bucket of more than ``PART_ROWS`` rows is first parted
by further registers, which joins most of its classes cheaply; if it still has
more than one, it is cut into blocks and all blocks are compared with each
other, so that no pair of different classes is left out. A pair is a
link if the exact Jaccard of its shingle sets is ``threshold`` or more;
classes are the connected components of the links.

Texts with the same shingles are one node from the start. Null counts as empty;
texts without words are alike only when identical. Repeated rows of one doc_id
are one document with the greatest of its texts. A row of a null doc_id is a
document of its own that is never compared: class_id null, no links, kept.
Columns other than doc_id and text are not read; ``drop_near_copies`` carries
them along, whatever their names. With bands of 5 of 125 registers a pair of
likeness 0.8 meets in some band with probability 0.99995.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from kroutes.llm.arrays import packed, unpacked
from kroutes.llm.textkit import bounded_batches, blocks, mix, shingles
from kroutes.plans.lineage import Scratch, small_enough

BANDS, ROWS, THRESHOLD = 25, 5, 0.8
ESTIMATE, PART_ROWS, SPREAD_ROWS = 0.65, 2048, 2048
REGISTERS = BANDS * ROWS


def weighted(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, shingle, count) of the distinct shingles of each row, sorted."""
    h, row = shingles(data, offsets)
    if not len(h):
        return row, h, np.zeros(0, np.int64)
    if len(offsets) - 1 < 1 << 16:
        key = np.sort((row.astype(np.uint64) << np.uint64(48)) | (h >> np.uint64(16)))
        first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        count = np.diff(np.append(first, len(key)))
        key = key[first]
        return (key >> np.uint64(48)).astype(np.int64), key & np.uint64((1 << 48) - 1), count
    half = (len(offsets) - 1) // 2
    left = weighted(data[: offsets[half]], offsets[: half + 1])
    right = weighted(data[offsets[half] :], offsets[half:] - offsets[half])
    return np.concatenate([left[0], right[0] + half]), np.concatenate([left[1], right[1]]), np.concatenate([left[2], right[2]])


def signatures(row: np.ndarray, shingle: np.ndarray, weight: np.ndarray, rows: int, registers: int = REGISTERS) -> np.ndarray:
    """rows x registers winning shingles (0 for a row without shingles)."""
    best = np.full(rows * registers, np.inf)
    win = np.zeros(rows * registers, np.uint64)
    live = np.arange(len(row))
    time = np.zeros(len(row))
    step = 0
    while len(live):
        step += 1
        draw = mix(shingle[live] * np.uint64(2) + np.uint64((step * 0xD1342543DE82EF95) & 0xFFFFFFFFFFFFFFFF))
        uniform = ((draw >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53
        time = time - np.log(uniform) / weight[live]
        register = (mix(draw) % np.uint64(registers)).astype(np.int64)
        cell = row[live] * registers + register
        np.minimum.at(best, cell, time)
        won = best[cell] == time
        win[cell[won]] = shingle[live[won]]
        last = best.reshape(rows, registers).max(1)
        still = time < last[row[live]]
        live, time = live[still], time[still]
    return win.reshape(rows, registers)


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        text = batch.column(1)
        for first, end, data, offsets in blocks(text):
            n = end - first
            row, h, _ = weighted(data, offsets)
            sig = signatures(row, h, np.ones(len(h)), n)
            sets = np.zeros(n, np.uint64)
            np.add.at(sets, row, mix(h + np.uint64(77)))
            sets = mix(sets + np.bincount(row, minlength=n).astype(np.uint64))
            bare = np.bincount(row, minlength=n) == 0
            if bare.any():
                raw = np.array([hash_bytes(data[offsets[i] : offsets[i + 1]].tobytes()) for i in np.flatnonzero(bare)], np.uint64)
                sets[bare] = raw
            band = np.zeros((n, BANDS), np.uint64)
            for j in range(ROWS):
                band = mix(band * np.uint64(3) + sig[:, j::ROWS] + np.uint64(j + 1))
            low = (mix(sig) >> np.uint64(56)).astype(np.uint8)
            lists = lambda x, t: pa.ListArray.from_arrays(pa.array(np.arange(0, n * BANDS + 1, BANDS), pa.int32()), pa.array(x.ravel(), t))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(first, n), pa.array(sets.view(np.int64)), pa.array(bare), lists(band.view(np.int64), pa.int64()), pa.array([x.tobytes() for x in low], pa.binary())],
                ["doc_id", "shape", "bare", "bands", "registers"],
            )


def hash_bytes(raw: bytes) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(raw, seed=5)


def jaccard(a: pa.Array, b: pa.Array) -> np.ndarray:
    """Exact Jaccard of the shingle sets of two text columns, row by row."""
    out = np.zeros(len(a))
    for i in range(0, len(a), 64):
        sides = []
        for x in (a.slice(i, 64), b.slice(i, 64)):
            keys = []
            for first, _, data, offsets in blocks(x, 1 << 30):
                row, h, _ = weighted(data, offsets)
                keys.append((row + first).astype(np.uint64) << np.uint64(48) | h)
            sides.append(np.concatenate(keys))
        n = min(64, len(a) - i)
        sizes = [np.bincount((s >> np.uint64(48)).astype(np.int64), minlength=n) for s in sides]
        common = np.intersect1d(*sides, assume_unique=True)
        both = np.bincount((common >> np.uint64(48)).astype(np.int64), minlength=n)
        out[i : i + n] = both / np.maximum(sizes[0] + sizes[1] - both, 1)
    return out


def _verify(threshold: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            alike = jaccard(batch.column(2), batch.column(3)) >= threshold
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(alike)], ["member", "leader", "alike"])

    return run


def signed(docs: DataFrame) -> DataFrame:
    """(doc_id, shape, bare, bands, registers): the signature of every whole text; a byte of each register."""
    bounded_batches(docs.sparkSession)
    text = docs.select("doc_id", F.lower(F.coalesce("text", F.lit(""))).alias("text"))
    return text.mapInArrow(_sign, "doc_id long, shape long, bare boolean, bands array<bigint>, registers binary")


def plain_texts(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """(doc_id, text) of every document that has an id, one row each."""
    rows = docs.where("doc_id is not null").select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    if rows.groupBy("doc_id").count().where("count > 1").isEmpty():
        return rows
    return scratch.keep(rows.groupBy("doc_id").agg(F.max("text").alias("text")))


def verified(docs: DataFrame, pairs: DataFrame, n_pairs: int, scratch: Scratch, threshold: float) -> DataFrame:
    """(member, leader, alike) of node pairs, from whole texts. Only texts of paired nodes are shuffled.

    The text of a leader of more than SPREAD_ROWS members, and more than a thousandth of all pairs, is sent to as
    many tasks as its members fill; there are a thousand such leaders at most.
    """
    ids = pairs.select(F.explode(F.array("member", "leader")).alias("doc_id")).distinct()
    wanted = F.broadcast(ids) if small_enough(2 * n_pairs, 16) else ids
    texts = scratch.keep(docs.select("doc_id", F.lower("text").alias("text")).join(wanted, "doc_id", "left_semi"))
    most = max(SPREAD_ROWS, n_pairs // 1000)
    hot = scratch.keep(pairs.groupBy("leader").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > most).select("leader", F.ceil(F.col("n") / most).cast("int").alias("parts")))
    parts = F.coalesce("parts", F.lit(1))
    dealt = pairs.join(F.broadcast(hot), "leader", "left").select("member", "leader", F.pmod(F.xxhash64("member"), parts).cast("int").alias("part"))
    heads = texts.select(F.col("doc_id").alias("leader"), F.col("text").alias("b")).join(F.broadcast(hot), "leader", "left")
    heads = heads.select("leader", "b", F.explode(F.sequence(F.lit(0), parts - 1)).alias("part"))
    wide = dealt.join(texts.select(F.col("doc_id").alias("member"), F.col("text").alias("a")), "member").join(heads, ["leader", "part"])
    out = scratch.keep(wide.select("member", "leader", "a", "b").mapInArrow(_verify(threshold), "member long, leader long, alike boolean"))
    scratch.drop(texts)
    return out


def _shingle_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for first, end, data, offsets in blocks(batch.column(1)):
            row, h, _ = weighted(data, offsets)
            cut = np.searchsorted(row, np.arange(end - first + 1))
            sets = [h[i:j].tobytes() for i, j in zip(cut, cut[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(first, end - first), pa.array(sets, pa.binary())], ["node", "shingles"])


def _likely(low: np.ndarray, group: np.ndarray, half: np.ndarray | None = None) -> np.ndarray:
    """(agreeing registers, a, b) of the likely pairs of different groups, and of different halves if given."""
    need = REGISTERS * (ESTIMATE + (1 - ESTIMATE) / 256)
    first, second = (np.arange(len(low)),) * 2 if half is None else (np.flatnonzero(half == 0), np.flatnonzero(half == 1))
    likely = [np.zeros((0, 3), np.int64)]
    for i in range(0, len(first), 32):
        at = first[i : i + 32]
        same = (low[at][:, None, :] == low[second][None, :, :]).sum(2)
        a, b = np.nonzero((same >= need) & (group[at][:, None] != group[second][None, :]))
        keep = at[a] > second[b] if half is None else np.ones(len(a), bool)
        likely.append(np.stack([same[a[keep], b[keep]], at[a[keep]], second[b[keep]]], 1))
    return np.concatenate(likely)


def _joining(pairs: np.ndarray, group: np.ndarray, sets: list[np.ndarray], threshold: float) -> list[tuple[int, int]]:
    """Verified pairs by falling agreement, no more than join the groups."""
    pairs = pairs[np.argsort(-pairs[:, 0], kind="stable")]
    parent = list(range(int(group.max()) + 1))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out = []
    for _, a, b in pairs.tolist():
        x, y = root(group[a]), root(group[b])
        if x != y:
            both = len(np.intersect1d(sets[a], sets[b], assume_unique=True))
            if both >= threshold * (len(sets[a]) + len(sets[b]) - both):
                parent[x] = y
                out.append((a, b))
    return out


def _registers(pdf: pd.DataFrame) -> np.ndarray:
    return np.frombuffer(b"".join(pdf["registers"]), np.uint8).reshape(len(pdf), REGISTERS)


def _links_inside(threshold: float):
    """Links of one part that join different classes."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("node")
        node, (_, group) = pdf["node"].to_numpy(), np.unique(pdf["class"].to_numpy(), return_inverse=True)
        sets = [np.frombuffer(x, np.uint64) for x in pdf["shingles"]]
        out = [(node[a], node[b]) for a, b in _joining(_likely(_registers(pdf), group), group, sets, threshold)]
        return pd.DataFrame(out, columns=["member", "leader"], dtype="int64")

    return run


def _likely_in_cell(pdf: pd.DataFrame) -> pd.DataFrame:
    """Likely pairs of different classes of one cell: between its two blocks, or inside its only one."""
    group, sides = pdf["class"].to_numpy(), pdf["side"].to_numpy()
    found = _likely(_registers(pdf), group, None if (sides == 2).all() else sides)
    node = pdf["node"].to_numpy()
    a, b = found[:, 1], found[:, 2]
    return pd.DataFrame({"cell": pdf["cell"].iloc[0], "same": found[:, 0], "member": node[a], "leader": node[b], "c": group[a], "d": group[b]})


def _links_of_cell(threshold: float):
    """Links among the likely pairs of one cell that join different classes."""

    def run(pairs: pd.DataFrame, held: pd.DataFrame) -> pd.DataFrame:
        if not len(pairs):
            return pd.DataFrame([], columns=["member", "leader"], dtype="int64")
        node = held["node"].to_numpy()
        order = np.argsort(node)
        at = [order[np.searchsorted(node, pairs[x].to_numpy(), sorter=order)] for x in ("member", "leader")]
        group = np.zeros(len(node), np.int64)
        for x, c in zip(at, ("c", "d"), strict=True):
            group[x] = pairs[c].to_numpy()
        _, group = np.unique(group, return_inverse=True)
        sets = [np.frombuffer(x, np.uint64) for x in held["shingles"]]
        out = _joining(np.stack([pairs["same"].to_numpy(), *at], 1), group, sets, threshold)
        return pd.DataFrame([(node[a], node[b]) for a, b in out], columns=["member", "leader"], dtype="int64")

    return run


def _shingles_of(docs: DataFrame, ids: DataFrame, n: int, scratch: Scratch) -> DataFrame:
    """(node, shingles) of the n nodes of ids."""
    texts = docs.select("doc_id", F.lower("text").alias("text")).join(F.broadcast(ids) if small_enough(n, 16) else ids, "doc_id", "left_semi")
    return scratch.keep(texts.mapInArrow(_shingle_sets, "node long, shingles binary"))


def _links_across(docs: DataFrame, wide: DataFrame, nodes: DataFrame, scratch: Scratch, threshold: float) -> DataFrame | None:
    """Links that join the classes of buckets of any size; wide has (band, key, node, class).

    A class of more than half a block is dealt over blocks of its own, the others
    of a bucket share blocks, and every two blocks make a cell, but for those of
    one class. So work falls with the pairs that are of one class already.
    """
    most = max(1, PART_ROWS // 2)
    blocks_of = lambda n: F.ceil(F.col(n) / most)
    sizes = wide.groupBy("band", "key", "class").agg(F.count(F.lit(1)).alias("n"))
    sizes = sizes.withColumn("own", F.when(F.col("n") * 2 > most, F.col("class")))
    sums = scratch.keep(sizes.groupBy("band", "key", "own").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("classes")))
    mixed = sums.groupBy("band", "key").agg(F.sum("classes").alias("k")).where("k > 1").select("band", "key")
    sums = scratch.keep(sums.join(mixed, ["band", "key"], "left_semi").select("band", "key", "own", "classes", blocks_of("n").alias("parts")))
    if not scratch.rows(sums):
        return None
    block = sums.select("band", "key", "own", "classes", F.explode(F.sequence(F.lit(1), F.col("parts").cast("int"))).alias("part"))
    block = scratch.keep(block.select("band", "key", F.coalesce("own", F.lit(-1)).alias("own"), F.col("own").isNull().alias("pool"), "classes", "part"))
    name = lambda x: F.struct(f"{x}.pool", f"{x}.own", f"{x}.part")
    two = block.alias("x").join(block.alias("y"), ["band", "key"])
    apart = (name("x") < name("y")) & (F.col("x.pool") | F.col("y.pool") | (F.col("x.own") != F.col("y.own")))
    alone = (name("x") == name("y")) & F.col("x.pool") & (F.col("x.classes") > 1)
    cell = F.xxhash64("band", "key", name("x"), name("y"))
    ends = F.when(alone, F.array(F.struct(F.lit(2).alias("side"), name("x").alias("block")))).otherwise(F.array(F.struct(F.lit(0).alias("side"), name("x").alias("block")), F.struct(F.lit(1).alias("side"), name("y").alias("block"))))
    cells = two.where(apart | alone).select("band", "key", cell.alias("cell"), F.explode(ends).alias("end"))
    cells = scratch.keep(cells.select("band", "key", "cell", "end.side", "end.block.pool", "end.block.own", "end.block.part"))
    parts = sums.select("band", "key", F.coalesce("own", F.lit(-1)).alias("own"), F.col("own").isNull().alias("pool"), "parts")
    big = sizes.where("own is not null").select("band", "key", "class", F.lit(True).alias("big"))
    rows = wide.join(big, ["band", "key", "class"], "left").withColumn("pool", F.col("big").isNull()).withColumn("own", F.when(F.col("pool"), F.lit(-1)).otherwise(F.col("class")))
    rows = rows.join(parts, ["band", "key", "own", "pool"]).withColumn("part", (F.pmod(F.xxhash64("node"), F.col("parts")) + 1).cast("int"))
    dealt = rows.join(cells, ["band", "key", "own", "pool", "part"]).select("cell", "side", "node", "class").join(nodes.select("node", "registers"), "node")
    likely = dealt.groupBy("cell").applyInPandas(_likely_in_cell, "cell long, same long, member long, leader long, c long, d long")
    # a pair that meets in more than one cell is verified in one of them
    one = F.struct(F.least("member", "leader"), F.greatest("member", "leader"))
    likely = scratch.keep(likely.groupBy(one.alias("pair")).agg(F.min(F.struct("cell", "same", "member", "leader", "c", "d")).alias("p")).select("p.*"))
    held = likely.select(F.col("cell").alias("place"), F.explode(F.array("member", "leader")).alias("node")).distinct()
    ids = scratch.keep(held.select(F.col("node").alias("doc_id")).distinct())
    n = scratch.rows(ids)
    if not n:
        return None
    held = held.join(_shingles_of(docs, ids, n, scratch), "node")
    return likely.groupBy("cell").cogroup(held.groupBy("place")).applyInPandas(_links_of_cell(threshold), "member long, leader long")


def links(docs: DataFrame, nodes: DataFrame, scratch: Scratch, threshold: float = THRESHOLD) -> DataFrame:
    """Verified links (member, leader) between nodes of different shingles.

    Nodes that the leaders' links already put in one class need no comparison with each other.
    """
    rows = nodes.select("node", F.posexplode("bands").alias("band", "key"))
    heads = rows.groupBy("band", "key").agg(F.min("node").alias("leader"), F.count(F.lit(1)).alias("n")).where("n > 1").select("band", "key", "leader")
    active = scratch.keep(rows.join(heads, ["band", "key"]))
    pairs = scratch.keep(active.where("node <> leader").select(F.col("node").alias("member"), "leader").distinct())
    n = scratch.rows(pairs)
    if not n:
        return docs.sparkSession.createDataFrame([], "member long, leader long")
    known = verified(docs, pairs, n, scratch, threshold)
    label = components(known.where("alike"), scratch)
    classed = scratch.keep(active.join(label, "node", "left").select("node", "band", "key", F.coalesce("class", "node").alias("class")))
    mixed = classed.groupBy("band", "key").agg(F.min("class").alias("low"), F.max("class").alias("high")).where("low < high").select("band", "key")
    rest = classed.join(mixed, ["band", "key"], "left_semi").join(nodes.select("node", "registers"), "node")
    parted, used = scratch.keep(rest), 0
    large = parted.groupBy("band", "key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > PART_ROWS)
    wide = scratch.keep(parted.join(large, ["band", "key"], "left_semi").select("band", "key", "node"))
    scratch.drop(pairs, active, classed)
    while True:
        sizes = scratch.keep(parted.groupBy("band", "key").agg(F.count(F.lit(1)).alias("n"), F.min("class").alias("low"), F.max("class").alias("high")).where("low < high").select("band", "key", "n"))
        if sizes.where(F.col("n") > PART_ROWS).isEmpty() or used >= REGISTERS - ROWS:
            break
        # parts over the bound take as many more registers as halve them down to an eighth of it
        more = F.when(F.col("n") > PART_ROWS, F.ceil(F.log2(F.col("n") * 8 / PART_ROWS))).otherwise(0).cast("int")
        next_bytes = F.substring(F.concat("registers", "registers"), F.pmod((F.col("band") + 1) * ROWS + used, F.lit(REGISTERS)).cast("int") + 1, more)
        finer = parted.join(sizes, ["band", "key"]).withColumn("key", F.when(F.col("n") > PART_ROWS, F.xxhash64("key", next_bytes)).otherwise(F.col("key"))).drop("n")
        used += 8
        following = scratch.keep(finer)
        scratch.drop(parted, sizes)
        parted = following
    due = parted.join(sizes.drop("n"), ["band", "key"], "left_semi")
    ids = scratch.keep(due.select(F.col("node").alias("doc_id")).distinct())
    n = scratch.rows(ids)
    found = known.where("alike").select("member", "leader")
    if n:
        inside = due.join(_shingles_of(docs, ids, n, scratch), "node").groupBy("band", "key").applyInPandas(_links_inside(threshold), "member long, leader long")
        found = found.unionByName(scratch.keep(inside.distinct()))
    if scratch.rows(wide):
        # what parting by registers has kept apart
        label = components(found, scratch)
        wide = scratch.keep(wide.join(label, "node", "left").select("band", "key", "node", F.coalesce("class", "node").alias("class")))
        across = _links_across(docs, wide, nodes, scratch, threshold)
        found = found if across is None else found.unionByName(scratch.keep(across.distinct()))
    return found


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, class): the least node of each connected component, for nodes that have an edge."""
    both = scratch.keep(edges.select(F.col("member").alias("u"), F.col("leader").alias("v")).unionByName(edges.select(F.col("leader").alias("u"), F.col("member").alias("v"))).distinct())
    label = scratch.keep(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("class")))
    while True:
        near = both.join(label, both["v"] == label["node"]).groupBy("u").agg(F.min("class").alias("other"))
        step = label.join(near, label["node"] == near["u"], "left").select("node", "class", F.least("class", F.coalesce("other", "class")).alias("low"))
        jump = label.select(F.col("node").alias("low"), F.col("class").alias("far"))
        moved = scratch.keep(step.join(jump, "low", "left").select("node", F.least("low", F.coalesce("far", "low")).alias("class"), (F.least("low", F.coalesce("far", "low")) < F.col("class")).alias("changed")))
        done = moved.where("changed").isEmpty()
        scratch.drop(label)
        label = moved.select("node", "class")
        label._keep = moved
        if done:
            return label


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """One row per row of docs: doc_id, class_id (least doc_id of its class), n_links, class_size, kept.

    ``n_links`` counts the verified links that were needed to join the document's shingle set to others.
    """
    scratch = Scratch(docs.sparkSession, "near-dedup")
    texts = plain_texts(docs, scratch)
    made = scratch.keep(signed(texts))
    reps = scratch.keep(made.groupBy("shape").agg(F.min("doc_id").alias("node"), F.count(F.lit(1)).alias("same")))
    nodes = made.join(reps.select("shape", F.col("node").alias("doc_id")), ["shape", "doc_id"], "left_semi").where("not bare").select(F.col("doc_id").alias("node"), "bands", "registers")
    edges = scratch.keep(links(texts, nodes, scratch, threshold).distinct())
    classes = components(edges, scratch)
    degree = edges.select(F.explode(F.array("member", "leader")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n_links"))
    per_shape = reps.join(classes.withColumnRenamed("class", "c"), "node", "left").join(degree, "node", "left")
    per_shape = scratch.keep(per_shape.select("shape", F.coalesce("c", "node").alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), "same"))
    sizes = per_shape.groupBy("class_id").agg(F.sum("same").alias("class_size"))
    info = scratch.keep(per_shape.join(sizes, "class_id").drop("same"))
    if small_enough(scratch.rows(info), 40):
        info = F.broadcast(info)
    told = made.select("doc_id", "shape").join(info, "shape", "left").select("doc_id", "class_id", "n_links", "class_size")
    if scratch.rows(made) != docs.count():
        told = docs.select("doc_id").join(told, "doc_id", "left")
    alone = F.col("doc_id").isNull()
    none = F.lit(None).cast("long")
    return told.select("doc_id", F.when(alone, none).otherwise(F.col("class_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("class_size", F.lit(1)).cast("long").alias("class_size"), F.col("doc_id").eqNullSafe(F.col("class_id")).alias("kept"))


def drop_near_copies(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that stay, one of each class, with all their columns. Rows of a null doc_id stay.

    Of repeated rows of a kept doc_id one with the greatest text stays, whichever.
    """
    scratch = Scratch(docs.sparkSession, "near-dedup")
    marked = scratch.keep(near_duplicates(docs, threshold).where("not kept").select(F.col("doc_id").alias("gone")).distinct())
    drop = F.broadcast(marked) if small_enough(scratch.rows(marked), 16) else marked
    rows = docs.select("doc_id", "text", packed(docs).alias("own")).join(drop, F.col("doc_id") == F.col("gone"), "left_anti")
    again = scratch.keep(docs.where("doc_id is not null").groupBy(F.col("doc_id").alias("twice")).count().where("count > 1").select("twice"))
    if scratch.rows(again):
        here = F.col("doc_id") == F.col("twice")
        most = Window.partitionBy("doc_id").orderBy(F.col("text").desc_nulls_last())
        one = rows.join(again, here, "left_semi").withColumn("at", F.row_number().over(most)).where("at = 1").drop("at")
        rows = rows.join(again, here, "left_anti").unionByName(one)
    return unpacked(rows, "own", docs.columns)
