"""A graph as sorted arrays in the shared folder, mapped into memory by the tasks that search it.

The edges are dealt in ranges of their source and written once; a search reads the pages of the nodes it reaches.
A search lowers distances of whole frontiers, in order of growing thresholds. Where the shared folder
is not on a mounted file system there are no such arrays, and searches run in rounds of joins instead.
"""

from __future__ import annotations

import os
import re
import uuid
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kroutes.plans.lineage import Scratch, shared_dir

PART_EDGES, FAR = 500_000, np.iinfo(np.int64).max // 4
#: A first bound looks at edges on routes up to a share of 1 / NARROW above the best length, and at four times that until there are enough.
NARROW = 50
#: Edges that a search keeps for the next cut of its query.
KEPT = 2_000_000
FIELDS = ("nodes", "ptr", "dst", "w")
#: Searches from all nodes: sources at a time, and nodes left in a step.
AT_ONCE, FRONT = 64, 200_000


def folder(spark: SparkSession) -> str | None:
    """The shared folder as a path that tasks can open, None if it is on another file system."""
    where = shared_dir(spark)
    if not re.match(r"[A-Za-z][A-Za-z0-9+.-]*:", where):
        where = spark._jsc.hadoopConfiguration().get("fs.defaultFS", "file:///").rstrip("/") + where if where.startswith("/") else f"file:{os.path.abspath(where)}"
    return re.sub(r"^file:/*", "/", where) if where.startswith("file:") else None


@dataclass(frozen=True)
class Mapped:
    """Where the arrays of a graph lie; small, so tasks carry it."""

    root: str
    parts: tuple[str, ...]  # file names by rising source
    nodes: int
    edges: int
    mean: int  # of the weights


def kept(edges: DataFrame) -> DataFrame:
    """The frame as a kept table, written once for each frame; edges with ``links`` are read from their arrays."""
    about = vars(edges)
    if "_scratch" in about:
        return edges
    if "_kept" not in about and "_links" in about and (m := of(edges, True)) is not None:
        about["_kept"] = rows_of(edges.sparkSession, m)
    if "_kept" not in about:
        about["_kept"] = Scratch(edges.sparkSession, "edges").keep(edges)
    return about["_kept"]


def with_links(edges: DataFrame, links: DataFrame) -> DataFrame:
    """The edges of a symmetric graph, known to be ``links`` (src, dst, w) taken both ways with the least weight of parallel ones.

    For graphs with few parallel links: their arrays are written from the links, which are shuffled once, by ranges of the source.
    """
    vars(edges)["_links"] = links
    return edges


def rows_of(spark: SparkSession, m: Mapped) -> DataFrame:
    """(src, dst, w): the edges in the arrays, as a kept table."""
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for p in b.column("id").to_pylist():
                nodes, ptr, dst, w = (np.load(f"{m.root}/{m.parts[p]}.{f}.npy", mmap_mode="r") for f in FIELDS)
                for i in range(0, len(nodes), 20_000):
                    j = min(len(nodes), i + 20_000)
                    lo, hi = int(ptr[i]), int(ptr[j])
                    yield pa.RecordBatch.from_arrays([pa.array(np.repeat(nodes[i:j], np.diff(ptr[i : j + 1]))), pa.array(dst[lo:hi]), pa.array(w[lo:hi])], names=["src", "dst", "w"])

    back = spark.range(len(m.parts), numPartitions=max(1, len(m.parts))).mapInArrow(read, "src long, dst long, w long")
    back._scratch = {"path": m.root, "rows": m.edges}
    return back


def write(edges: DataFrame, symmetric: bool) -> Mapped | None:
    """Write the arrays of edges (src, dst, w); None where the shared folder is not mounted."""
    spark = edges.sparkSession
    base = folder(spark)
    if base is None:
        return None
    root = f"{base}/mapped-{uuid.uuid4().hex}"
    os.makedirs(root, exist_ok=True)
    links = vars(edges).get("_links") if symmetric else None
    merge = links is not None
    if merge:
        held = Scratch(spark, "links")
        links = held.keep(links)
        way = lambda a, b: F.struct(F.col(a).alias("src"), F.col(b).alias("dst"), "w")
        rows, count = links.select(F.inline(F.array(way("src", "dst"), way("dst", "src")))), 2 * held.rows(links)
    else:
        edges = kept(edges)
        rows, count = edges.select("src", "dst", "w"), edges.count()
    if not symmetric:  # nodes that no edge leaves
        none = F.lit(None).cast("long")
        rows = rows.unionByName(edges.select(F.col("dst").alias("src")).distinct().select("src", none.alias("dst"), none.alias("w")))
    parts = max(spark.sparkContext.defaultParallelism, -(-count // PART_EDGES))

    def put(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if held:
            table = pa.Table.from_batches(held)
            if merge:
                table = least(table)
            src, real = table["src"].to_numpy(), ~np.asarray(table["dst"].is_null())
            dst, w = (table[c].fill_null(0).to_numpy()[real] for c in ("dst", "w"))
            nodes, at = np.unique(src, return_index=True)
            ptr = np.append(0, np.cumsum(real))[np.append(at, len(src))]
            name = uuid.uuid4().hex
            for field, x in zip(FIELDS, (nodes, ptr, dst, w), strict=True):
                np.save(f"{root}/{name}.{field}.npy", x.astype(np.int64))
            yield pa.RecordBatch.from_pylist([{"name": name, "first": int(nodes[0]), "nodes": len(nodes), "edges": len(dst), "total": float(w.sum())}])

    dealt = rows.repartitionByRange(parts, "src")
    made = (dealt if merge else dealt.sortWithinPartitions("src")).mapInArrow(put, "name string, first long, nodes long, edges long, total double").collect()
    made.sort(key=lambda r: r["first"])
    count = sum(r["edges"] for r in made)
    return Mapped(root, tuple(r["name"] for r in made), sum(r["nodes"] for r in made), count, max(1, int(sum(r["total"] for r in made) / max(1, count))))


def least(table: pa.Table) -> pa.Table:
    """Edges sorted by their ends, each once with its least weight."""
    src, dst, w = table["src"].to_numpy(), table["dst"].to_numpy(), table["w"].fill_null(FAR).to_numpy()
    order = np.lexsort((w, dst, src))
    src, dst, w = src[order], dst[order], w[order]
    new = np.append(True, (src[1:] != src[:-1]) | (dst[1:] != dst[:-1]))
    return pa.table({"src": src[new], "dst": dst[new], "w": pa.array(w[new], mask=w[new] == FAR)})


def of(edges: DataFrame, symmetric: bool) -> Mapped | None:
    """The arrays of a frame of edges, written once for each frame."""
    about = vars(edges)
    if "_mapped" not in about:
        about["_mapped"] = write(edges, symmetric)
    return about["_mapped"]


class View:
    """The arrays of a graph in one process. Nodes are numbered by rising id."""

    def __init__(self, m: Mapped):
        self.mean = m.mean
        load = lambda name, field: np.load(f"{m.root}/{name}.{field}.npy", mmap_mode="r" if field != "nodes" else None)
        each = [load(p, "nodes") for p in m.parts]
        self.ids = np.concatenate(each) if each else np.empty(0, np.int64)
        self.ends = np.cumsum([len(x) for x in each], dtype=np.int64)
        self.parts = [tuple(load(p, f) for f in FIELDS[1:]) for p in m.parts]
        self.dense = len(self.ids) > 0 and int(self.ids[-1]) - int(self.ids[0]) + 1 == len(self.ids)

    def at(self, ids: np.ndarray) -> np.ndarray:
        """Numbers of node ids, -1 for those that are not in the graph."""
        if not len(self.ids):
            return np.full(len(ids), -1, np.int64)
        if self.dense:
            n = ids - self.ids[0]
            return np.where((n >= 0) & (n < len(self.ids)), n, -1)
        n = np.minimum(np.searchsorted(self.ids, ids), len(self.ids) - 1)
        return np.where(self.ids[n] == ids, n, -1)

    def out(self, front: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(index into ``front``, number of the node it leads to, weight) of all edges that leave ``front`` (rising numbers)."""
        found, cuts = [], np.append(0, np.searchsorted(front, self.ends))
        for p, (ptr, dst, w) in enumerate(self.parts):
            a, b = cuts[p], cuts[p + 1]
            if a == b:
                continue
            own = front[a:b] - (self.ends[p - 1] if p else 0)
            start = ptr[own]
            size = ptr[own + 1] - start
            pos = np.arange(size.sum()) + np.repeat(start - np.append(0, np.cumsum(size)[:-1]), size)
            found.append((np.repeat(np.arange(a, b), size), dst[pos], w[pos]))
        if not found:
            return (np.empty(0, np.int64),) * 3
        index, to, w = (np.concatenate(x) for x in zip(*found, strict=True))
        return index, self.at(to), w

    def lower(self, dist: np.ndarray, front: np.ndarray, limit: int = FAR, goals: np.ndarray | None = None, extra: np.ndarray | None = None, left: list | None = None) -> bool:
        """Lower ``dist`` from the nodes ``front`` until all within ``limit`` are exact; whether the limit cut anything off.

        With ``goals`` the search ends at the nearest of them; the nodes it has labelled but not gone on from are added to ``left``. ``extra`` is added to
        a node's distance before it is held against the limit; nodes where it is FAR are left out, which counts as no cut.
        """
        slot = np.empty(len(dist), np.int32)

        def once(x: np.ndarray) -> np.ndarray:
            at = np.arange(len(x), dtype=np.int32)
            slot[x] = at
            return np.sort(x[slot[x] == at])

        waiting, cut = once(front), False
        step = 4 * self.mean
        tau = int(dist[waiting].min()) + step if len(waiting) else 0
        while len(waiting):
            near = dist[waiting] <= tau
            due, waiting = waiting[near], [waiting[~near]]
            while len(due):
                index, to, w = self.out(due)
                made = dist[due][index] + w
                better = made < dist[to]
                to, made = to[better], made[better]
                more = extra[to] if extra is not None else np.zeros(1, np.int64)
                over = made + more > limit
                if over.any():
                    cut = cut or bool((over & (more < FAR)).any())
                    to, made = to[~over], made[~over]
                np.minimum.at(dist, to, made)
                to = once(to)
                near = dist[to] <= tau
                due = to[near]
                waiting.append(to[~near])
            waiting = once(np.concatenate(waiting))
            waiting = waiting[dist[waiting] > tau]
            if goals is not None and len(goals) and (best := int(dist[goals].min())) <= tau:
                if left is not None:
                    left.append(waiting)
                return cut or best < FAR
            if len(waiting):
                tau = max(tau + step, int(dist[waiting].min()))
        return cut


_OPEN: dict[Mapped, View] = {}


def view(m: Mapped) -> View:
    """The arrays, opened once in each Python worker."""
    if m not in _OPEN:
        if len(_OPEN) > 1:
            _OPEN.clear()
        _OPEN[m] = View(m)
    return _OPEN[m]


CUT = "qid long, src long, dst long, w long, cap long, best long, more boolean"


class Cuts:
    """Subgraphs of one query, from ``starts`` to ``dest``. What a search has found is kept for the next cut if it is of at most KEPT edges."""

    def __init__(self, ahead: View, back: View, starts: np.ndarray, dest: np.ndarray):
        self.ahead, self.back = ahead, back
        s, t = ahead.at(starts), ahead.at(dest)
        self.alone = np.intersect1d(starts[s < 0], dest[t < 0])  # a start without edges that is a target, too
        self.s, self.t = s[s >= 0], t[t >= 0]
        self.best: int | None = None
        self.over, self.searched, self.found = 0, -1, None

    def nearest(self, df: np.ndarray) -> int:
        return min([0] * len(self.alone) + [int(df[self.t].min())] * (len(self.t) > 0), default=FAR)

    def search(self, cap: int, df: np.ndarray | None = None, front: np.ndarray | None = None) -> tuple:
        """(nodes, walk over each, (src, dst, w), walk over each, best, more): nodes and edges on walks within the cap, with the length of the shortest. ``df`` and ``front`` are of a search to go on with."""
        if cap == self.searched and self.found is not None:
            return self.found
        self.found = None
        n, more = len(self.ahead.ids), False
        if df is None:
            df, front = np.full(n, FAR, np.int64), self.s
            df[front] = 0
        more |= self.ahead.lower(df, front, cap)
        far = (df > cap) & (df < FAR)
        more |= bool(far.any())
        df[far] = FAR
        dt = np.full(n, FAR, np.int64)
        met = self.t[df[self.t] <= cap]
        dt[met] = 0
        more |= self.back.lower(dt, met, cap, extra=df)
        inside = np.flatnonzero((df < FAR) & (dt < FAR))
        index, to, w = self.ahead.out(inside)
        live = dt[to] < FAR  # a walk over an edge into a node that no target within the cap can be reached from is no walk
        index, to, w = index[live], to[live], w[live]
        ids, walk = self.ahead.ids, df[inside][index] + w + dt[to]
        found = ids[inside], df[inside] + dt[inside], (ids[inside[index]], ids[to], w), walk, self.nearest(df), more
        if len(walk) <= KEPT:
            self.searched, self.found = cap, found
        return found

    def within(self, cap: int | None, ask: int | None) -> tuple[np.ndarray, list, int, int | None, bool]:
        """(nodes, [src, dst, w], cap, best, more): all nodes and edges that lie on walks from ``starts`` to ``dest`` within the cap.

        With ``ask`` the cap is lowered to the walk of the edge that comes after so many, by the length of the shortest walk over each. Without a cap the search widens until it has that many.
        """
        given, df, left = cap, None, []
        if given is None:
            if self.best is None:
                df = np.full(len(self.ahead.ids), FAR, np.int64)
                df[self.s] = 0
                self.ahead.lower(df, self.s, goals=self.t, left=left)
                self.best = self.nearest(df)
                self.over = max(1, self.best // NARROW)
            if self.best >= FAR:
                return self.alone, [np.empty(0, np.int64)] * 3, 1, None, False
            cap = min(FAR, self.best + self.over)
        while True:
            # a cap below that of the last search needs no other one
            seen = self.searched if self.found is not None and cap < self.searched else cap
            nodes, through, edges, walk, best, more = self.search(seen, df, left[0]) if left else self.search(seen)
            df, left = None, []
            more |= bool((walk > cap).any())
            enough = ask is not None and int((walk <= cap).sum()) > ask
            if given is not None or enough or not more or cap >= FAR:
                break
            self.over *= 4
            cap = min(FAR, cap + self.over)
        if enough:
            # each edge off the shortest ways stands for one more walk: as many as are wanted bound the cap
            lower = max(1, int(np.partition(walk, ask)[ask]))
            cap, more = min(cap, lower), more or lower < cap
        kept = walk <= cap
        more |= bool((~kept).any())
        return np.concatenate([nodes[through <= cap], self.alone]), [x[kept] for x in edges], cap, best if best <= cap else None, more


def first_ask(k: int) -> int:
    """Edges that a first cut asks for."""
    return 4 * k + 16


def between(ahead: Mapped, back: Mapped, asked: DataFrame, tasks: int) -> DataFrame:
    """The subgraph of each query: asked (qid, k, starts, dest, cap[, ask]), with a null cap for one that is chosen here, for about ``ask`` edges.

    Rows of CUT: the edges within the cap; its nodes, with null ``dst``; and one row with null ``src`` that has the cap, the distance of
    the nearest target and whether a larger cap may hold more. Distances come from both ends, so the subgraph has what routes within the cap use and no more.
    """
    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for p in frame.itertuples(index=False):
                a = view(ahead)
                b = view(back)
                cap, ask = (None if x is None else int(x) for x in (p.cap, p.ask))
                if cap is None and ask is None:
                    ask = first_ask(int(p.k))
                nodes, (src, dst, w), cap, best, more = Cuts(a, b, np.asarray(p.starts, np.int64), np.asarray(p.dest, np.int64)).within(cap, ask)
                none = pd.array([pd.NA], dtype="Int64")
                fill = lambda n: none.repeat(n)
                yield pd.DataFrame({"qid": int(p.qid), "src": none, "dst": none, "w": none, "cap": pd.array([cap], dtype="Int64"), "best": pd.array([best], dtype="Int64"), "more": [more]})
                if len(nodes):
                    yield pd.DataFrame({"qid": int(p.qid), "src": pd.array(nodes, dtype="Int64"), "dst": fill(len(nodes)), "w": fill(len(nodes)), "cap": fill(len(nodes)), "best": fill(len(nodes)), "more": False})
                if len(src):
                    yield pd.DataFrame({"qid": int(p.qid), "src": pd.array(src, dtype="Int64"), "dst": pd.array(dst, dtype="Int64"), "w": pd.array(w, dtype="Int64"), "cap": fill(len(src)), "best": fill(len(src)), "more": False})

    ask = F.col("ask") if "ask" in asked.columns else F.lit(None)
    return asked.select("qid", "k", "starts", "dest", F.col("cap").cast("string").alias("cap"), ask.cast("string").alias("ask")).repartition(tasks).mapInPandas(run, CUT)


def farthest(m: Mapped, start: int, count: int) -> list[int]:
    """Nodes by farthest-point choice as ``landmarks.pick`` makes it, in the calling task."""
    a = view(m)
    top = lambda d: int(np.argmax(np.where(d < FAR, d, -1)))  # noqa: E731  the least id of the farthest

    def search(dist: np.ndarray, node: int) -> np.ndarray:
        dist[node] = 0
        a.lower(dist, np.array([node]))
        return dist

    empty = lambda: np.full(len(a.ids), FAR, np.int64)
    chosen = [top(search(empty(), int(a.at(np.array([start]))[0])))]
    nearest = search(empty(), chosen[0])
    while len(chosen) < count:
        following = top(nearest)
        if nearest[following] <= 0:
            break
        chosen.append(following)
        search(nearest, following)
    return [int(a.ids[i]) for i in chosen]


def choose(spark: SparkSession, m: Mapped, start: int, count: int) -> DataFrame:
    """(pos, node): landmarks of a graph, chosen in one task."""
    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for _ in range(len(frame)):
                found = farthest(m, start, count)
                yield pd.DataFrame({"pos": range(len(found)), "node": found}).astype({"pos": "int32", "node": "int64"})

    return spark.range(1, numPartitions=1).mapInPandas(run, "pos int, node long")


def vectors(m: Mapped, chosen: DataFrame, count: int) -> DataFrame:
    """(node, d): distances from the nodes ``chosen`` (pos, node), one search a task; null where unreachable."""
    spark = chosen.sparkSession

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.to_pylist():
                a = view(m)
                dist, at = np.full(len(a.ids), FAR, np.int64), a.at(np.array([r["node"]]))
                at = at[at >= 0]
                dist[at] = 0
                a.lower(dist, at)
                name = f"{m.root}/{uuid.uuid4().hex}.dist.npy"
                np.save(name, np.where(dist < FAR, dist, -1))
                yield pa.RecordBatch.from_pylist([{"pos": r["pos"], "name": name}])

    made = chosen.select(F.col("pos").cast("long").alias("pos"), "node").repartitionByRange(max(1, count), "pos").mapInArrow(search, "pos long, name string").collect()
    files = [r["name"] for r in sorted(made, key=lambda r: r["pos"])]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for p in b.column("id").to_pylist():
                a = view(m)
                lo, hi = (int(a.ends[p - 1]) if p else 0), int(a.ends[p])
                for i in range(lo, hi, 20_000):
                    j = min(hi, i + 20_000)
                    flat = np.stack([np.load(f, mmap_mode="r")[i:j] for f in files], axis=1).ravel() if files else np.empty(0, np.int64)
                    ends = pa.array(np.arange(j - i + 1, dtype=np.int32) * len(files))
                    yield pa.RecordBatch.from_arrays([pa.array(a.ids[i:j]), pa.ListArray.from_arrays(ends, pa.array(flat, mask=flat < 0))], names=["node", "d"])

    return spark.range(len(m.parts), numPartitions=max(1, len(m.parts))).mapInArrow(rows, "node long, d array<long>")


def reached(a: View, sources: np.ndarray, out: tuple[np.ndarray, np.ndarray, np.ndarray], limit: int = FAR) -> np.ndarray:
    """Distances within ``limit`` from some nodes (rows) to all nodes, FAR for the others. ``out``: (ptr, dst, w) as numbers. The searches share their rounds."""
    ptr, dst, w = out
    n = len(a.ids)
    dist, fresh = np.full(len(sources) * n, FAR, np.int64), np.zeros(len(sources) * n, bool)
    front = np.arange(len(sources)) * n + sources
    dist[front] = 0
    while len(front):
        for i in range(0, len(front), FRONT):
            at = front[i : i + FRONT]
            node = at % n
            size = ptr[node + 1] - ptr[node]
            pos = np.arange(size.sum()) + np.repeat(ptr[node] - np.append(0, np.cumsum(size)[:-1]), size)
            to, made = np.repeat(at - node, size) + dst[pos], np.repeat(dist[at], size) + w[pos]
            better = (made < dist[to]) & (made <= limit)
            to, made = to[better], made[better]
            np.minimum.at(dist, to, made)
            fresh[to] = True
        front = np.flatnonzero(fresh)
        fresh[front] = False
    return dist.reshape(len(sources), n)


def joined_pairs(out: tuple[np.ndarray, np.ndarray, np.ndarray]) -> int:
    """Number of ordered pairs of nodes with a way between them, a node and itself included, where edges go both ways."""
    ptr, dst, _ = out
    src, part = np.repeat(np.arange(len(ptr) - 1), np.diff(ptr)), np.arange(len(ptr) - 1)
    while (part[src] != part[dst]).any():
        np.minimum.at(part, part[src], part[dst])  # a node's part is a node of it with a smaller number, or itself
        while (part[part] != part).any():
            part = part[part]
    return int((np.bincount(part) ** 2).sum()) if len(part) else 0


def pairs_within(spark: SparkSession, m: Mapped, limit: int, symmetric: bool) -> DataFrame:
    """(pairs, within): of all ordered pairs of nodes with a way between them, how many there are and how many are at most ``limit`` apart.

    A task searches from a few nodes at a time and passes on two numbers for them, so no pair leaves it. Where edges go both ways the pairs
    follow from the sizes of the connected parts, and searches stop at the limit.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, out = None, None
        for b in batches:
            for p in b.column(0).to_pylist():
                if a is None:
                    a = view(m)
                    index, to, w = a.out(np.arange(len(a.ids)))
                    out = np.append(0, np.cumsum(np.bincount(index, minlength=len(a.ids)))), to, w
                dist = reached(a, np.arange(p * AT_ONCE, min((p + 1) * AT_ONCE, len(a.ids))), out, limit if symmetric else FAR)
                pairs = (0 if p else joined_pairs(out)) if symmetric else int((dist < FAR).sum())
                yield pa.RecordBatch.from_pylist([{"pairs": pairs, "within": int((dist <= min(limit, FAR - 1)).sum())}])

    blocks = -(-m.nodes // AT_ONCE)
    counted = spark.range(0, blocks, 1, max(1, min(blocks, 8 * spark.sparkContext.defaultParallelism))).mapInArrow(run, "pairs long, within long")
    return counted.agg(F.sum("pairs").alias("pairs"), F.sum("within").alias("within"))
