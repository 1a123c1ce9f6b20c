"""Sequential solvers on one small subgraph: every method of the engine, with its counters.

This is what a grouped task runs after the DataFrame stages have cut the
graph down to what a query can need (see ``solver``). Each solver keeps a
heap of slices. A slice is a prefix of nodes and the next nodes that are
banned after it; it stands for all loop-free routes that start so. Routes are
totally ordered by (length, hops, nodes), so all methods return the same rows.

Reverse solvers search from the targets to the source on the reversed edges;
their prefixes are route endings. Labels keep nodes in route order, so the
canonical order is the same on both sides.
"""

from __future__ import annotations

import heapq
import math
from collections import Counter
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

INF = math.inf
Adjacency = dict[int, list[tuple[int, int]]]


@dataclass
class Problem:
    """One query on one graph. ``lm``: landmark vectors by node (None entries unreachable)."""

    out: Adjacency
    into: Adjacency
    starts: list[int]
    dest: frozenset[int]
    k: int
    lm: dict[int, list] | None = None
    complete_upto: float = INF  # routes up to this length lie in the subgraph


@dataclass(frozen=True)
class Slice:
    prefix: tuple[int, ...]
    banned: frozenset[int]
    closed: bool
    length: int  # of the prefix


@dataclass
class Run:
    problem: Problem
    back: bool
    est: Callable[[int], float]
    inside: Callable[[int], bool] | None = None  # nodes a search may enter
    growing: Callable[[], bool] = lambda: False  # whether more nodes may come inside later
    count: Counter = field(default_factory=Counter)

    @property
    def graph(self) -> Adjacency:
        return self.problem.into if self.back else self.problem.out

    @property
    def first(self) -> Iterable[int]:
        return self.problem.dest if self.back else self.problem.starts

    @property
    def goals(self):
        return self._goals

    def __post_init__(self):
        self._goals = frozenset(self.problem.starts) if self.back else self.problem.dest

    def ordered(self, nodes: tuple[int, ...]) -> tuple[int, ...]:
        return nodes[::-1] if self.back else nodes

    def onward(self, s: Slice) -> Iterable[tuple[int, int]]:
        """Admissible next nodes of the slice's tail with their weights."""
        steps = self.graph.get(s.prefix[-1], ()) if s.prefix else ((x, 0) for x in self.first)
        return ((v, w) for v, w in steps if v not in s.banned and v not in s.prefix)


def divide(s: Slice, nodes: tuple[int, ...], weights: Callable[[int, int], int]) -> list[Slice]:
    """Cut a slice by its best route (nodes in search order): the route is dropped, the rest is parted."""
    out, at, length = [], len(s.prefix), s.length
    for j in range(at, len(nodes)):
        ban = frozenset([nodes[j]]) | (s.banned if j == at else frozenset())
        out.append(Slice(nodes[:j], ban, s.closed if j == at else False, length))
        length += weights(nodes[j - 1], nodes[j]) if j else 0
    out.append(Slice(nodes, s.banned if at == len(nodes) else frozenset(), True, length))
    return out


def search(run: Run, s: Slice, tau: float = INF, complete: Callable | None = None) -> tuple[tuple | None, bool]:
    """((length, hops, route) or None, whether the threshold cut anything off).

    ``complete(node, path)`` may offer a loop-free completion (length, hops, route) early.
    """
    run.count["searches"] += 1
    goals, graph, est = run.goals, run.graph, run.est
    best, cut, seen = None, False, {}
    heap: list[tuple] = []
    fixed = frozenset(s.prefix)

    def push(dist: int, nodes: tuple[int, ...]) -> None:
        nonlocal cut
        node = nodes[-1]
        if run.inside is not None and not run.inside(node):
            cut = cut or run.growing()
            return
        f = dist + est(node)
        if f == INF:
            return
        if f > tau:
            cut = True
            return
        if best is not None and f > best[0]:
            return
        label = (dist, len(nodes), run.ordered(nodes))
        old = seen.get(node)
        if old is None or label < old:
            seen[node] = label
            heapq.heappush(heap, (f, *label, nodes))

    def reach(dist: int, nodes: tuple[int, ...]) -> None:
        nonlocal best
        found = (dist, len(nodes) - 1, run.ordered(nodes))
        if dist <= tau and (best is None or found < best):
            best = found

    if s.prefix and s.prefix[-1] in goals and not s.closed:
        reach(s.length, s.prefix)
    if best is None:
        for v, w in run.onward(s):
            push(s.length + w, (*s.prefix, v))
    while heap and (best is None or heap[0][0] <= best[0]):
        _, dist, hops, route, nodes = heapq.heappop(heap)
        node = nodes[-1]
        if seen[node] != (dist, hops, route):
            continue
        run.count["nodes"] += 1
        if node in goals:
            reach(dist, nodes)
            continue
        if complete is not None and (done := complete(dist, nodes)) is not None and (best is None or done < best):
            best = done
        for v, w in graph.get(node, ()):
            run.count["edges"] += 1
            if v not in fixed and v not in nodes:
                push(dist + w, (*nodes, v))
    return best, cut


def tree(adjacency: Adjacency, seeds: Iterable[int], count: Counter | None = None) -> dict[int, tuple[int, int, tuple[int, ...]]]:
    """Canonical (dist, hops, route from node to seed) of all nodes that reach a seed; adjacency is reversed.

    ``count`` receives the settled nodes and the edges looked at, as the searches' counters do.
    """
    count = Counter() if count is None else count
    best: dict[int, tuple] = {}
    heap = [(0, 0, (t,)) for t in seeds]
    heapq.heapify(heap)
    while heap:
        dist, hops, path = heapq.heappop(heap)
        if path[0] in best:
            continue
        best[path[0]] = (dist, hops, path)
        count["nodes"] += 1
        for v, w in adjacency.get(path[0], ()):
            count["edges"] += 1
            if v not in best:
                heapq.heappush(heap, (dist + w, hops + 1, (v, *path)))
    return best


def landmark_floors(p: Problem) -> tuple[Callable, Callable]:
    """(floor to the target set, floor from the start set), 0 without landmarks."""
    if not p.lm:
        return (lambda v: 0), (lambda v: 0)
    width = range(len(next(iter(p.lm.values()))))
    vector = lambda v: p.lm.get(v)
    ends = [x for t in p.dest if (x := vector(t)) is not None]
    begins = [vector(s) for s in p.starts]
    low = [min((d[i] for d in ends if d[i] is not None), default=None) if len(ends) == len(p.dest) else None for i in width]
    high = [max(d[i] for d in begins) if all(d is not None and d[i] is not None for d in begins) and begins else None for i in width]

    def floor(upper: list, lower: list) -> float:
        return max((a - b for a, b in zip(upper, lower, strict=True) if a is not None and b is not None), default=0)

    memo_to, memo_from = {}, {}

    def to_set(v: int) -> float:
        if v not in memo_to:
            d = vector(v)
            memo_to[v] = max(0, floor(low, d)) if d is not None else 0
        return memo_to[v]

    def from_set(v: int) -> float:
        if v not in memo_from:
            d = vector(v)
            memo_from[v] = max(0, floor(d, high)) if d is not None else 0
        return memo_from[v]

    return to_set, from_set


def exact_set_floor(p: Problem) -> Callable:
    """The literal set floor: min over targets of max over landmarks."""
    def est(v: int) -> float:
        d = p.lm.get(v) if p.lm else None
        if d is None:
            return 0
        return min((max([0, *(a - b for a, b in zip(p.lm[t], d, strict=True) if a is not None and b is not None)]) for t in p.dest if t in p.lm), default=0)

    return est


def one_hop(run: Run, s: Slice) -> float:
    """Floor of a slice from its tail's admissible neighbours; INF if it has none (the slice is empty)."""
    run.count["floors"] += 1
    if s.prefix and s.prefix[-1] in run.goals and not s.closed:
        return s.length
    return min((s.length + w + run.est(v) for v, w in run.onward(s)), default=INF)


def naive(run: Run, s: Slice) -> float:
    run.count["floors"] += 1
    return s.length + (run.est(s.prefix[-1]) if s.prefix else min(map(run.est, run.first), default=INF)) if not s.closed else s.length


def _weight(run: Run) -> Callable[[int, int], int]:
    look: dict[tuple[int, int], int] = {}

    def weight(a: int, b: int) -> int:
        if (a, b) not in look:
            for v, w in run.graph.get(a, ()):
                look[a, v] = w
        return look[a, b]

    return weight


def roots(run: Run) -> Slice:
    """The slice of all routes. A single source is its prefix; a set of first nodes is chosen by the first division."""
    first = list(run.first)
    return Slice((first[0],), frozenset(), False, 0) if len(first) == 1 and not run.back else Slice((), frozenset(), False, 0)


def deviate(p: Problem, test: str | None = None) -> tuple[list, Counter]:
    """Baselines: the candidate of every slice is computed as soon as the slice exists.

    ``test``: None searches blindly; ``one_shot`` and ``iterative`` first build the
    full tree to the targets and try its routes as completions.
    """
    count: Counter = Counter()
    full = tree(p.into, p.dest, count) if test else {}
    run = Run(p, False, (lambda v: full[v][0] if v in full else INF) if test else (lambda v: 0), count=count)
    run.count["tree"] = len(full)
    weight = _weight(run)

    def finish(dist: int, nodes: tuple[int, ...]) -> tuple | None:
        end = full.get(nodes[-1])
        if end is None or not set(nodes[:-1]).isdisjoint(end[2]):
            return None
        return dist + end[0], len(nodes) - 1 + end[1], (*nodes, *end[2][1:])

    def candidate(s: Slice) -> tuple | None:
        if test == "one_shot" and not (s.prefix and s.prefix[-1] in p.dest and not s.closed):
            ways = [(s.length + w + full[v][0], len(s.prefix) + full[v][1], (*s.prefix, *full[v][2])) for v, w in run.onward(s) if v in full]
            if not ways:
                return None
            least = min(ways)
            if len(set(least[2])) == len(least[2]):
                run.count["tree_hits"] += 1
                return least
        return search(run, s, complete=finish if test == "iterative" else None)[0]

    heap, routes = [], []

    def admit(s: Slice) -> None:
        found = candidate(s)
        if found is not None:
            heapq.heappush(heap, (found, len(s.prefix), sorted(s.banned), s.closed, s))

    admit(roots(run))
    while heap and len(routes) < p.k:
        found, *_, s = heapq.heappop(heap)
        routes.append(found)
        for child in divide(s, found[2], weight):
            admit(child)
    return routes, run.count


def best_first(run: Run, floor: Callable[[Run, Slice], float], alpha: float | None = None, before: Callable[[float], None] | None = None, fallback: Callable | None = None, first: Callable[[], tuple | None] | None = None) -> tuple[list, Counter]:
    """The slice queue. Without ``alpha`` a popped slice is searched in full; with it, up to a growing threshold.

    ``before(tau)`` runs when a threshold is chosen (tree growth). ``fallback(slice)``
    may give an empty-looking slice a floor because its candidates are not all known yet.
    ``first()`` gives the best route where a tree has found it already; otherwise it is searched.
    """
    p, weight = run.problem, _weight(run)
    routes: list = []
    heap: list[tuple] = []
    turn = 0

    def put(key: float, found: tuple | None, s: Slice) -> None:
        nonlocal turn
        turn += 1
        run.count["queued"] += 1
        # a found route comes before an open slice only if the floor is larger: open ties may hide an earlier route
        heapq.heappush(heap, (key, found is not None, found or (), turn, s))
        run.count["peak"] = max(run.count["peak"], len(heap))

    root = roots(run)
    if alpha is not None:
        found = first() if first else search(run, root)[0]
        if found is None:
            return [], run.count
        put(found[0], found, root)
    else:
        put(max(0, floor(run, root)), None, root)
    while heap and len(routes) < p.k:
        key, done, found, _, s = heapq.heappop(heap)
        if key == INF:
            break
        if done:
            routes.append(found)
            run.count["last_length"] = found[0]
            for child in divide(s, run.ordered(found[2]), weight):
                low = floor(run, child)
                if low == INF and fallback is not None and fallback(child):
                    low = found[0]
                if low < INF:
                    put(max(low, found[0]), None, child)
            continue
        if alpha is None:
            hit, _ = search(run, s)
            if hit is not None:
                put(max(key, hit[0]), hit, s)
            continue
        base = max(key, heap[0][0]) if heap else INF
        tau = max(math.ceil(alpha * base), base + 1) if alpha * base < INF else INF
        if before:
            before(tau)
        run.count["tau_steps"] += 1
        hit, cut = search(run, s, tau)
        run.count["probes_hit" if hit else "probes_miss"] += 1
        run.count["last_tau"] = max(run.count["last_tau"], min(int(tau), 1 << 62)) if tau < INF else run.count["last_tau"]
        if hit is not None:
            put(max(key, hit[0]), hit, s)
        elif cut and tau < INF:
            put(tau + 1, None, s)
    return routes, run.count


def floor_first(p: Problem, floor: str = "onehop", set_floor: str = "fast") -> tuple[list, Counter]:
    to_set = {"fast": landmark_floors(p)[0], "exact": exact_set_floor(p)}[set_floor]
    run = Run(p, False, (lambda v: 0) if floor == "zero" else to_set)
    by = {"onehop": one_hop, "naive": naive, "zero": lambda r, s: 0}[floor]
    return best_first(run, by)


def escalate(p: Problem, alpha: float = 1.1) -> tuple[list, Counter]:
    return best_first(Run(p, False, landmark_floors(p)[0]), one_hop, alpha)


def back_tree(p: Problem, count: Counter | None = None) -> tuple[dict[int, int], tuple | None]:
    """(distances, first route): exact distances to the targets of the nodes that a guided search from the targets settles no later than the source, and the route it finds.

    Labels are settled by (key, distance, hops, route), so the route is the canonical one.
    """
    count = Counter() if count is None else count
    lb = landmark_floors(p)[1]
    known: dict[int, tuple] = {}
    heap, stop, first = [(lb(t), 0, 0, (t,)) for t in p.dest], INF, None
    heapq.heapify(heap)
    best = {t: 0 for t in p.dest}
    goals = set(p.starts)
    while heap and heap[0][0] <= stop:
        _, d, hops, route = heapq.heappop(heap)
        v = route[0]
        if v in known and known[v] <= d:
            continue
        known[v] = d
        count["nodes"] += 1
        if v in goals:
            stop = min(stop, d)
            first = min((d, hops, route), first or (d, hops, route))
        for u, w in p.into.get(v, ()):
            count["edges"] += 1
            if d + w <= best.get(u, INF) and u not in route:
                best[u] = d + w
                heapq.heappush(heap, (d + w + lb(u), d + w, hops + 1, (u, *route)))
    return {v: d for v, d in known.items() if d + lb(v) <= stop}, first


def escalate_back(p: Problem, alpha: float = 1.1) -> tuple[list, Counter]:
    count: Counter = Counter()
    to_set, (known, first) = landmark_floors(p)[0], back_tree(p, count)
    run = Run(p, False, lambda v: known[v] if v in known else to_set(v), count=count)
    run.count["tree"] = len(known)
    return best_first(run, one_hop, alpha, first=lambda: first)


class ForeTree:
    """Forward tree that grows with the threshold; ``dist`` holds settled nodes, ``reached`` the targets among them."""

    def __init__(self, p: Problem, to_set: Callable[[int], float], count: Counter | None = None):
        self.p, self.to_set = p, to_set
        self.count = Counter() if count is None else count
        self.dist: dict[int, int] = {}
        self.best = {s: 0 for s in p.starts}
        self.heap = [(to_set(s), 0, 0, (s,)) for s in p.starts]
        heapq.heapify(self.heap)
        self.reached: set[int] = set()

    def _settle(self, limit: float, ways: bool) -> Iterable[tuple[float, int, int, tuple]]:
        """Settle nodes by key up to ``limit``; with ``ways`` labels carry whole routes, otherwise their last node."""
        while self.heap and self.heap[0][0] <= limit:
            key, d, hops, route = heapq.heappop(self.heap)
            v = route[-1]
            if v in self.dist and self.dist[v] <= d:
                continue
            self.dist[v] = d
            self.count["nodes"] += 1
            if v in self.p.dest:
                self.reached.add(v)
            for u, w in self.p.out.get(v, ()):
                self.count["edges"] += 1
                old = self.best.get(u, INF)
                if d + w < old or (ways and d + w == old and u not in route):
                    self.best[u] = d + w
                    heapq.heappush(self.heap, (d + w + self.to_set(u), d + w, hops + 1, (*route, u) if ways else (u,)))
            yield key, d, hops, route

    def first(self) -> tuple | None:
        """Settle all nodes whose key is at most the nearest target's; the canonical best route."""
        limit, found = INF, None
        for key, d, hops, route in self._settle(INF, True):
            if key > limit:
                break
            if route[-1] in self.p.dest:
                limit = min(limit, key)
                found = min((d, hops, route), found or (d, hops, route))
            if not self.heap or self.heap[0][0] > limit:
                break
        return found

    def grow(self, tau: float) -> None:
        """Settle all nodes whose key is at most tau."""
        for _ in self._settle(tau, False):
            pass


def escalate_fore(p: Problem, alpha: float = 1.1, landmarks: bool = True, inside: bool = True) -> tuple[list, Counter]:
    """Threshold escalation on the reverse graph inside a growing forward tree; ``inside=False`` lets searches leave the tree (ablation)."""
    to_set, from_set = landmark_floors(p) if landmarks else ((lambda v: 0), (lambda v: 0))
    count: Counter = Counter()
    grown = ForeTree(p, to_set, count)
    within = {"inside": lambda v: v in grown.dist, "growing": lambda: bool(grown.heap)} if inside else {}
    run = Run(p, True, lambda v: grown.dist[v] if v in grown.dist else from_set(v), count=count, **within)

    def floor(r: Run, s: Slice) -> float:
        if s.prefix:
            return one_hop(r, s)
        r.count["floors"] += 1
        return min((grown.dist[t] for t in grown.reached if t not in s.banned), default=INF)

    def unknown(s: Slice) -> bool:
        return not s.prefix and len(grown.reached) < len(p.dest)

    routes, count = best_first(run, floor, alpha, grown.grow, unknown, grown.first)
    count["tree"], count["targets_inside"] = len(grown.dist), len(grown.reached)
    return routes, count


METHODS: dict[str, Callable[..., tuple[list, Counter]]] = {
    "deviate": lambda p, alpha: deviate(p),
    "deviate_tree_one_shot": lambda p, alpha: deviate(p, "one_shot"),
    "deviate_tree_iterative": lambda p, alpha: deviate(p, "iterative"),
    "floor_first": lambda p, alpha: floor_first(p),
    "floor_first_naive": lambda p, alpha: floor_first(p, "naive"),
    "floor_first_zero": lambda p, alpha: floor_first(p, "zero"),
    "floor_first_exact": lambda p, alpha: floor_first(p, set_floor="exact"),
    "escalate": lambda p, alpha: escalate(p, alpha),
    "escalate_back": lambda p, alpha: escalate_back(p, alpha),
    "escalate_fore": lambda p, alpha: escalate_fore(p, alpha),
    "escalate_fore_nl": lambda p, alpha: escalate_fore(p, alpha, landmarks=False),
    "escalate_fore_outside": lambda p, alpha: escalate_fore(p, alpha, inside=False),
}
COUNTERS = ("searches", "probes_hit", "probes_miss", "floors", "nodes", "edges", "queued", "peak", "tree", "targets_inside", "tau_steps", "last_tau", "micros")


def adjacency(src: Iterable[int], dst: Iterable[int], w: Iterable[int]) -> tuple[Adjacency, Adjacency]:
    out: Adjacency = {}
    into: Adjacency = {}
    for a, b, c in zip(src, dst, w, strict=True):
        out.setdefault(a, []).append((b, c))
        into.setdefault(b, []).append((a, c))
    return out, into


def brute_force(p: Problem) -> list:
    """All loop-free routes in canonical order (tests on small graphs)."""
    found, todo = [], [(0, (s,)) for s in p.starts]
    while todo:
        length, path = todo.pop()
        if path[-1] in p.dest:
            found.append((length, len(path) - 1, path))
        todo += [(length + w, (*path, v)) for v, w in p.out.get(path[-1], ()) if v not in path]
    return sorted(found)[: p.k]
