"""Sequential methods: the worked example, brute force on random graphs, and the cost claims."""

import heapq
import math
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from kroutes.operators import kernel
from kroutes.sources.graphs import TOY_EDGES, TOY_TARGETS


def both_ways(edges):
    least = {}
    for a, b, w in edges:
        for key in ((a, b), (b, a)):
            least[key] = min(w, least.get(key, math.inf))
    return [(a, b, w) for (a, b), w in least.items()]


def landmark_table(out, nodes, chosen):
    tables = []
    for source in chosen:
        dist, heap = {source: 0}, [(0, source)]
        while heap:
            d, v = heapq.heappop(heap)
            for u, w in out.get(v, ()):
                if d + w < dist.get(u, math.inf):
                    dist[u] = d + w
                    heapq.heappush(heap, (d + w, u))
        tables.append(dist)
    return {v: [t.get(v) for t in tables] for v in nodes}


def toy(k, **options):
    out, into = kernel.adjacency(*zip(*both_ways(TOY_EDGES), strict=True))
    return kernel.Problem(out, into, [1], frozenset(TOY_TARGETS), k, **options)


TOY_ROUTES = [(5, (1, 8, 7)), (6, (1, 3, 6)), (7, (1, 3, 7)), (7, (1, 3, 5, 6)), (8, (1, 3, 4)), (12, (1, 8, 7, 3, 6)), (13, (1, 8, 7, 3, 5, 6)), (14, (1, 8, 7, 3, 4))]


@pytest.mark.parametrize("method", kernel.METHODS)
@pytest.mark.parametrize("k", [1, 3, 8, 9])
def test_toy(method, k):
    routes, _ = kernel.METHODS[method](toy(k), 1.1)
    assert [(r[0], r[2]) for r in routes] == TOY_ROUTES[:k]


def exact_landmarks():
    p = toy(3)
    nodes = sorted(p.out)
    return landmark_table(p.out, nodes, nodes)


def test_search_counts_of_the_example():
    p = toy(3, lm=exact_landmarks())
    assert kernel.floor_first(p)[1]["searches"] == 3
    assert kernel.deviate(p)[1]["searches"] == 9
    assert kernel.floor_first(p, "zero")[1]["searches"] <= kernel.deviate(p)[1]["searches"]


def test_division_of_the_root():
    p = toy(1)
    run = kernel.Run(p, False, lambda v: 0)
    kids = kernel.divide(kernel.roots(run), (1, 8, 7), kernel._weight(run))
    assert [(s.prefix, set(s.banned), s.closed, s.length) for s in kids] == [((1,), {8}, False, 0), ((1, 8), {7}, False, 2), ((1, 8, 7), set(), True, 5)]


@pytest.mark.parametrize(("tau", "found"), [(6, None), (7, 7), (8, 7)])
def test_probe_contract(tau, found):
    run = kernel.Run(toy(1), False, lambda v: 0)
    hit, cut = kernel.search(run, kernel.Slice((1, 3), frozenset([6]), False, 3), tau)
    assert (hit and hit[0]) == found and (found or cut)


def test_reverse_probe_and_forward_tree():
    p = toy(1)
    grown = kernel.ForeTree(p, lambda v: 0)
    grown.grow(7)
    assert grown.reached == {6, 7}
    run = kernel.Run(p, True, lambda v: grown.dist[v], inside=lambda v: v in grown.dist)
    part = kernel.Slice((7,), frozenset([8]), False, 0)
    assert kernel.search(run, part, 6)[0] is None
    assert kernel.search(run, part, 7)[0][2] == (1, 3, 7)
    assert kernel.back_tree(p)[0][3] == 3 and kernel.back_tree(p)[1] == (5, 2, (1, 8, 7))
    assert kernel.ForeTree(p, lambda v: 0).first() == (5, 2, (1, 8, 7))


@st.composite
def problems(draw):
    n = draw(st.integers(2, 7))
    edges = draw(st.dictionaries(st.tuples(st.integers(0, n - 1), st.integers(0, n - 1)).filter(lambda e: e[0] != e[1]), st.integers(0, 9), min_size=1, max_size=22))
    edges = [(a, b, w) for (a, b), w in edges.items()]
    edges = both_ways(edges) if draw(st.booleans()) else edges
    out, into = kernel.adjacency(*zip(*edges, strict=True))
    starts = sorted(draw(st.sets(st.integers(0, n - 1), min_size=1, max_size=2)))
    dest = frozenset(draw(st.sets(st.integers(0, n - 1), min_size=1, max_size=3)))
    lm = landmark_table(out, range(n), draw(st.lists(st.integers(0, n - 1), min_size=1, max_size=3))) if draw(st.booleans()) else None
    return kernel.Problem(out, into, starts, dest, draw(st.sampled_from([1, 2, 5, 60])), lm)


@settings(max_examples=150, deadline=None)
@given(problems(), st.sampled_from([1.05, 1.1, 1.8, 1e9]))
def test_all_methods_equal_brute_force(p, alpha):
    expected = kernel.brute_force(p)
    for method, solve in kernel.METHODS.items():
        assert solve(p, alpha)[0] == expected, method


@settings(max_examples=60, deadline=None)
@given(problems())
def test_floors_and_search_counts(p):
    fast, exact = kernel.landmark_floors(p)[0], kernel.exact_set_floor(p)
    true = kernel.tree(p.into, p.dest)
    for v in {*p.out, *p.into}:
        if v in true and p.lm and all(x is not None for t in p.dest for x in p.lm.get(t, [None])):
            assert fast(v) <= exact(v) <= true[v][0]
    assert kernel.floor_first(p)[1]["searches"] <= kernel.deviate(p)[1]["searches"]
    settled, first = kernel.back_tree(p)
    assert ([first] if first else []) == kernel.brute_force(p)[:1]
    first = kernel.ForeTree(p, fast).first()
    assert ([first] if first else []) == kernel.brute_force(p)[:1]
    assert all(d == true[v][0] for v, d in settled.items())


def grid(n, seed):
    rng = random.Random(seed)
    edges = [(x * n + y, (x + dx) * n + y + dy, rng.randint(1, 100)) for x in range(n) for y in range(n) for dx, dy in ((0, 1), (1, 0)) if x + dx < n and y + dy < n]
    return kernel.adjacency(*zip(*both_ways(edges), strict=True))


def test_proposed_methods_explore_less():
    out, into = grid(14, 3)
    p = kernel.Problem(out, into, [0], frozenset([100, 150, 195]), 10, landmark_table(out, range(196), [0, 13, 182, 195]))
    cost = {m: f(p, 1.1)[1] for m, f in kernel.METHODS.items()}
    assert cost["floor_first"]["searches"] < cost["deviate"]["searches"]
    assert cost["floor_first"]["nodes"] < cost["deviate"]["nodes"]
    assert cost["escalate_fore"]["nodes"] < cost["deviate"]["nodes"]
    assert cost["escalate_back"]["nodes"] <= cost["escalate"]["nodes"]
