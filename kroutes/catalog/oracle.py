"""SQL pieces for DuckDB: derived edges, keyed shortest distances, bounded route enumeration."""

from __future__ import annotations

from kroutes.sources.graphs import TOY_EDGES, TOY_TARGETS


def both_ways(rows: str) -> str:
    """Common table ``e``: both directions, least weight of parallel edges."""
    return f"u AS ({rows}), e AS (SELECT src, dst, min(w) AS w FROM (SELECT src, dst, w FROM u UNION ALL SELECT dst, src, w FROM u) WHERE src <> dst GROUP BY src, dst)"


def one_way(rows: str) -> str:
    return f"u AS ({rows}), e AS (SELECT src, dst, min(w) AS w FROM u WHERE src <> dst GROUP BY src, dst)"


TOY = both_ways("SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, CAST(w AS BIGINT) AS w FROM (VALUES " + ", ".join(map(str, TOY_EDGES)) + ") AS v(src, dst, w)")
TOY_T = "SELECT CAST(node AS BIGINT) AS node FROM (VALUES " + ", ".join(f"({t})" for t in TOY_TARGETS) + ") AS v(node)"


def chain(weight: str = "price") -> str:
    w = "abs(q - p) + 1" if weight == "price" else "date_diff('day', d, x) + 1"
    cents = "CAST(round(o_totalprice * 100) AS BIGINT)"
    part = lambda key: f"SELECT o_orderkey AS src, lead(o_orderkey) OVER o AS dst, {cents} AS p, lead({cents}) OVER o AS q, o_orderdate AS d, lead(o_orderdate) OVER o AS x FROM orders WINDOW o AS (PARTITION BY {key} ORDER BY o_orderdate, o_orderkey)"
    month = "date_trunc('month', o_orderdate)"
    return f"l AS ({part('o_custkey')} UNION ALL {part(month)}), " + both_ways(f"SELECT src, dst, {w} AS w FROM l WHERE dst IS NOT NULL")


def poi(share: int) -> str:
    """Sampled points of interest: ``share`` of 10,000 orders, one at least."""
    return f"SELECT node FROM (SELECT o_orderkey AS node, row_number() OVER (ORDER BY md5('poi:' || o_orderkey), o_orderkey) AS rn, count(*) OVER () AS n FROM orders) WHERE rn <= greatest(1, n * {share} // 10000)"


PARTS = both_ways("SELECT CAST(substr(p_brand, 7) AS BIGINT) AS src, CAST(100 + p_size % 6 AS BIGINT) AS dst, CAST(round(p_retailprice * 100) AS BIGINT) AS w FROM part")
PARTS_T = "SELECT DISTINCT CAST(100 + p_size % 6 AS BIGINT) AS node FROM part WHERE p_size % 6 < 3"
TRADE = both_ways("SELECT l_partkey * 8 AS src, l_suppkey * 8 + 1 AS dst, CAST(round(l_extendedprice * 100 / l_quantity) AS BIGINT) AS w FROM lineitem")
STAR = one_way(
    "SELECT o_custkey * 8 AS src, o_orderkey * 8 + 1 AS dst, CAST(round(o_totalprice * 100) AS BIGINT) AS w FROM orders"
    " UNION ALL SELECT l_orderkey * 8 + 1, l_partkey * 8 + 2, CAST(round(l_extendedprice * 100) AS BIGINT) FROM lineitem"
    " UNION ALL SELECT l_partkey * 8 + 2, l_suppkey * 8 + 3, CAST(round(l_extendedprice * 100 / l_quantity) AS BIGINT) FROM lineitem"
    " UNION ALL SELECT s_suppkey * 8 + 3, CAST(s_nationkey AS BIGINT) * 8 + 4, 1 FROM supplier"
    " UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 8 + 4, CAST(n_regionkey AS BIGINT) * 8 + 5, 1 FROM nation"
)
VECTOR = (
    "x AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),"
    " y AS (SELECT a.vec_id AS src, b.vec_id AS dst, sqrt(list_reduce(list_prepend(CAST(0 AS DOUBLE), list_transform(list_zip(a.v, b.v), lambda z: (z[1] - z[2]) * (z[1] - z[2]))), lambda s, z: s + z)) AS d FROM x a JOIN x b ON a.vec_id <> b.vec_id),"
    " z AS (SELECT *, row_number() OVER (PARTITION BY src ORDER BY d, dst) AS rn FROM y), "
    + both_ways("SELECT src, dst, CAST(round(d * 1e6) AS BIGINT) AS w FROM z WHERE rn <= 4")
)
HANDOFF = one_way("SELECT src, dst, w FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst, epoch_us(lead(ts) OVER (ORDER BY ts, event_id)) // 1000 - epoch_us(ts) // 1000 AS w FROM events) WHERE dst IS NOT NULL")
LINKS = both_ways("SELECT page_id * 8 AS src, CAST('0x' || substr(md5(t), 1, 12) AS BIGINT) * 8 + 1 AS dst, CAST(rn AS BIGINT) AS w FROM (SELECT page_id, unnest(f) AS t, generate_subscripts(f, 1) AS rn FROM (SELECT page_id, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) AS f FROM pages))")
TALK = one_way("SELECT src, dst, w FROM (SELECT conv_id * 1000 + turn AS src, conv_id * 1000 + lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst, CAST(length(coalesce(text, '')) AS BIGINT) AS w FROM conversations) WHERE dst IS NOT NULL")

KEYED = """{name}(node, d) USING KEY (node) AS (
  SELECT node, CAST(0 AS BIGINT) FROM {seeds}
  UNION
  SELECT e.{to}, min({name}.d + e.w) FROM {name} JOIN e ON e.{at} = {name}.node LEFT JOIN recurring.{name} r ON r.node = e.{to}
  WHERE r.d IS NULL OR {name}.d + e.w < r.d GROUP BY e.{to})"""


def to_targets(name: str = "h", seeds: str = "t") -> str:
    """Keyed recursive table of exact distances to the nearest row of ``seeds``."""
    return KEYED.format(name=name, seeds=seeds, at="dst", to="src")


def from_sources(name: str = "f", seeds: str = "s") -> str:
    return KEYED.format(name=name, seeds=seeds, at="src", to="dst")


def routes(edges: str, targets: str, sources: str, k: int, factor: float | None = 1.5, qid: int = 1) -> str:
    """The k best routes by enumerating all loop-free prefixes that can still end within ``factor`` times the distance.

    Complete up to that bound, so exact if k rows result (or the bound is None).
    """
    bound = "9000000000000000000" if factor is None else f"(SELECT CAST(floor(min(h.d) * {factor}) AS BIGINT) FROM h JOIN s ON s.node = h.node)"
    return f"""WITH RECURSIVE {edges}, t AS ({targets}), s AS ({sources}), {to_targets()},
      b AS (SELECT {bound} AS bound),
      p(path, node, len) AS (
        SELECT [s.node], s.node, CAST(0 AS BIGINT) FROM s JOIN h ON h.node = s.node JOIN b ON h.d <= b.bound
        UNION ALL
        SELECT list_append(p.path, e.dst), e.dst, p.len + e.w FROM p JOIN e ON e.src = p.node JOIN h ON h.node = e.dst JOIN b ON p.len + e.w + h.d <= b.bound
        WHERE NOT list_contains(p.path, e.dst)),
      r AS (SELECT row_number() OVER (ORDER BY len, length(path), path) AS rank, * FROM p WHERE node IN (SELECT node FROM t))
      SELECT CAST({qid} AS BIGINT) AS qid, rank, CAST(len AS BIGINT) AS length, length(path) - 1 AS hops, node AS dest, array_to_string(path, '>') AS path_txt
      FROM r WHERE rank <= {k}"""
