"""SQL for DuckDB: the graphs from their base tables, and what the methods must return."""

from __future__ import annotations

from edgesieve.hashing import RANK_LIMIT, rank_sql

GRAPHS = {
    "part_supplier": "SELECT l_partkey * 4 + 1 AS a, l_suppkey * 4 + 2 AS b, CAST(round(l_quantity) AS BIGINT) AS x FROM lineitem",
    "customer_supplier": "SELECT o_custkey * 4 AS a, l_suppkey * 4 + 2 AS b, CAST(round(l_extendedprice * 100) AS BIGINT) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "customer_part": "SELECT o_custkey * 4 AS a, l_partkey * 4 + 1 AS b, CAST(round(l_quantity) AS BIGINT) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "part_copurchase": "SELECT p.l_partkey * 4 + 1 AS a, q.l_partkey * 4 + 1 AS b, 1 AS x FROM lineitem p JOIN lineitem q ON p.l_orderkey = q.l_orderkey AND p.l_partkey < q.l_partkey",
    "supplier_coorder": "SELECT p.l_suppkey * 4 + 2 AS a, q.l_suppkey * 4 + 2 AS b, CAST(round(p.l_quantity + q.l_quantity) AS BIGINT) AS x FROM lineitem p JOIN lineitem q ON p.l_orderkey = q.l_orderkey AND p.l_suppkey < q.l_suppkey",
    "nation_trade": "SELECT CAST(c_nationkey AS BIGINT) AS a, CAST(s_nationkey AS BIGINT) AS b, CAST(round(l_quantity) AS BIGINT) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey",
    "user_cooccurrence": "SELECT p.user_id AS a, q.user_id AS b, 1 AS x FROM events p JOIN events q ON p.event_type = q.event_type AND p.user_id < q.user_id AND abs(epoch_us(p.ts) - epoch_us(q.ts)) < 600000000",
    "turn_chain": "SELECT p.conv_id * 1000 + p.turn AS a, q.conv_id * 1000 + q.turn AS b, 1 AS x FROM conversations p JOIN conversations q ON p.conv_id = q.conv_id AND q.turn = p.turn + 1",
    "region_nation": "SELECT n_nationkey + 100 AS a, CAST(n_regionkey AS BIGINT) AS b, 1 AS x FROM nation",
    "page_links": "SELECT page_id * 2 AS a, CAST(('0x' || substr(md5(path), 1, 12)) AS BIGINT) * 2 + 1 AS b, 1 AS x FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"(/[^\"]*)\"', 1)) AS path FROM pages)",
    "document_benchmark": "SELECT doc_id * 4 AS a, item_id * 4 + 1 AS b, 1 AS x FROM (SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(ws) - 3), lambda i: list_slice(ws, i, i + 4))) AS g FROM (SELECT doc_id, list_filter(regexp_split_to_array(text, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM documents)) JOIN (SELECT DISTINCT item_id, unnest(list_transform(range(1, len(ws) - 3), lambda i: list_slice(ws, i, i + 4))) AS g FROM (SELECT item_id, list_filter(regexp_split_to_array(text, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM benchmark)) USING (g)",
}
UNWEIGHTED = ("turn_chain", "region_nation")


def edges(name: str) -> str:
    if name == "vector_pairs":
        quant = "SELECT vec_id, list_transform(embedding, lambda x: CAST(round(CAST(x AS DOUBLE) * 10000) AS BIGINT)) AS q FROM embeddings"
        return f"SELECT a.vec_id AS src, b.vec_id AS dst, CAST(list_sum(list_transform(list_zip(a.q, b.q), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS BIGINT) AS w FROM ({quant}) a JOIN ({quant}) b ON a.vec_id < b.vec_id"
    if name in UNWEIGHTED:
        return f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst, CAST(1 AS BIGINT) AS w FROM ({GRAPHS[name]}) WHERE a <> b"
    return f"SELECT least(a, b) AS src, greatest(a, b) AS dst, CAST(sum(x) AS BIGINT) AS w FROM ({GRAPHS[name]}) WHERE a <> b GROUP BY ALL"


def greedy(name: str, order: str | None = None, seed: int = 0) -> str:
    return greedy_of(edges(name), order, seed)


def greedy_of(graph: str, order: str | None = None, seed: int = 0) -> str:
    """Edges first at both ends, round by round: the greedy matching of the edges that ``graph`` selects, in the order given."""
    order = order or f"row_number() OVER (ORDER BY {rank_sql('src', 'dst', seed)}, src, dst)"
    return f"""
WITH RECURSIVE e AS MATERIALIZED (SELECT src, dst, w, {order} AS r FROM ({graph})),
step AS (
  SELECT 0 AS turn, src, dst, r, false AS hit FROM e
  UNION ALL
  SELECT turn + 1, src, dst, r, r = lo AND r = hi FROM (
    SELECT s.turn, s.src, s.dst, s.r, least(a.m, b.m) AS lo, greatest(a.m, b.m) AS hi FROM
      (SELECT x.* FROM step x WHERE NOT x.hit
         AND x.src NOT IN (SELECT src FROM step WHERE hit) AND x.src NOT IN (SELECT dst FROM step WHERE hit)
         AND x.dst NOT IN (SELECT src FROM step WHERE hit) AND x.dst NOT IN (SELECT dst FROM step WHERE hit)) s
      JOIN (SELECT v, min(r) AS m FROM (SELECT src AS v, r FROM step x WHERE NOT hit AND x.src NOT IN (SELECT src FROM step WHERE hit) AND x.src NOT IN (SELECT dst FROM step WHERE hit) AND x.dst NOT IN (SELECT src FROM step WHERE hit) AND x.dst NOT IN (SELECT dst FROM step WHERE hit)
             UNION ALL SELECT dst, r FROM step x WHERE NOT hit AND x.src NOT IN (SELECT src FROM step WHERE hit) AND x.src NOT IN (SELECT dst FROM step WHERE hit) AND x.dst NOT IN (SELECT src FROM step WHERE hit) AND x.dst NOT IN (SELECT dst FROM step WHERE hit)) GROUP BY v) a ON a.v = s.src
      JOIN (SELECT v, min(r) AS m FROM (SELECT src AS v, r FROM step x WHERE NOT hit AND x.src NOT IN (SELECT src FROM step WHERE hit) AND x.src NOT IN (SELECT dst FROM step WHERE hit) AND x.dst NOT IN (SELECT src FROM step WHERE hit) AND x.dst NOT IN (SELECT dst FROM step WHERE hit)
             UNION ALL SELECT dst, r FROM step x WHERE NOT hit AND x.src NOT IN (SELECT src FROM step WHERE hit) AND x.src NOT IN (SELECT dst FROM step WHERE hit) AND x.dst NOT IN (SELECT src FROM step WHERE hit) AND x.dst NOT IN (SELECT dst FROM step WHERE hit)) GROUP BY v) b ON b.v = s.dst))
SELECT e.src, e.dst, e.w FROM step JOIN e USING (src, dst) WHERE hit"""


#: What tells the vertices of several graphs apart: group * APART + id.
APART = 1 << 40


def greedy_by(graph: str, group: str, seed: int = 0) -> str:
    """(src, dst, w, g): the greedy matching in rank order of each group of edges by itself."""
    apart = f"SELECT src + g * {APART} AS src, dst + g * {APART} AS dst, w FROM (SELECT *, CAST({group} AS BIGINT) AS g FROM ({graph}))"
    order = f"row_number() OVER (ORDER BY {rank_sql(f'(src % {APART})', f'(dst % {APART})', seed)}, src, dst)"
    return f"SELECT src % {APART} AS src, dst % {APART} AS dst, w, src // {APART} AS g FROM ({greedy_of(apart, order)})"


def classed(name: str) -> str:
    """The edges with the doubling class of their weight; the lightest are of class 1."""
    return f"SELECT src, dst, w, 1 + len(list_filter(range(1, 60), lambda i: least * (1::HUGEINT << i) < w)) AS c FROM (SELECT *, min(w) OVER () AS least FROM ({edges(name)}))"


#: The order of classes from heavy to light, by rank inside.
BY_CLASS = f"row_number() OVER (ORDER BY c DESC, {rank_sql('src', 'dst', 0)}, src, dst)"


def weighted(name: str) -> str:
    """The classes' greedy matchings, combined from heavy to light."""
    return greedy_of(f"SELECT src, dst, w, g AS c FROM ({greedy_by(classed(name), 'c')})", BY_CLASS)


def sampled(name: str, p: float) -> str:
    return greedy_of(f"SELECT * FROM ({edges(name)}) WHERE {rank_sql('src', 'dst', 0)} <= {int(p * RANK_LIMIT)}")


def _ends(graph: str) -> str:
    return f"SELECT src AS id FROM {graph} UNION ALL SELECT dst FROM {graph}"


def matching_certificate(name: str, found: str) -> str:
    """The facts of a matching, counted over the base tables."""
    return f"""
WITH e AS MATERIALIZED ({edges(name)}), f AS MATERIALIZED (SELECT src, dst FROM ({found})), used AS MATERIALIZED (SELECT id, count(*) AS k FROM ({_ends('f')}) GROUP BY id)
SELECT (SELECT count(*) FROM e) AS m, (SELECT count(DISTINCT id) FROM ({_ends('e')})) AS n, (SELECT count(*) FROM used WHERE k > 1) AS used_twice,
  (SELECT count(*) FROM e WHERE src NOT IN (SELECT id FROM used) AND dst NOT IN (SELECT id FROM used)) AS free_edges, (SELECT count(*) FROM f ANTI JOIN e USING (src, dst)) AS foreign_edges"""


def vertex_cover_certificate(name: str) -> str:
    return f"""
WITH e AS MATERIALIZED ({edges(name)}), f AS MATERIALIZED (SELECT src, dst FROM ({greedy(name)})), used AS MATERIALIZED ({_ends('f')})
SELECT (SELECT count(*) FROM e) AS m, (SELECT count(*) FROM used) AS cover_size, (SELECT count(*) FROM e WHERE src NOT IN (SELECT id FROM used) AND dst NOT IN (SELECT id FROM used)) AS untouched_edges"""


def edge_cover_certificate(name: str, found: str) -> str:
    return f"""
WITH e AS MATERIALIZED ({edges(name)}), f AS MATERIALIZED (SELECT src, dst FROM ({found})), used AS MATERIALIZED (SELECT DISTINCT id FROM ({_ends('f')})), v AS MATERIALIZED (SELECT DISTINCT id FROM ({_ends('e')}))
SELECT (SELECT count(*) FROM f) AS cover_edges, (SELECT count(*) FROM v) AS n, (SELECT count(*) FROM v ANTI JOIN used USING (id)) AS uncovered_vertices"""


def forest_certificate(name: str) -> str:
    return f"""
WITH c AS MATERIALIZED ({components(name)}), f AS MATERIALIZED ({prim(name)}), x AS (SELECT (SELECT count(*) FROM f) AS forest_edges, (SELECT count(*) FROM c) AS n, (SELECT count(DISTINCT component) FROM c) AS components)
SELECT forest_edges, n, components, forest_edges - (n - components) AS cycle_edges, (SELECT count(*) FROM c WHERE id NOT IN (SELECT id FROM ({_ends('f')}))) AS split_vertices FROM x"""


def partitioned(name: str, parts: int) -> str:
    return greedy_of(greedy_by(edges(name), f"{rank_sql('src', 'dst', 11)} % {parts}"))


def exact_cut(name: str) -> str:
    return exact_cut_of(edges(name))


def exact_cut_of(graph: str) -> str:
    """The value of a minimum cut, by phases of maximum adjacency order: a row of the recursion for each vertex picked.

    ``a`` holds the capacities, ``weight`` what joins each vertex to those picked,
    ``outside`` those not picked yet, ``c`` their number. The last vertex of a
    phase is a cut of the phase and merges into the one before it.
    """
    return f"""
WITH RECURSIVE e AS MATERIALIZED ({graph}),
v AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY id) AS i FROM (SELECT src AS id FROM e UNION SELECT dst FROM e)),
arcs AS (SELECT x.i AS i, y.i AS j, w FROM e JOIN v x ON src = x.id JOIN v y ON dst = y.id),
arc AS MATERIALIZED (SELECT i, j, w FROM arcs UNION ALL SELECT j, i, w FROM arcs),
line AS (SELECT x.i, list(coalesce(w, 0) ORDER BY y.i) AS r FROM v x CROSS JOIN v y LEFT JOIN arc ON arc.i = x.i AND arc.j = y.i GROUP BY x.i),
phase AS (
  SELECT a, n, a[1] AS weight, list_transform(range(1, n + 1), lambda i: i > 1) AS outside, list_transform(range(1, n + 1), lambda i: true) AS alive, 1::BIGINT AS last, n - 1 AS c, n AS k, CAST(NULL AS BIGINT) AS best
  FROM (SELECT list(r ORDER BY i) AS a, count(*) AS n FROM line)
  UNION ALL
  SELECT b, n, CASE WHEN done THEN b[1] ELSE list_transform(weight, lambda x, i: x + a[p][i]) END, CASE WHEN done THEN list_transform(alive, lambda x, i: x AND i > 1 AND i <> p) ELSE list_transform(outside, lambda x, i: x AND i <> p) END,
    CASE WHEN done THEN list_transform(alive, lambda x, i: x AND i <> p) ELSE alive END, CASE WHEN done THEN 1 ELSE p END, CASE WHEN done THEN k - 2 ELSE c - 1 END, CASE WHEN done THEN k - 1 ELSE k END, CASE WHEN done THEN least(coalesce(best, weight[p]), weight[p]) ELSE best END
  FROM (SELECT *, CASE WHEN done THEN list_transform(a, lambda row, i: CASE WHEN i = p THEN list_transform(row, lambda x: 0::BIGINT) WHEN i = last THEN list_transform(row, lambda x, j: CASE WHEN j IN (p, last) THEN 0 ELSE x + a[p][j] END) ELSE list_transform(row, lambda x, j: CASE WHEN j = p THEN 0 WHEN j = last THEN x + row[p] ELSE x END) END) ELSE a END AS b
    FROM (SELECT *, c = 1 AS done, list_position(list_transform(weight, lambda x, i: CASE WHEN outside[i] THEN x ELSE -1 END), list_max(list_transform(weight, lambda x, i: CASE WHEN outside[i] THEN x ELSE -1 END)))::BIGINT AS p FROM phase WHERE c >= 1)))
SELECT min(best)::BIGINT AS value FROM phase"""


def plan(n: int | str, m: int | str, eta: int, eps: float = 0.05) -> str:
    """The planner's rows by recursion and arithmetic of its own; ``n`` and ``m`` are numbers or queries of one."""
    return f"""
WITH RECURSIVE given AS MATERIALIZED (SELECT {n}::DOUBLE AS n, {m}::DOUBLE AS m, {eta}::DOUBLE AS eta),
forest AS (SELECT 0 AS k, m AS live FROM given UNION ALL SELECT k + 1, ceil(2 * live / eta) * (n - 1) FROM forest, given WHERE live > eta AND ceil(2 * live / eta) * (n - 1) < live),
match AS (SELECT 0 AS k, m AS live FROM given UNION ALL SELECT k + 1, floor(20 * n * live / eta) FROM match, given WHERE live > eta AND floor(20 * n * live / eta) < live),
ended AS (SELECT 'f' AS kind, CASE WHEN min(live) <= max(eta) THEN max(k) ELSE -1 END AS passes FROM forest, given UNION ALL SELECT 'm', CASE WHEN min(live) <= max(eta) THEN max(k) ELSE -1 END FROM match, given),
named AS (SELECT * FROM (VALUES ('forest', 'f', 1, 1), ('components', 'f', 1, 1), ('matching', 'm', 3, 1), ('vertex_cover', 'm', 3, 1), ('weighted_matching', 'm', 3, 2), ('edge_cover', 'm', 3, 2)) t(problem, kind, each, after)),
shape AS (SELECT *, ln(m) / ln(n) - 1 AS c, greatest(0, least(1, ln(eta) / ln(n) - 1)) AS eps FROM given),
cut AS (SELECT *, CASE WHEN eps > 0 THEN ceil((1 + c) / greatest(eps, 1e-9)) ELSE -1 END AS levels, 1 - eps / 2 AS d1, (1 + eps) / 2 AS d3 FROM shape),
rows AS (
  SELECT problem, passes, CASE WHEN passes >= 0 THEN each * passes + after ELSE -1 END AS rounds, ceil(2 * m / eta) AS parts, passes >= 0 AS one_task_finish,
    CASE WHEN problem = 'weighted_matching' THEN ceil(greatest(2 * n * pow(log2(n), 2), n)) ELSE eta END AS memory, 1.0::DOUBLE AS success
  FROM named JOIN ended USING (kind), given
  UNION ALL
  SELECT 'minimum_cut', levels, CASE WHEN levels > 0 THEN 2 * levels + 6 ELSE -1 END, ceil(pow(n, d1) * (pow(n, c) + pow(n, c))), pow(n, 2 * d3) <= 2 * eta, ceil(greatest(pow(n, 2 * d3), pow(n, 1), pow(n, 1 + eps))),
    round(1 - pow(1 - least(1, pow(n, 2 * d3 - 2)), ceil(pow(n, d1))), 6) FROM cut)
SELECT problem, n::BIGINT AS n, m::BIGINT AS m, eta::BIGINT AS eta, passes::INT AS passes, rounds::INT AS rounds, parts::BIGINT AS parts, one_task_finish, memory::BIGINT AS memory, success,
  memory <= pow(m, {1 - eps}) AS memory_ok, m <= pow(m, {2 - 2 * eps}) AS total_ok, rounds >= 0 AS rounds_ok FROM rows, given"""


def components(name: str) -> str:
    return f"""
WITH RECURSIVE e AS MATERIALIZED (SELECT src, dst FROM ({edges(name)})),
arcs AS MATERIALIZED (SELECT src AS u, dst AS v FROM e UNION ALL SELECT dst, src FROM e),
reach AS (SELECT DISTINCT u AS id, u AS component FROM arcs
  UNION
  SELECT v, component FROM reach JOIN arcs ON id = u WHERE component < v)
SELECT id, min(component) AS component FROM reach GROUP BY id"""


def prim(name: str, sign: int = 1) -> str:
    return prim_of(edges(name), sign)


def prim_of(graph: str, sign: int = 1) -> str:
    """A tree grown from the smallest vertex, an edge a row; for connected graphs."""
    return f"""
WITH RECURSIVE e AS MATERIALIZED (SELECT src, dst, w * {sign} AS w FROM ({graph})),
tree AS (
  SELECT 0 AS k, [min(src)] AS seen, CAST(NULL AS BIGINT) AS src, CAST(NULL AS BIGINT) AS dst, CAST(NULL AS BIGINT) AS w FROM e
  UNION ALL
  SELECT k + 1, list_append(seen, fresh), s, d, x FROM (
    SELECT t.k, t.seen, e.src AS s, e.dst AS d, e.w AS x, CASE WHEN list_contains(t.seen, e.src) THEN e.dst ELSE e.src END AS fresh
    FROM tree t, e WHERE list_contains(t.seen, e.src) <> list_contains(t.seen, e.dst) ORDER BY x, s, d LIMIT 1))
SELECT src, dst, w * {sign} AS w FROM tree WHERE src IS NOT NULL"""
