"""Relational operators around the methods, as SQL that Spark and DuckDB read alike.

Tables stand in braces; each text is one query over whole tables.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgesieve.hashing import rank_sql
from edgesieve.operators import metrics
from edgesieve.plans.sql import edges
from edgesieve.runtime import read_table
from edgesieve.sources import graphs
from edgesieve.streaming.incremental import interval_pairs

#: Sums of quantities are whole numbers, prices are cents.
Q = "CAST(round(l_quantity) AS BIGINT)"
C = "CAST(round(l_extendedprice * 100) AS BIGINT)"

SQL = {
    "scan_part_supplier_edges": f"SELECT l_partkey AS part, l_suppkey AS supp, {Q} AS qty FROM {{lineitem}} WHERE l_quantity >= 40 AND l_returnflag = 'R'",
    "canonical_edges": "SELECT DISTINCT least(l_partkey, l_suppkey + 1000000) AS src, greatest(l_partkey, l_suppkey + 1000000) AS dst FROM {lineitem} WHERE l_partkey IS NOT NULL AND l_suppkey IS NOT NULL",
    "filter_weight_band": f"SELECT l_orderkey, l_partkey, l_suppkey, {C} AS cents FROM {{lineitem}} WHERE {C} BETWEEN 1000000 AND 2000000 AND l_returnflag IN ('A', 'N') AND l_linestatus LIKE 'O%'",
    "edges_with_nation": f"SELECT n_name, count(*) AS m, CAST(sum({Q}) AS BIGINT) AS qty FROM {{lineitem}} JOIN {{supplier}} ON l_suppkey = s_suppkey JOIN {{nation}} ON s_nationkey = n_nationkey GROUP BY n_name",
    "orders_lineitem_merge": f"SELECT /*+ MERGE(o) */ o_orderpriority, count(*) AS n, CAST(sum({C}) AS BIGINT) AS cents FROM {{lineitem}} JOIN {{orders}} o ON l_orderkey = o_orderkey GROUP BY o_orderpriority",
    "join_shuffle_hash": "SELECT /*+ SHUFFLE_HASH(c) */ c_mktsegment, count(*) AS n FROM {orders} JOIN {customer} c ON o_custkey = c_custkey GROUP BY c_mktsegment",
    "unordered_customers": "SELECT c_custkey FROM {customer} LEFT ANTI JOIN {orders} ON c_custkey = o_custkey",
    "ordered_customers": "SELECT c_custkey FROM {customer} LEFT SEMI JOIN {orders} ON c_custkey = o_custkey",
    "degree_both_sides": "SELECT coalesce(p.k, s.k) AS k, coalesce(p.n, 0) AS as_part, coalesce(s.n, 0) AS as_supplier FROM (SELECT l_partkey AS k, count(*) AS n FROM {lineitem} GROUP BY l_partkey) p FULL JOIN (SELECT l_suppkey AS k, count(*) AS n FROM {lineitem} GROUP BY l_suppkey) s ON p.k = s.k",
    "degree_distribution": "SELECT degree, count(*) AS vertices FROM (SELECT l_partkey, count(DISTINCT l_suppkey) AS degree FROM {lineitem} GROUP BY l_partkey) t GROUP BY degree",
    "weighted_degree": f"SELECT l_suppkey, CAST(sum({C}) AS BIGINT) AS cents, count(*) AS m FROM {{lineitem}} GROUP BY l_suppkey",
    "distinct_endpoints": "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers, count(*) FILTER (WHERE l_quantity > 25) AS heavy FROM {lineitem}",
    "trade_rollup": f"SELECT l_returnflag, l_linestatus, CAST(sum({Q}) AS BIGINT) AS qty FROM {{lineitem}} GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "trade_cube": f"SELECT l_returnflag, l_linestatus, CAST(sum({Q}) AS BIGINT) AS qty FROM {{lineitem}} GROUP BY CUBE (l_returnflag, l_linestatus)",
    "trade_grouping_sets": f"SELECT l_returnflag, l_linestatus, CAST(sum({Q}) AS BIGINT) AS qty FROM {{lineitem}} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
    "lightest_edge_per_vertex": f"SELECT v, min_by(l_suppkey, tie) AS u, min(cents) AS cents FROM (SELECT l_partkey AS v, l_suppkey, {C} AS cents, {C} * 1000000 + l_suppkey AS tie FROM {{lineitem}}) t GROUP BY v",
    "topk_edges_per_vertex": f"SELECT v, u, cents, k FROM (SELECT v, u, cents, CAST(row_number() OVER (PARTITION BY v ORDER BY cents DESC, u) AS BIGINT) AS k FROM (SELECT l_suppkey AS v, l_partkey AS u, CAST(sum({C}) AS BIGINT) AS cents FROM {{lineitem}} GROUP BY l_suppkey, l_partkey) e) t WHERE k <= 3",
    "weight_ntile": "SELECT s_nationkey, s_suppkey, CAST(rank() OVER w AS BIGINT) AS r, CAST(dense_rank() OVER w AS BIGINT) AS d, CAST(ntile(4) OVER w AS BIGINT) AS quarter, round(percent_rank() OVER w, 6) AS share_below, round(cume_dist() OVER w, 6) AS share_up_to FROM {supplier} WINDOW w AS (PARTITION BY s_nationkey ORDER BY CAST(round(s_acctbal * 100) AS BIGINT), s_suppkey)",
    "local_minimum_edges": f"SELECT src, dst FROM (SELECT src, dst, r, min(r) OVER (PARTITION BY src) AS at_src, min(r) OVER (PARTITION BY dst) AS at_dst FROM (SELECT DISTINCT l_orderkey AS src, l_suppkey AS dst, {rank_sql('l_orderkey', 'l_suppkey', 0)} AS r FROM {{lineitem}}) e) t WHERE r = at_src AND r = at_dst",
    "range_frame_7d": "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW) AS in_a_week FROM (SELECT o_orderkey, o_custkey, datediff(CAST(o_orderdate AS DATE), DATE '1970-01-01') AS day FROM {orders}) o",
    "running_edge_count": "SELECT o_orderkey, o_custkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS so_far, coalesce(lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey), -1) AS before, coalesce(lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey), -1) AS after FROM {orders}",
    "asof_previous_event": "SELECT event_id, coalesce(last_value(foreign_before) IGNORE NULLS OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), -1) AS latest_of_another FROM (SELECT event_id, event_type, ts, CASE WHEN lag(user_id) OVER w <> user_id THEN lag(event_id) OVER w END AS foreign_before FROM {events} WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id)) t",
    "heaviest_edges_topk": f"SELECT l_partkey, l_suppkey, CAST(sum({C}) AS BIGINT) AS cents FROM {{lineitem}} GROUP BY l_partkey, l_suppkey ORDER BY cents DESC, l_partkey, l_suppkey LIMIT 50",
    "common_pairs": "SELECT l_partkey AS k FROM {lineitem} INTERSECT SELECT l_suppkey FROM {lineitem}",
    "keys_not_suppliers": "SELECT l_partkey AS k FROM {lineitem} EXCEPT SELECT l_suppkey FROM {lineitem}",
    "edge_union": "SELECT n_nationkey AS k FROM {nation} UNION SELECT r_regionkey FROM {region} UNION SELECT s_nationkey FROM {supplier}",
    "orders_by_month_density": "SELECT CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS STRING) AS month, count(*) AS m, count(DISTINCT o_custkey) AS n FROM {orders} GROUP BY 1",
    "weight_class_histogram": f"SELECT CAST(floor(log2(greatest({Q}, 1) + 0.25)) AS INT) AS class, count(*) AS n FROM {{lineitem}} GROUP BY 1",
    "degree_buckets": "SELECT CAST(floor(log2(degree + 0.5)) AS INT) AS bucket, count(*) AS vertices, CAST(sum(degree) AS BIGINT) AS volume FROM (SELECT l_partkey, count(*) AS degree FROM {lineitem} GROUP BY l_partkey) t GROUP BY 1",
    "page_hosts": "SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host, count(*) AS pages FROM {pages} GROUP BY 1",
    "turn_chain_gaps": "SELECT conv_id, turn, coalesce(turn - lag(turn) OVER (PARTITION BY conv_id ORDER BY turn), -1) AS gap FROM {conversations}",
    "region_sizes": "SELECT r_name, count(n_nationkey) AS nations FROM {region} LEFT JOIN {nation} ON r_regionkey = n_regionkey GROUP BY r_name",
    "recursive_reachability": "WITH RECURSIVE r(conv_id, turn, hops) AS (SELECT conv_id, turn, 0 FROM {conversations} WHERE turn = 0 UNION ALL SELECT r.conv_id, c.turn, r.hops + 1 FROM r JOIN {conversations} c ON r.conv_id = c.conv_id AND c.turn = r.turn + 1) SELECT conv_id, max(hops) AS hops, count(*) AS reached FROM r GROUP BY conv_id",
    "events_json_key": "SELECT get_json_object(props, '$.k') AS k, count(*) AS n, count(DISTINCT user_id) AS users FROM {events} GROUP BY 1",
    "quality_by_language": "SELECT lang, count(*) AS n, CAST(sum(CASE WHEN quality = 1 THEN 1 ELSE 0 END) AS BIGINT) AS good FROM {documents} d JOIN {labels} l ON d.doc_id = l.doc_id GROUP BY lang",
}
#: What DuckDB spells differently.
DIALECT = [
    (r"/\*\+.*?\*/ ", ""),
    ("LEFT ANTI JOIN", "ANTI JOIN"),
    ("LEFT SEMI JOIN", "SEMI JOIN"),
    (r"last_value\((\w+)\) IGNORE NULLS", r"last_value(\1 IGNORE NULLS)"),
    (r"datediff\((CAST\(\w+ AS DATE\)), (DATE '1970-01-01')\)", r"date_diff('day', \2, \1)"),
    (r"get_json_object\(", "json_extract_string("),
]


def _bitmap(spark: SparkSession, d: str) -> DataFrame:
    """Distinct order keys as bitmaps of 32,768 places: what a set of matched vertices takes."""
    keys = read_table(spark, d, "lineitem").select("l_orderkey")
    maps = keys.groupBy(F.bitmap_bucket_number("l_orderkey").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("l_orderkey")).alias("map"))
    return maps.select("bucket", F.bitmap_count("map").alias("vertices"))


def _matrix(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "lineitem").select("l_linestatus", "l_returnflag", F.round("l_quantity").cast("long").alias("q"))
    return rows.groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.sum("q")).select("l_linestatus", *[F.coalesce(F.col(x), F.lit(0)).alias(x.lower()) for x in "ANR"])


def _endpoints(spark: SparkSession, d: str) -> DataFrame:
    rows = read_table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").unpivot("l_orderkey", ["l_partkey", "l_suppkey"], "role", "id")
    return rows.groupBy("role").agg(F.count(F.lit(1)).alias("ends"), F.count_distinct("id").alias("vertices"))


def _triangles(spark: SparkSession, d: str) -> DataFrame:
    return metrics.triangles(graphs.user_cooccurrence(spark, d))


def _pairs(spark: SparkSession, d: str) -> DataFrame:
    e = read_table(spark, d, "events")
    return interval_pairs(e, e).groupBy("event_type").agg(F.count(F.lit(1)).alias("pairs"), F.sum(F.col("a") + F.col("b")).cast("long").alias("ids"))


#: Operators of the DataFrame interface, with their SQL.
FRAMES = {
    "bitmap_matched_vertices": (_bitmap, "SELECT CASE WHEN l_orderkey > 0 THEN (l_orderkey - 1) // 32768 + 1 ELSE 0 END AS bucket, count(DISTINCT l_orderkey) AS vertices FROM lineitem GROUP BY 1"),
    "trade_matrix": (_matrix, f"SELECT l_linestatus, CAST(sum(CASE WHEN l_returnflag = 'A' THEN {Q} ELSE 0 END) AS BIGINT) AS a, CAST(sum(CASE WHEN l_returnflag = 'N' THEN {Q} ELSE 0 END) AS BIGINT) AS n, CAST(sum(CASE WHEN l_returnflag = 'R' THEN {Q} ELSE 0 END) AS BIGINT) AS r FROM lineitem GROUP BY l_linestatus"),
    "edge_endpoints": (_endpoints, "SELECT role, count(*) AS ends, count(DISTINCT id) AS vertices FROM (UNPIVOT (SELECT l_partkey, l_suppkey FROM lineitem) ON l_partkey, l_suppkey INTO NAME role VALUE id) GROUP BY role"),
    "triangle_count": (_triangles, f"WITH e AS MATERIALIZED ({edges('user_cooccurrence')}) SELECT count(*) AS triangles FROM e x JOIN e y ON x.dst = y.src JOIN e z ON z.src = x.src AND z.dst = y.dst"),
    "stream_pair_join": (_pairs, "SELECT p.event_type, count(*) AS pairs, CAST(sum(p.event_id + q.event_id) AS BIGINT) AS ids FROM events p JOIN events q ON p.event_type = q.event_type AND p.user_id <> q.user_id AND epoch_us(q.ts) > epoch_us(p.ts) AND epoch_us(q.ts) - epoch_us(p.ts) <= 300000000 GROUP BY 1"),
}


def _tables(text: str) -> list[str]:
    return sorted(set(re.findall(r"\{(\w+)\}", text)))


def _run(text: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(text, **{t: read_table(spark, sf_dir, t) for t in _tables(text)})

    return query


def queries() -> dict:
    return {name: _run(text) for name, text in SQL.items()} | {name: query for name, (query, _) in FRAMES.items()}


def oracle_sql() -> dict[str, str]:
    out = {}
    for name, text in SQL.items():
        text = re.sub(r"\{(\w+)\}", r"\1", text)
        for a, b in DIALECT:
            text = re.sub(a, b, text)
        out[name] = text
    return out | {name: text for name, (_, text) in FRAMES.items()}
