"""Queries of the relational operators around the sketches. Text that both engines read alike is written once."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.edges import edge_view
from ..sources.edges import sql as view

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}
EDGE = {k: view(k) for k in ("cust_supp", "nation_part", "part_supp", "user_prop")}


def _frames(spark: SparkSession, sf_dir: str, text: str) -> dict[str, DataFrame]:
    names = set(re.findall(r"\{(\w+)\}", text))
    return {n: edge_view(spark, sf_dir, n) if n in EDGE else spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names}


def both(name: str, text: str, oracle: str | None = None) -> None:
    """A query by SQL text; {name} stands for a table or an edge view. ``oracle`` where DuckDB says it otherwise."""
    QUERIES[name] = lambda spark, d: spark.sql(text, **_frames(spark, d, text))
    ORACLES[name] = re.sub(r"\{(\w+)\}", lambda m: EDGE.get(m[1], m[1]), oracle or text)


both("scan_edges", "SELECT l_partkey AS src, l_suppkey AS dst, l_quantity AS weight FROM {lineitem}")
both("filter_edges", "SELECT src, dst FROM {part_supp} WHERE src BETWEEN 100 AND 199 AND dst IN (1, 2, 3, 5, 8) AND src IS NOT NULL")
both("join_sortmerge", "SELECT o_custkey AS src, l_suppkey AS dst, count(*) AS n FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey GROUP BY o_custkey, l_suppkey")
both("join_semi", "SELECT doc_id, source FROM {documents} WHERE doc_id IN (SELECT doc_id FROM {labels} WHERE toxic = 0)")
both("join_anti", "SELECT d.doc_id, d.source FROM {documents} d WHERE NOT EXISTS (SELECT 1 FROM {labels} l WHERE l.doc_id = d.doc_id)")
both("join_outer", "SELECT coalesce(a.src, b.src) AS src, a.n AS n_a, b.n AS n_b FROM (SELECT src, count(*) AS n FROM {cust_supp} WHERE site = 'AF' GROUP BY src) a FULL OUTER JOIN (SELECT src, count(*) AS n FROM {cust_supp} WHERE site = 'NO' GROUP BY src) b ON a.src = b.src")
both("join_left", "SELECT c_custkey AS src, count(DISTINCT o_orderkey) AS n FROM {customer} LEFT JOIN {orders} ON c_custkey = o_custkey GROUP BY c_custkey")
both("join_theta", "SELECT count(*) AS pairs FROM (SELECT DISTINCT src, dst FROM {nation_part}) a JOIN (SELECT DISTINCT src, dst FROM {nation_part}) b ON a.dst = b.dst AND a.src < b.src")
both("join_range", "SELECT r.lo, count(DISTINCT (e.src, e.dst)) AS range_sum FROM {part_supp} e JOIN (SELECT 0 AS lo, 255 AS hi UNION ALL SELECT 100, 499 UNION ALL SELECT 777, 777) r ON e.src BETWEEN r.lo AND r.hi GROUP BY r.lo")
both("join_cross", "SELECT n.n_nationkey AS src, k.k AS turn FROM {nation} n CROSS JOIN (SELECT 0 AS k UNION ALL SELECT 1 UNION ALL SELECT 2) k")
both("join_interval", "SELECT a.user_id AS src, count(*) AS n FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.user_id")
both("agg_degree", "SELECT src, count(*) AS d FROM (SELECT DISTINCT src, dst FROM {cust_supp}) GROUP BY src")
both("agg_multi_distinct", "SELECT count(DISTINCT src) AS n_src, count(DISTINCT dst) AS n_dst, count(*) AS n FROM {cust_supp}")
_HIER = "(SELECT r_regionkey AS region, n_nationkey AS nation, c_custkey AS cust, o_orderkey FROM {region} JOIN {nation} ON r_regionkey = n_regionkey JOIN {customer} ON n_nationkey = c_nationkey JOIN {orders} ON c_custkey = o_custkey)"
both("agg_rollup_degree", f"SELECT region, nation, count(DISTINCT cust) AS d, count(*) AS n FROM {_HIER} GROUP BY ROLLUP (region, nation)")
both("agg_cube_degree", f"SELECT region, nation, count(DISTINCT cust) AS d FROM {_HIER} GROUP BY CUBE (region, nation)")
both("agg_grouping_sets", f"SELECT region, nation, count(DISTINCT cust) AS d FROM {_HIER} GROUP BY GROUPING SETS ((region), (nation), ())")
both("agg_bits", "SELECT src, bit_or(dst) AS b_or, bit_and(dst) AS b_and, bit_xor(dst) AS b_xor, min(dst) AS lo, max(dst) AS hi FROM {part_supp} GROUP BY src")
both("agg_extremes", "SELECT src, min_by(dst, seq) AS first_dst, max_by(dst, seq) AS last_dst FROM {cust_supp} GROUP BY src", "SELECT src, arg_min(dst, seq) AS first_dst, arg_max(dst, seq) AS last_dst FROM {cust_supp} GROUP BY src")
both("pivot_sites", "SELECT dst, count(CASE WHEN l_returnflag = 'A' THEN 1 END) AS a, count(CASE WHEN l_returnflag = 'N' THEN 1 END) AS n, count(CASE WHEN l_returnflag = 'R' THEN 1 END) AS r FROM (SELECT l_suppkey AS dst, l_returnflag FROM {lineitem}) GROUP BY dst")
_DEG = "(SELECT src, count(DISTINCT dst) AS d FROM {cust_supp} GROUP BY src)"
both("win_rank", f"SELECT src, d, CAST(rank() OVER (ORDER BY d DESC) AS BIGINT) AS rk, CAST(dense_rank() OVER (ORDER BY d DESC) AS BIGINT) AS dr, CAST(row_number() OVER (ORDER BY d DESC, src) AS BIGINT) AS rn FROM {_DEG}")
both("win_cumsum", f"SELECT src, CAST(sum(d) OVER (ORDER BY src) AS BIGINT) AS upto FROM {_DEG}")
both("win_lag", f"SELECT src, d - lag(d) OVER (ORDER BY src) AS step, lead(d, 1, 0) OVER (ORDER BY src) AS next FROM {_DEG}")
both("win_ntile", f"SELECT src, CAST(ntile(10) OVER (ORDER BY d, src) AS BIGINT) AS tile FROM {_DEG}")
both("win_suffix_min", "SELECT seq, dst, min(dst) OVER (PARTITION BY src ORDER BY seq ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING) AS low FROM {user_prop}")
both("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM {events}")
both("topk_degrees", f"SELECT src, d FROM {_DEG} ORDER BY d DESC, src LIMIT 10")
_A, _B = "SELECT src, dst FROM {cust_supp} WHERE site = 'AF'", "SELECT src, dst FROM {cust_supp} WHERE site = 'RF'"
for op in ("union", "intersect", "except"):
    both(f"set_{op}", f"{_A} {op.upper()} {_B}")
    both(f"set_{op}_all", f"{_A} {op.upper()} ALL {_B}")
both("fn_string", "SELECT n_nationkey, lower(n_name) AS low, upper(n_name) AS up, CAST(length(n_name) AS BIGINT) AS n, concat(n_name, '|', n_name) AS twice, substr(n_name, 1, 3) AS head, md5(n_name) AS h, replace(n_name, 'A', 'b') AS r, trim(n_name) AS t FROM {nation}")
both("fn_regexp", "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]+)', 1) AS host FROM {pages}")
both("fn_date", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS mo, datediff(CAST(o_orderdate AS DATE), DATE '1992-01-01') AS day FROM {orders}",
     "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS mo, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS day FROM {orders}")
both("fn_math", "SELECT p_partkey, round(sqrt(p_size), 6) AS s, round(ln(p_size), 6) AS l, round(log2(p_size), 6) AS l2, p_size % 7 AS md, abs(p_size - 25) AS a, round(pow(CAST(p_size AS DOUBLE), 1.5), 4) AS p FROM {part}")
both("fn_bits", "SELECT src, CAST(bit_count(src & (-src)) AS BIGINT) AS one, CAST(bit_count(dst) AS BIGINT) AS ones, src & dst AS both_, src | dst AS either, shiftright(src, 3) AS up FROM {part_supp}", "SELECT src, CAST(bit_count(src & (-src)) AS BIGINT) AS one, CAST(bit_count(dst) AS BIGINT) AS ones, src & dst AS both_, src | dst AS either, src >> 3 AS up FROM {part_supp}")
both("fn_array", "SELECT n_nationkey, array_join(transform(split(n_name, ''), x -> lower(x)), '-') AS j, CAST(size(split(n_name, 'A')) AS BIGINT) AS parts, CAST(aggregate(sequence(1, n_nationkey + 1), 0, (s, x) -> s + x) AS BIGINT) AS tri FROM {nation}",
     "SELECT n_nationkey, array_to_string(list_transform(string_split(n_name, ''), lambda x: lower(x)), '-') AS j, len(string_split(n_name, 'A')) AS parts, list_sum(range(1, n_nationkey + 2))::BIGINT AS tri FROM {nation}")
both("fn_map", "SELECT user_id, map_from_entries(collect_list(struct(event_type, n)))['view'] AS views FROM (SELECT user_id, event_type, count(*) AS n FROM {events} GROUP BY user_id, event_type) GROUP BY user_id",
     "SELECT user_id, max(n) FILTER (event_type = 'view') AS views FROM (SELECT user_id, event_type, count(*) AS n FROM {events} GROUP BY user_id, event_type) GROUP BY user_id")
both("fn_json", "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k, from_json(props, 'k BIGINT').k AS k2 FROM {events}", "SELECT event_id, json_extract(props, '$.k')::BIGINT AS k, json_extract(props, '$.k')::BIGINT AS k2 FROM {events}")
both("batch_tumbling", "SELECT CAST(window.start AS STRING) AS start, count(*) AS n, count(DISTINCT user_id) AS users FROM {events} GROUP BY window(ts, '1 day')", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n, count(DISTINCT user_id) AS users FROM {events} GROUP BY 1")
both("batch_sliding", "SELECT CAST(window.start AS STRING) AS start, count(*) AS n FROM {events} GROUP BY window(ts, '2 days', '1 day')",
     "SELECT strftime(d - INTERVAL 1 DAY * k, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT date_trunc('day', ts) AS d FROM {events}), (VALUES (0), (1)) x(k) GROUP BY 1")
both("batch_session", "SELECT user_id, date_format(s.start, 'yyyy-MM-dd HH:mm:ss') AS start, n FROM (SELECT user_id, session_window(ts, '6 hours') AS s, count(*) AS n FROM {events} GROUP BY user_id, session_window(ts, '6 hours'))",
     """SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
      SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM {events})) GROUP BY user_id, s""")


def _join_broadcast(spark, d):
    """A dimension of a few rows, whose size is checked by Spark's own threshold; the hint is left to it."""
    lines = spark.read.parquet(f"{d}/lineitem.parquet").select("l_suppkey", "l_quantity")
    supp = spark.read.parquet(f"{d}/supplier.parquet").select("s_suppkey", "s_nationkey")
    return lines.join(supp, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"))


QUERIES["join_broadcast"] = _join_broadcast
ORACLES["join_broadcast"] = "SELECT s_nationkey, count(*) AS n, sum(l_quantity) AS qty FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_nationkey"


def _as_of(spark, d):
    """The last order of each customer up to each of its events' days, by one sorted pass over both tables instead of a range join."""
    e = spark.read.parquet(f"{d}/events.parquet").select(F.col("user_id").alias("k"), F.col("event_id"), (F.col("event_id") * 1).alias("at"))
    o = spark.read.parquet(f"{d}/orders.parquet").select(F.col("o_custkey").alias("k"), F.col("o_orderkey").alias("at"))
    rows = e.select("k", "at", "event_id", F.lit(None).cast("long").alias("o")).unionByName(o.select("k", "at", F.lit(None).cast("long").alias("event_id"), F.col("at").alias("o")))
    last = F.last("o", ignorenulls=True).over(Window.partitionBy("k").orderBy("at", F.col("event_id").asc_nulls_first()))
    return rows.withColumn("o_orderkey", last).where("event_id is not null").select("event_id", "o_orderkey")


QUERIES["join_asof"] = _as_of
ORACLES["join_asof"] = "SELECT event_id, max(o_orderkey) AS o_orderkey FROM events LEFT JOIN orders ON user_id = o_custkey AND o_orderkey <= event_id GROUP BY event_id"
