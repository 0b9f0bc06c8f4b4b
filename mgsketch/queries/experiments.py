"""Streams and experiments. Sweeps run over the default settings of ``mgsketch.plans.workloads``; ``experiments.py`` at the top runs them longer, with seeds and to 10 million edges."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import functions as F

from ..functions.hashing import h60_sql
from ..operators import cascade, degrees, exact, moments
from ..operators.counters import BitPattern
from ..plans import metrics, workloads
from ..sources.edges import edge_view
from ..sources.edges import sql as view
from ..streaming import streams
from .core import B10, M_SQL, STEP, bins_sql, cells_sql, grid_sql, median_sql, point_sql, poly_hash_sql, poly_sign_sql, r6, rank_sql, sample_sql

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def add(name, query, oracle=None):
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


UP = view("user_prop")
C8 = BitPattern(8)
add("stream_grid", lambda s, d: streams.run(streams.grid_stream(streams.events_stream(s, d), 2, 16, C8), "complete"), grid_sql(UP, 2, 16, C8))
add("stream_sample", lambda s, d: streams.run(streams.sample_stream(streams.events_stream(s, d), 32), "complete"), f"SELECT place, h, seq, src, dst FROM {bins_sql(UP, 32, 1)}")
add("stream_tumbling", lambda s, d: streams.run(streams.tumbling(streams.events_stream(s, d)), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("start"), "n"),
    f"SELECT strftime(ts, '%Y-%m-%d') AS start, count(*) AS n FROM {UP} GROUP BY 1")
add("stream_sliding", lambda s, d: streams.run(streams.sliding(streams.events_stream(s, d)), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("start"), "n"),
    f"SELECT strftime(d - INTERVAL 1 DAY * k, '%Y-%m-%d') AS start, count(*) AS n FROM (SELECT date_trunc('day', ts) AS d FROM {UP}), (VALUES (0), (1)) x(k) GROUP BY 1")
add("stream_sessions", lambda s, d: streams.run(streams.sessions(streams.events_stream(s, d)), "append").select("src", F.unix_micros("start").alias("start"), "n"),
    f"""SELECT src, epoch_us(min(ts)) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY src ORDER BY ts, seq) AS s FROM (
      SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY src ORDER BY ts, seq) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM {UP})) GROUP BY src, s
    HAVING max(ts) + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 1 DAY FROM {UP})""")
add("stream_rate", lambda s, d: streams.run(streams.grid_stream(streams.rate_edges(s, 20_000), 2, 16, C8), "complete"),
    grid_sql("(SELECT floor(97::DOUBLE / (n % 97 + 1))::BIGINT AS src, n * 7919 % 1009 AS dst FROM range(20000) r(n))", 2, 16, C8))
add("stream_dedup", lambda s, d: streams.run(streams.deduplicated(streams.events_stream(s, d))).select("src", "dst").distinct(), f"SELECT DISTINCT src, dst FROM {UP}")
add("stream_static_join", lambda s, d: streams.run(streams.with_static(streams.events_stream(s, d), s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("src"), F.col("c_nationkey").cast("long").alias("nation"))))
    .groupBy("nation").agg(F.count("*").alias("n")), f"SELECT c_nationkey::BIGINT AS nation, count(*) AS n FROM {UP} LEFT JOIN customer ON src = c_custkey GROUP BY 1")
add("stream_moment", lambda s, d: r6(streams.moment_estimate(streams.run(streams.moment_stream(streams.events_stream(s, d), 32), "update")), "estimate"),
    median_sql(rank_sql(UP, bins_sql(UP, 32, 1), "suffix", 1000), STEP[2], M_SQL(UP)))


def _heavy_stream(s, d):
    out = []
    streams.track_heavy(streams.events_stream(s, d), 0.008, 2, 64, C8, out.append)
    return r6(out[0], "d")


add("stream_heavy_track", _heavy_stream, f"SELECT src, round(d, 6) AS d FROM {point_sql(UP, 2, 64, C8)}, {M_SQL(UP)} WHERE d >= 0.008::DOUBLE * m")

for z in (0.5, 1.5):
    add(f"zipf_edges_{str(z).replace('.', '_')}", lambda s, d, z=z: workloads.zipf_edges(s, d, z).groupBy("src").agg(F.count("*").alias("d")), f"SELECT src, count(*) AS d FROM {workloads.zipf_sql(z)} GROUP BY src")
add("zipf_copies_m2", lambda s, d: exact.moment(workloads.zipf_edges(s, d, 1.0, 3).select("src", "dst"), 2), f"SELECT sum(d * d)::BIGINT AS m2 FROM (SELECT count(*) AS d FROM {workloads.zipf_sql(1.0)} GROUP BY src)")
add("exp_moment_by_skew", lambda s, d: workloads.moment_by_skew(s, d))
add("exp_moment_by_space", lambda s, d: workloads.moment_by_space(s, d))
add("exp_moment_by_size", lambda s, d: workloads.moment_by_size(s, d))
add("exp_degree_by_skew", lambda s, d: workloads.degree_by_skew(s, d))
add("exp_degree_by_space", lambda s, d: workloads.degree_by_space(s, d))
add("exp_degree_by_size", lambda s, d: workloads.degree_by_size(s, d))
HALVES = "(SELECT c_custkey AS k, row_number() OVER (ORDER BY md5(c_custkey::VARCHAR), c_custkey) - 1 AS i, count(*) OVER () // 2 AS h FROM customer)"
for kind, shift in (("fresh", "(x.i + 1) % x.h"), ("repeat", "x.i")):
    first = f"SELECT x.k AS src, y.k AS dst FROM {HALVES} x JOIN {HALVES} y ON x.i < x.h AND y.i >= y.h AND y.i < 2 * y.h AND x.i = y.i - y.h"
    again = first.replace("x.i = y.i - y.h", f"{shift} = y.i - y.h")
    e = f"({first} UNION {again})"
    add(f"lower_bound_{kind}", lambda s, d, kind=kind: exact.moment(workloads.matching(s, d, kind), 2),
        f"SELECT sum(d * d)::BIGINT AS m2 FROM (SELECT src, count(DISTINCT dst) AS d FROM (SELECT src, dst FROM {e} UNION ALL SELECT dst, src FROM {e}) GROUP BY src)")
NP = view("nation_part")
PORT = f"(SELECT src, dst FROM {NP} UNION ALL SELECT m.src, m.dst FROM (SELECT src, dst FROM {NP} ORDER BY src, dst LIMIT 1) m, range(40000))"
add("port_scan_degree", lambda s, d: exact.heavy(workloads.port_scan(s, d), 0.042), f"SELECT src, d FROM (SELECT src, count(DISTINCT dst) AS d FROM {PORT} GROUP BY src) WHERE d >= 0.042 * (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM {PORT}))")
add("port_scan_records", lambda s, d: degrees.heavy_records(workloads.port_scan(s, d), 0.2), f"SELECT src, count(*) AS n FROM {PORT} GROUP BY src HAVING count(*) >= 0.2 * (SELECT count(*) FROM {PORT})")


def _band(s, d):
    e = edge_view(s, d, "nation_part")
    return metrics.band_check(degrees.heavy_batch(e, 0.04, "sample", places=2048), exact.degrees(e), 0.04, 0.02)


add("measure_band", _band,
    f"""WITH t AS (SELECT src, count(DISTINCT dst) AS d FROM {NP} GROUP BY src), f AS (SELECT src FROM ({sample_sql(NP, bins_sql(NP, 2048, 1, '0'))}), {M_SQL(NP)} WHERE d >= round(0.04::DOUBLE * m, 6))
    SELECT count(*) FILTER (d > (0.04 + 0.02) * m AND NOT hit) AS missed, count(*) FILTER (d < (0.04 - 2 * 0.02) * m AND hit) AS false_reports, count(*) FILTER (hit) AS reported
    FROM (SELECT t.d, t.src IN (SELECT src FROM f) AS hit, (SELECT sum(d) FROM t) AS m FROM t)""")
add("measure_variance", lambda s, d: metrics.variance_audit(exact.degrees(edge_view(s, d, "cust_supp"))),
    f"""SELECT sum(d * d)::DOUBLE AS mean, sum(d)::DOUBLE * sum(d * d * d)::DOUBLE - sum(d * d)::DOUBLE * sum(d * d)::DOUBLE AS variance,
    sum(d)::DOUBLE * sum(d * d * d)::DOUBLE AS left_side, pow(count(*)::DOUBLE, 0.5) * sum(d * d)::DOUBLE * sum(d * d)::DOUBLE AS right_side
    FROM (SELECT src, count(DISTINCT dst) AS d FROM {view('cust_supp')} GROUP BY src)""")
CS = view("cust_supp")


def squares_sql(v: str, by: str) -> str:
    """Sum of squared record counts over groups by signed sums in 256 cells, five times."""
    x = f"(SELECT {h60_sql('cell', *by.split(', '))} % 2147483629 AS x FROM {v})"
    rows = " UNION ALL ".join(f"SELECT {t} AS turn, {poly_hash_sql('x', f'c{t}', 256)} AS cell, {poly_sign_sql('x', f'g{t}')} * 2 - 1 AS sign FROM {x}" for t in range(5))
    return f"SELECT quantile_cont(x, 0.5)::DOUBLE AS value FROM (SELECT turn, sum(s * s)::BIGINT AS x FROM (SELECT turn, cell, sum(sign)::BIGINT AS s FROM ({rows}) GROUP BY turn, cell) GROUP BY turn)"


def records_sql(v: str, squared: bool) -> str:
    """Heavy sources by records or by squared record counts, from a grid of 5 x 448."""
    base = cells_sql(v, 5, 448)
    if squared:
        x = f'(SELECT "row", bucket, {h60_sql("sq", "src", "dst")} % 2147483629 AS x FROM ({base}))'
        cell = f"""(SELECT "row", bucket, sum(s * s)::BIGINT AS q FROM (SELECT "row", bucket, {poly_hash_sql('x', 'w', 16)} AS at, sum({poly_sign_sql('x', 'g')} * 2 - 1)::BIGINT AS s
          FROM {x} GROUP BY ALL) GROUP BY "row", bucket)"""
        cell = cell.replace("GROUP BY ALL", f'GROUP BY "row", bucket, {poly_hash_sql("x", "w", 16)}')
    else:
        cell = f'(SELECT "row", bucket, count(*) AS q FROM ({base}) GROUP BY "row", bucket)'
    return f"""WITH c AS MATERIALIZED ({cell}) SELECT src, min(q)::DOUBLE AS q FROM ({cells_sql(f'(SELECT DISTINCT src FROM {v})', 5, 448, 'src')}) p
      JOIN c ON p."row" = c."row" AND p.bucket = c.bucket GROUP BY src HAVING min(q) > 0.042 * (SELECT min(t) FROM (SELECT "row", sum(q) AS t FROM c GROUP BY "row"))"""


MINWISE = median_sql(rank_sql(CS, bins_sql(CS, 64, 5), "full"), "d", M_SQL(CS))
SKETCHED = {
    ("F1", "F0"): f"SELECT round(m, 6) AS value FROM {M_SQL(CS)}", ("F1", "F1"): f"SELECT count(*)::DOUBLE AS value FROM {CS}", ("F1", "F2"): squares_sql(CS, "src, dst"),
    ("F2", "F1"): squares_sql(CS, "src"), ("F2", "F0"): f"SELECT estimate AS value FROM ({MINWISE})", ("F2", "L2"): squares_sql(CS, "src, dst"),
}
for (p, q), text in SKETCHED.items():
    add(f"cascade_sketch_{p}_{q}", lambda s, d, p=p, q=q: r6(cascade.cascade(edge_view(s, d, "cust_supp"), p, q, method="sketch"), "value"), text)
FREQ = {
    "F0": f"SELECT src, round(d, 6) AS q FROM {point_sql(NP, 5, 448, B10)}, {M_SQL(NP)} WHERE d >= 0.042::DOUBLE * m",
    "F1": records_sql(NP, False), "F2": records_sql(NP, True),
}
for q, text in FREQ.items():
    add(f"cascade_sketch_Freq_{q}", lambda s, d, q=q: r6(cascade.cascade(edge_view(s, d, "nation_part"), "Freq", q, 0.042, "sketch"), "q"), text)
WD = view("word_doc")
add("word_doc_moment", lambda s, d: r6(moments.moment(edge_view(s, d, "word_doc")), "estimate"), median_sql(rank_sql(f"(SELECT *, 0 AS seq FROM (SELECT src, dst FROM {WD}))", bins_sql(f"(SELECT src, dst FROM {WD})", 64, 5, "0"), "full"), "d", M_SQL(WD)))
add("host_link_degrees", lambda s, d: exact.degrees(edge_view(s, d, "host_link")), f"SELECT src, count(DISTINCT dst) AS d FROM {view('host_link')} GROUP BY src")
for key in ("part_supp", "supp_part", "cust_supp", "cust_part", "supp_nation", "nation_part", "brand_supp", "shipday_supp", "order_part", "user_type", "user_prop", "user_value", "word_doc", "source_word", "host_link", "page_link", "conv_word"):
    add(f"view_{key}", lambda s, d, key=key: edge_view(s, d, key).agg(F.count("*").alias("n"), F.countDistinct("src", "dst").alias("m"), F.countDistinct("src").alias("n_src"), F.countDistinct("dst").alias("n_dst")),
        f"SELECT count(*) AS n, count(DISTINCT (src, dst)) AS m, count(DISTINCT src) AS n_src, count(DISTINCT dst) AS n_dst FROM {view(key)}")
