"""Laws, worked examples and bounds of the sketches."""

import math
import random
from fractions import Fraction

import duckdb
import pytest
from pyspark.sql import functions as F

from mgsketch import catalog
from mgsketch.operators import cascade, degrees, deletions, exact, lossy, merge, moments, quantiles, ranges, windows
from mgsketch.operators.counters import BitPattern, Exact, Kmv, Linear
from mgsketch.plans import budgets, metrics, workloads
from mgsketch.sources.edges import directed, edge_view


def frame(spark, edges):
    return spark.createDataFrame([(s, d, i) for i, (s, d) in enumerate(edges)], "src long, dst long, seq long")


def rows(df):
    return sorted(map(tuple, df.collect()))


TRIPLE, RECURRING = [(1, 1), (1, 2), (1, 3)], [(1, 1), (1, 2), (1, 1)]


@pytest.mark.parametrize(("edges", "rank", "total"), [
    (TRIPLE, "suffix", 9), (TRIPLE, "first_seen", 9), (TRIPLE, "full", 9),
    (RECURRING, "suffix", 6), (RECURRING, "first_seen", 4), (RECURRING, "full", 4),
    (TRIPLE * 2, "suffix", 15), (TRIPLE * 2, "first_seen", 9), (TRIPLE * 2, "full", 9),
])
def test_estimator_adds_up_over_all_choices(spark, edges, rank, total):
    e = frame(spark, edges)
    first = e.groupBy("src", "dst").agg(F.min("seq").alias("seq"))
    picks = first.select(F.lit(0).alias("grp"), F.col("dst").cast("int").alias("place"), F.lit(0).cast("long").alias("h"), "seq", "src", "dst")
    d = moments.sampled_degrees(e, picks, rank)
    assert d.select(F.sum(moments.estimator(rank, 2))).first()[0] == total


def test_moments_of_small_graphs(spark):
    stair = [(i, j) for i in range(20) for j in range(i + 1)]
    e = frame(spark, stair + stair)
    assert [exact.moment(e, k).first()[0] for k in (0, 1, 2)] == [20, 210, 2870]
    assert int(exact.moment(e, 3).first()[0]) == 44100
    empty = frame(spark, [])
    assert exact.moment(empty, 2).first()[0] == 0 and degrees.grid_build(empty, 2, 4).count() == 0


def test_direction_and_self_loops(spark):
    e = frame(spark, [(1, 2), (3, 3)])
    assert exact.moment(directed(e, "both"), 1).first()[0] == 3
    assert rows(directed(e, "in").select("src", "dst")) == [(2, 1), (3, 3)]


def test_counters_forget_repeats_and_order(spark):
    e = frame(spark, [(s, random.Random(1000 * s + d).randrange(500)) for s in range(4) for d in range(200)])
    for c in (BitPattern(8), BitPattern(16, "stochastic"), Kmv(16)):
        a = rows(c.build(e, ["src"], ["dst"]))
        assert rows(c.build(e.union(e), ["src"], ["dst"])) == a
        halves = [c.build(e.where(f"dst % 2 = {i}"), ["src"], ["dst"]) for i in (0, 1)]
        assert rows(c.merge(halves[0].union(halves[1]).union(halves[1]), ["src"])) == a
    est = {r["src"]: r["s"] for r in BitPattern(32).build(e, ["src"], ["dst"]).select("src", BitPattern(32).size().alias("s")).collect()}
    truth = {r["src"]: r["d"] for r in exact.degrees(e).collect()}
    assert all(abs(est[s] - truth[s]) < 0.6 * truth[s] for s in truth)


def test_grid_never_below_and_merges(spark):
    e = frame(spark, [(s % 60, d) for s in range(120) for d in range(s % 17 + 1)])
    p = degrees.grid_point(degrees.grid_build(e, 3, 16, Exact()), e.select("src").distinct(), 3, 16, Exact())
    assert p.join(exact.degrees(e).withColumnRenamed("d", "t"), "src").where("d < t").count() == 0
    c = BitPattern(6)
    whole = rows(degrees.grid_build(e, 2, 8, c))
    parts = [degrees.grid_build(e.where(f"seq % 3 = {i}"), 2, 8, c) for i in range(3)]
    assert rows(merge.merge_bits([*parts, parts[0]], ["row", "bucket"], c)) == whole


def test_samplers_pick_the_same_edge_whatever_the_repeats(spark):
    e = frame(spark, [(s, d) for s in range(30) for d in range(s)])
    for sampler in ("bins", "all", "bottomk"):
        a = moments.sample(e, 8, 2, sampler).select("grp", "place", "h", "src", "dst")
        b = moments.sample(e.union(e), 8, 2, sampler).select("grp", "place", "h", "src", "dst")
        assert rows(a) == rows(b)
    parts = [moments.sample(e.where(f"seq % 2 = {i}"), 8, 2) for i in (0, 1)]
    assert rows(merge.merge_minwise(parts)) == rows(moments.sample(e, 8, 2))


def test_merging_by_lower_minimum_can_lose_neighbours(spark):
    schema = "grp int, place int, h long, src long, items array<long>"
    a = spark.createDataFrame([(0, 0, 1, 7, [1])], schema)
    b = spark.createDataFrame([(0, 0, 2, 8, [9])], schema)  # this site saw (7, 2) as well but never kept it
    assert rows(merge.merge_suffix([a, b]).select("src", "items")) == [(7, [1])]
    with pytest.raises(ValueError):
        merge.same_parameters({"rows": 3}, {"rows": 4})


def test_cover_is_a_partition():
    for lo in range(33):
        for hi in range(lo, 64):
            pieces = ranges.dyadic_cover(lo, hi, 6)
            assert sorted(x for v, a in pieces for x in range(a << v, (a + 1) << v)) == list(range(lo, hi + 1))
            assert all(sum(v == w for w, _ in pieces) <= 2 for v, _ in pieces)
    assert sorted(ranges.dyadic_cover(3, 9, 4)) == sorted([(0, 3), (2, 1), (1, 4)])
    with pytest.raises(ValueError):
        ranges.dyadic_cover(5, 4, 4)


def test_union_over_ranges_is_not_additive(spark):
    e = frame(spark, [(s, d) for s in range(8) for d in range(40)])
    t = ranges.tree_build(e, 3, 2, 16, BitPattern(16), "dst")
    union = ranges.range_union(t, 1, 6, 3, rows=2, buckets=16, counter=BitPattern(16)).first()["estimate"]
    added = ranges.range_query(t, [(1, 6)], 3, 2, 16, BitPattern(16), "add").first()["estimate"]
    assert union < 80 < added
    t = ranges.tree_build(e, 3, 2, 16, BitPattern(16), "pair")
    assert [r["node"] for r in quantiles.quantile_sum(t, [0.5], 3, rows=2, buckets=16, reps=16).collect()][0] in (2, 3, 4, 5)
    assert exact.range_union(e, 1, 6).first()[0] == 40


def test_deletions_leave_nothing(spark):
    e = frame(spark, [(1, 2), (3, 4)]).withColumn("op", F.lit(1))
    gone = e.unionByName(e.withColumn("op", F.lit(-1)))
    assert deletions.grid_signed(gone, 2, 4).count() == 0 and exact.net_degrees(gone).count() == 0
    swapped = e.where("src = 1").unionByName(e.where("src = 3").withColumn("op", F.lit(-1)))
    assert Linear(1).build(swapped.withColumn("k", F.lit(0)), ["k"], ["dst"]).count() >= 1


def test_queue_answers_every_window(spark):
    rng = random.Random(4)
    e = frame(spark, [(rng.randrange(9), rng.randrange(30)) for _ in range(300)])
    q = windows.queue_build(e, 4).cache()
    for w in (1, 17, 120, 300):
        got = {r["place"]: (r["h"], r["src"], r["dst"]) for r in windows.queue_sample(q, 299, w).collect()}
        direct = windows.queue_build(e.where(F.col("seq") > 299 - w), 4).groupBy("place").agg(F.min(F.struct("h", "src", "dst")).alias("p"))
        assert got == {r["place"]: tuple(r["p"]) for r in direct.collect()}
    assert windows.queue_stats(q).first()["mean_length"] < 4 * (math.log(300) + 0.6)


def test_lossy_reference_and_plan_agree_in_one_part(spark):
    rng = random.Random(5)
    edges = [(int(rng.paretovariate(0.8)) % 40, rng.randrange(50)) for _ in range(1500)]
    kept = lossy.reference([(str(s), str(d)) for s, d in edges], 0.02, "exact")
    got = {r["src"]: len(r["items"]) for r in lossy.build(frame(spark, edges), 0.02, "exact", parts=1).collect()}
    assert got == {s: int(c.size()) for s, (c, _) in kept.items()}
    stream = lossy.degrees(frame(spark, edges), 0.02, "records", parts=1)
    n = {r["src"]: r["d"] for r in stream.collect()}
    assert all(v <= sum(str(s) == k for s, _ in edges) for k, v in n.items())


def test_cascade_refuses_what_small_space_cannot_do(spark):
    e = frame(spark, TRIPLE)
    for p, q in (("F0", "F1"), ("F1", "L2"), ("F2", "F2"), ("Freq", "L2")):
        with pytest.raises(ValueError, match="exact"):
            cascade.cascade(e, p, q, method="sketch")
        assert cascade.cascade(e, p, q).count() >= 0


def test_moment_within_bounds_and_unaffected_by_copies(spark, sf):
    e = edge_view(spark, sf, "nation_part")
    truth = exact.moment(e, 2).first()[0]
    est = moments.moment(e, places=128, groups=5, m="exact", family="xx").first()[0]
    assert abs(est - truth) < 0.25 * truth
    assert moments.moment(e.union(e), places=128, groups=5, m="exact", family="xx").first()[0] == pytest.approx(est)


def test_measures(spark, sf):
    d = exact.degrees(edge_view(spark, sf, "cust_supp"))
    a = metrics.variance_audit(d).first()
    assert a["left_side"] <= a["right_side"] * (1 + 1e-9)
    assert budgets.fit_grid(175) == 437 and budgets.fit_tugofwar(130) == 81 and budgets.fit_sample(175) > 5000
    assert metrics.coverage([1.0, 1.2], 1.0, 0.1) == 0.5
    assert budgets.plan_grid(0.1, 0.01)["buckets"] == 20
    z = workloads.zipf_edges(spark, sf, 1.0, 2)
    assert z.count() == 2 * workloads.zipf_edges(spark, sf, 1.0).count() and z.select("src", "dst").distinct().count() * 2 == z.count()


NAMES = ["m2_exact", "degrees_signed_exact", "dc_bits_estimate", "dc_kmv", "heavy_grid", "minwise_bins", "m2_minwise_first", "grid_window", "stream_grid", "batch_session", "join_asof", "lower_bound_fresh", "quantile_exact"]


@pytest.mark.parametrize("name", NAMES)
def test_queries_match_their_oracles(spark, sf, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "labels", "conversations", "benchmark", "embeddings"):
        con.sql(f"create view {t} as from '{sf}/{t}.parquet'")
    got = catalog.QUERIES[name](spark, sf)
    names = sorted(got.columns)
    want = con.sql(f"SELECT {', '.join(chr(34) + c + chr(34) for c in names)} FROM ({catalog.ORACLES[name]})").fetchall()
    key = lambda r: tuple(round(x, 5) if isinstance(x, float) else x for x in r)
    assert sorted(map(str, map(key, map(tuple, got.select(*names).collect())))) == sorted(map(str, map(key, want)))


def test_sql_surface_and_saved_summaries(spark, sf, tmp_path):
    from mgsketch import sqlapi, summary_io

    sqlapi.register(spark, sf, ["part_supp"])
    assert spark.sql("SELECT mg_rho(8) AS r").first()["r"] == 3
    assert spark.sql("SELECT * FROM mg_dyadic_cover(3, 9, 4)").count() == 3
    c = BitPattern(4)
    bits = degrees.grid_build(spark.table("mg_part_supp"), 2, 8, c)
    both = bits.select(c.size().alias("a"), sqlapi.mg_size(F.array(*c.columns)).alias("b")).collect()
    assert all(r["a"] == pytest.approx(r["b"]) for r in both)
    summary_io.save(bits, str(tmp_path), {"rows": 2, "buckets": 8}, "one")
    summary_io.save(bits, str(tmp_path), {"rows": 2, "buckets": 8}, "two")
    back, params = summary_io.load(spark, str(tmp_path))
    assert back.count() == 2 * bits.count() and params == {"rows": 2, "buckets": 8}
    summary_io.save(bits, str(tmp_path), {"rows": 3, "buckets": 8}, "three")
    with pytest.raises(ValueError):
        summary_io.load(spark, str(tmp_path))


def test_trees_cover_keys_of_any_size(spark, tmp_path):
    n = 2000  # part keys up to 199,900, each with a supplier of its own: sums and unions are alike
    spark.range(n).selectExpr(
        "id AS l_orderkey", "1L AS l_linenumber", "id * 100 AS l_partkey", "id AS l_suppkey", "1.0D AS l_extendedprice", "DATE '1994-01-01' AS l_shipdate", "'A' AS l_returnflag", "'F' AS l_linestatus",
    ).write.parquet(str(tmp_path / "lineitem.parquet"))
    truth = {r["phi"]: r["node"] for q in ("quantile_exact", "hist_equidepth_exact") for r in catalog.QUERIES[q](spark, str(tmp_path)).collect()}
    for name in ("quantile_sum", "quantile_union", "hist_equidepth", "hist_union"):
        for r in catalog.QUERIES[name](spark, str(tmp_path)).collect():
            assert abs(r["node"] - truth[r["phi"]]) < 0.35 * 100 * n, (name, r)
        assert r["node"] > 1 << 16
    e = frame(spark, [(7, 1), (8, 1)])
    assert ranges.key_bits(e) == 4 and ranges.tree_build(e, 4, 1, 4, BitPattern(2)).count()
    for bad in (e, frame(spark, [(-1, 1)])):
        with pytest.raises(Exception, match="does not fit"):
            ranges.tree_build(bad, 3, 1, 4, BitPattern(2)).collect()


def test_theta_and_outer_join_take_all_parts(spark, sf):
    seen = {}
    for r in edge_view(spark, sf, "nation_part").select("src", "dst").distinct().collect():
        seen.setdefault(r["dst"], set()).add(r["src"])
    assert catalog.QUERIES["join_theta"](spark, sf).first()["pairs"] == sum(len(s) * (len(s) - 1) // 2 for s in seen.values())
    n = {"AF": {}, "NO": {}}
    for r in edge_view(spark, sf, "cust_supp").where("site in ('AF', 'NO')").collect():
        n[r["site"]][r["src"]] = n[r["site"]].get(r["src"], 0) + 1
    want = {s: (n["AF"].get(s), n["NO"].get(s)) for s in n["AF"].keys() | n["NO"].keys()}
    assert {r["src"]: (r["n_a"], r["n_b"]) for r in catalog.QUERIES["join_outer"](spark, sf).collect()} == want


def test_sweeps_are_registered_whole(spark, sf):
    got = {(r["label"], r["method"]) for r in catalog.QUERIES["exp_degree_by_space"](spark, sf).select("label", "method").collect()}
    assert got == {(float(kb), m) for kb in (25, 100, 400) for m in ("sample", "grid", "lossy")}


def test_tree_build_is_its_sql_for_keys_beyond_the_levels(spark, sf, tmp_path):
    import duckdb

    lines = spark.read.parquet(f"{sf}/lineitem.parquet").limit(400).withColumn("l_partkey", F.col("l_partkey") * 701)
    lines.coalesce(1).write.parquet(str(tmp_path / "lineitem.parquet"))
    assert lines.agg(F.max("l_partkey")).first()[0] >= 1 << 15
    got = sorted(tuple(r) for r in catalog.QUERIES["tree_build"](spark, str(tmp_path)).collect())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet/*.parquet'")
    assert got == sorted(con.execute(catalog.ORACLES["tree_build"]).fetchall())


@pytest.mark.parametrize("name", ["zipf_edges_0_5", "zipf_edges_1_5"])
def test_zipf_edges_count_lines_that_share_a_position(spark, sf, tmp_path, name):
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").limit(500)
    lines.union(lines).union(lines.limit(100)).coalesce(1).write.parquet(str(tmp_path / "lineitem.parquet"))
    spark.read.parquet(f"{sf}/part.parquet").coalesce(1).write.parquet(str(tmp_path / "part.parquet"))
    con = duckdb.connect()
    for t in ("lineitem", "part"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    got = rows(catalog.QUERIES[name](spark, str(tmp_path)))
    assert sum(d for _, d in got) == 1100 and got == sorted(con.execute(catalog.ORACLES[name]).fetchall())


@pytest.mark.parametrize("z", [0.0, 0.5, 1.5, 2.5])
def test_zipf_stretches_meet_and_are_the_exact_sums(spark, z):
    n = 10_000  # three blocks
    weights = [1.0 / r**z for r in range(1, n + 1)]
    sums = [Fraction(0)]
    for w in weights:
        sums.append(sums[-1] + Fraction(w))
    got = sorted(map(tuple, workloads.zipf_stretches(spark, n, z).collect()))
    assert [r for r, _, _ in got] == list(range(1, n + 1)) and got[0][1] == 0 and got[-1][2] == 1
    assert all(a[2] == b[1] for a, b in zip(got, got[1:]))
    assert max(abs(lo - float(s / sums[-1])) for (_, lo, _), s in zip(got, sums)) < 4e-16
