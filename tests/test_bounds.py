"""Bounds over thirty seeds, the compared methods' order, and what a plan may contain."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from mgsketch.functions import hashing
from mgsketch.functions.prefix import running_sums
from mgsketch.operators import degrees, exact, lossy, merge, moments, quantiles, ranges, windows
from mgsketch.operators.counters import PHI, BitPattern, Exact, Hll, Theta, local_bits
from mgsketch.plans import budgets, metrics, workloads
from mgsketch.sources.edges import read_edges

SEEDS = 30


def frame(spark, edges):
    return spark.createDataFrame([(s, d, i) for i, (s, d) in enumerate(edges)], "src long, dst long, seq long")


@pytest.fixture(scope="module")
def stream(spark):
    """Skewed degrees with every edge recurring up to three times."""
    rng = random.Random(21)
    edges = [(min(199, int(rng.paretovariate(0.9))), rng.randrange(400)) for _ in range(5000)]
    return frame(spark, edges + [e for e in edges if rng.random() < 0.5] + edges[:500]).cache()


def seeds_of(rows_per_seed):
    """Which of the thirty runs a row of a grid (or a group of a sample) belongs to."""
    return lambda c: F.floor(F.col(c) / rows_per_seed).cast("int").alias("run")


def test_one_hash_gives_the_same_functions_everywhere(spark):
    import duckdb

    rows = [(i, f"v{i}") for i in range(40)]
    df = spark.createDataFrame(rows, "a long, b string")
    got = df.select("a", *[h.alias(f"h{i}") for i, h in enumerate(hashing.hashes("x", 4, "a", "b"))]).orderBy("a").collect()
    want = duckdb.sql("SELECT a, " + ", ".join(hashing.hashes_sql("x", 4, "a", "b")) + " FROM (SELECT i AS a, 'v' || i AS b FROM range(40) r(i)) ORDER BY a").fetchall()
    local = [(a, *hashing.hashes_local("x", 4, a, b)) for a, b in rows]
    base = np.array([hashing.h60_local("x", a, b) for a, b in rows])
    assert [tuple(r) for r in got] == want == local
    assert hashing.hashes_of("x", 4)(base).tolist() == [list(r[1:]) for r in local]
    bits = [local_bits(20, i) for i in range(20_000)]  # half of the values set bit 0 of each bitmap, a quarter bit 1; bitmaps do not move together
    first = np.array([[b == 1 for b in x] for x in bits])
    assert np.abs(first.mean(axis=0) - 0.5).max() < 0.02 and np.abs(np.corrcoef(first.T) - np.eye(20)).max() < 0.04
    ids = spark.createDataFrame([("7",), ("a",), ("007",), (None,)], "n string").select(hashing.node_id("n").alias("i")).collect()
    assert ids[0]["i"] == 7 and ids[1]["i"] != ids[2]["i"] and ids[2]["i"] != 7 and ids[3]["i"] is None


@pytest.mark.parametrize("sampler", ["bins", "all"])
def test_point_by_sample_within_hoeffding(spark, stream, sampler):
    """Theorem on the sample: with K places the error of a degree exceeds eps m with a chance of 2 exp(-2 K eps^2)."""
    eps, delta, k = 0.06, 0.05, 513
    assert k >= budgets.plan_sample(eps, delta)["places"]
    truth = {r["src"]: r["d"] for r in exact.degrees(stream).collect()}
    m = sum(truth.values())
    picks = moments.sample(stream, k, SEEDS, sampler)
    n = {r["grp"]: r["n"] for r in picks.groupBy("grp").agg(F.count("*").alias("n")).collect()}
    hits = {(r["grp"], r["src"]): r["n"] for r in picks.groupBy("grp", "src").agg(F.count("*").alias("n")).collect()}
    bad = [(g, v) for g in range(SEEDS) for v, d in truth.items() if abs(hits.get((g, v), 0) * m / n[g] - d) > eps * m]
    assert len(bad) <= delta * SEEDS * len(truth)
    # heavy nodes: all beyond phi + eps, none below phi - 2 eps
    phi = 0.2
    wrong = sum(
        any(d > (phi + eps) * m and hits.get((g, v), 0) < phi * n[g] for v, d in truth.items()) or any(d < (phi - 2 * eps) * m and hits.get((g, v), 0) >= phi * n[g] for v, d in truth.items())
        for g in range(SEEDS)
    )
    assert wrong <= 1


def test_point_by_grid_within_eps(spark, stream):
    """Theorem on the grid: B = 2 / eps cells in each of L rows; collisions alone add at most eps m with a chance of 1 - 2^-L, counters a relative error."""
    eps, rows = 0.1, 4
    buckets = budgets.plan_grid(eps, 2.0**-rows)["buckets"]
    assert buckets == math.ceil(2 / eps) and budgets.plan_grid(eps, 2.0**-rows)["rows"] == rows
    truth = exact.degrees(stream).cache()
    m = truth.agg(F.sum("d")).first()[0]
    nodes = truth.select("src")

    def runs(counter):
        grid = degrees.grid_build(stream, SEEDS * rows, buckets, counter, "pair").select("row", "bucket", counter.size().alias("size"))
        probes = nodes.select("src", degrees._cells(SEEDS * rows, buckets).alias("c")).select("src", "c.*")
        return probes.join(grid, ["row", "bucket"]).groupBy("src", seeds_of(rows)("row")).agg(F.min("size").alias("est")).join(truth, "src")

    got = runs(Exact()).agg(F.count_if(F.col("est") < F.col("d")).alias("below"), F.count_if(F.col("est") > F.col("d") + eps * m).alias("above"), F.count("*").alias("n")).first()
    assert got["below"] == 0 and got["above"] <= 2.0**-rows * got["n"]
    wide = BitPattern(80)  # counters within 0.78 / sqrt(80) = 9 % at one standard deviation
    got = runs(wide).agg(F.count_if(F.abs(F.col("est") - F.col("d")) > 0.27 * F.col("d") + 1.27 * eps * m).alias("bad"), F.count("*").alias("n")).first()
    assert got["bad"] <= 0.1 * got["n"]


def test_moment_success_rate(spark, stream):
    """The share of runs within eps is at least 1 - delta with the planned number of places."""
    truth = exact.moment(stream, 2).first()[0]
    n = exact.moment(stream, 0).first()[0]
    plan = budgets.plan_moment(0.5, 0.1, n)
    assert plan["places"] == math.ceil(4 * math.sqrt(n) / 0.25) and plan["groups"] == 3 and plan["cap"] == 4
    groups = plan["groups"]
    m = exact.moment(stream, 1).first()[0]
    for sampler in ("all", "bins"):
        picks = moments.sample(stream, plan["places"], SEEDS * groups, sampler)
        d = moments.sampled_degrees(stream, picks, "first_seen")
        x = d.select("grp", (m * moments.estimator("first_seen", 2)).alias("x")).groupBy("grp").agg(F.avg("x").alias("mean"))
        runs = [r["e"] for r in x.groupBy(seeds_of(groups)("grp")).agg(F.percentile("mean", 0.5).alias("e")).collect()]
        assert len(runs) == SEEDS and metrics.coverage(runs, truth, 0.5) >= 0.9
        assert abs(np.mean(runs) - truth) < 0.2 * truth


def test_ranges_and_quantiles_within_eps(spark, stream):
    bits, rows, buckets, counter = 8, 4, 64, BitPattern(64)
    m = exact.moment(stream, 1).first()[0]
    tree = ranges.tree_build(stream, bits, rows, buckets, counter, "pair").cache()
    union = ranges.tree_build(stream, bits, rows, buckets, counter, "dst").cache()
    for lo, hi in ((0, 3), (2, 90), (5, 199), (17, 17)):
        s = ranges.range_sum(tree, lo, hi, bits, rows=rows, buckets=buckets, counter=counter).first()["estimate"]
        u = ranges.range_union(union, lo, hi, bits, rows=rows, buckets=buckets, counter=counter).first()["estimate"]
        assert metrics.range_error(s, exact.range_sum(stream, lo, hi).first()[0], m) < 2 * 0.15
        assert metrics.range_error(u, exact.range_union(stream, lo, hi).first()[0], m) < 0.15
    for r in quantiles.quantile_sum(tree, [0.3, 0.6, 0.9], bits, rows=rows, buckets=buckets, reps=64).collect():
        below = metrics.rank_error(stream, r["node"] - 1, r["phi"]).first()["error"] if r["node"] else 1.0
        at = metrics.rank_error(stream, r["node"], r["phi"]).first()["error"]
        d = stream.where(F.col("src") == r["node"]).select("dst").distinct().count()
        assert min(at, below) < 0.15 + d / m
    lossy_sum = ranges.range_lossy(stream, 2, 90, bits, 0.005, 64).first()["estimate"]
    assert metrics.range_error(lossy_sum, exact.range_sum(stream, 2, 90).first()[0], m) < 0.2


def test_closed_counters_within_their_bands(spark, stream):
    truth = exact.degrees(stream)
    for counter, rsd in ((Hll(), 1.04 / 64), (Theta(), 0.0)):
        one = counter.build(stream, ["src"], ["dst"])
        halves = [counter.build(stream.where(f"seq % 2 = {i}"), ["src"], ["dst"]) for i in (0, 1)]
        for s in (one, counter.merge(halves[0].union(halves[1]), ["src"])):
            far = s.select("src", counter.size().alias("s")).join(truth, "src").where(F.abs(F.col("s") - F.col("d")) > 5 * rsd * F.col("d") + 0.5)
            assert far.count() == 0
    t = Theta()
    a, b = (t.build(stream.where(c).withColumn("k", F.lit(0)), ["k"], ["dst"]).select("k", F.col("sketch").alias(n)) for c, n in (("src = 1", "a"), ("src = 2", "b")))
    got = a.join(b, "k").select(t.both("a", "b").alias("x"), t.only("a", "b").alias("y")).first()
    one, two = ({r["dst"] for r in stream.where(f"src = {i}").collect()} for i in (1, 2))
    assert (got["x"], got["y"]) == (len(one & two), len(one - two))


def test_lossy_folds_as_the_ordered_reference(spark, monkeypatch):
    rng = random.Random(5)
    edges = [(int(rng.paretovariate(0.8)) % 40, rng.randrange(50)) for _ in range(3000)]
    df = frame(spark, edges)
    monkeypatch.setattr(lossy, "PART_RECORDS", 1 << 20)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "77")
    try:
        for counter in ("bits", "exact", "records"):
            for lo, hi in ((0, 3000), (300, 1333), (5, 30)):
                built = lossy.build(df.where(f"seq >= {lo} and seq < {hi}"), 0.02, counter, reps=6).collect()
                want = lossy.reference([(str(s), str(d)) for s, d in edges[lo:hi]], 0.02, counter, 6)
                state = lambda c: [str(x) for x in c.bits] if counter == "bits" else [str(c.n)] if counter == "records" else sorted(c.items)  # noqa: B023, E731
                assert {r["src"]: (r["items"], r["allowance"]) for r in built} == {s: (state(c), a) for s, (c, a) in want.items()}
                assert {r["buckets"] for r in built} <= {(hi - lo) // 50}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    whole = {r["src"]: r["d"] for r in lossy.degrees(df, 0.02, "exact", parts=1).collect()}
    merged = {r["src"]: (r["d"], r["upper"]) for r in lossy.merge(lossy.build(df, 0.02, "exact", parts=3), "exact", prune=False).collect()}
    truth = {str(r["src"]): r["d"] for r in exact.degrees(df).collect()}
    assert all(d <= truth[s] for s, d in whole.items()) and all(d <= truth[s] for s, (d, _) in merged.items())
    kb = 2.0
    eps = lossy.fit_eps(df, kb, reps=6, parts=1)
    held = metrics.entry_count(lossy.build(df, eps, reps=6, parts=1))
    assert 0 < budgets.lossy_words(held, 6) * 8 <= kb * 1000


def test_heavy_tracking_by_grid_edges_and_sample(spark, stream):
    phi = 0.05
    want = {r["src"] for r in degrees.heavy_batch(stream, phi, "grid", 3, 64, 10).collect()}
    assert want == {r["src"] for r in degrees.heavy_track(stream, phi, 5, 3, 64, 10).collect()}
    assert want == {r["src"] for r in degrees.heavy_track_edges(stream, phi, 3, 64, 10).collect()}
    whole = {r["src"] for r in degrees.heavy_batch(stream, phi, "sample", places=512).collect()}
    assert {r["src"] for r in degrees.heavy_track(stream, phi, 5, point="sample", places=512).collect()} <= whole
    m = exact.moment(stream, 1).first()[0]
    sure = {r["src"] for r in exact.degrees(stream).where(F.col("d") > (phi + 0.1) * m).collect()}
    assert sure <= {r["src"] for r in degrees.heavy_track(stream, phi, 5, point="sample", places=512).collect()} and sure


def test_tracker_by_a_plain_copy_of_its_state(spark):
    """The edge-by-edge tracker against sets: exact cells would report the same heavy nodes on a stream with clear ones."""
    edges = [(1, i) for i in range(300)] + [(2, i) for i in range(200)] + [(100 + i, i) for i in range(150)]
    random.Random(3).shuffle(edges)
    got = {r["src"] for r in degrees.heavy_track_edges(frame(spark, edges), 0.15, 4, 128, 20).collect()}
    assert got == {1, 2}
    t = degrees.Tracker(0.1, 2, 8, 4)
    assert t.m() == 0.0 and t.estimate([0, 0]) == 0.0
    t.add(5, [1, 2], local_bits(4, 9), local_bits(20, 5, 9))
    assert 5 in t.held and t.estimate([1, 2]) > 0 and t.estimate([0, 2]) == 0.0


def test_merged_moment_estimators_keep_their_counters(spark):
    rng = random.Random(8)
    e = frame(spark, [(rng.randrange(3), rng.randrange(60)) for _ in range(600)])
    counter = BitPattern(20)
    whole = moments.sampled_degrees(e, moments.sample(e, 4, 1), "suffix", 10, counter)
    one = merge.suffix_size(merge.merge_suffix([merge.suffix_state(e, 4, 1, cap=10)], cap=10))
    assert {r["place"]: r["d"] for r in one.collect()} == {r["place"]: pytest.approx(r["d"]) for r in whole.collect()}
    twice = merge.merge_suffix([merge.suffix_state(e, 4, 1, cap=10)] * 2, cap=10)  # a summary merged with itself is itself
    assert {r["place"]: r["d"] for r in merge.suffix_size(twice).collect()} == {r["place"]: pytest.approx(r["d"]) for r in whole.collect()}
    a, b = (merge.suffix_state(e.where(f"seq % 2 = {i}"), 4, 1, cap=10) for i in (0, 1))
    both = merge.merge_suffix([a, b], cap=10).collect()
    assert all(len(r["items"]) <= 10 for r in both)


def test_space_is_what_the_budget_says(spark, stream):
    c = BitPattern(10)
    grid = degrees.grid_build(stream, 5, 8, c)
    assert metrics.space_bytes(grid.select(*c.columns)) == grid.count() * 80 <= 8 * budgets.grid_words(5, 8, 10)
    picks = moments.sample(stream, 64, 1)
    assert metrics.space_bytes(picks.select("h", "src", "dst")) <= 8 * budgets.sample_words(64)
    assert budgets.moment_words(budgets.fit_moment(126), 5) * 8 <= 126_000 < budgets.moment_words(budgets.fit_moment(126) + 1, 5) * 8


def test_methods_compare_as_published(spark, sf):
    """Few edges per node: the tug-of-war over counters is far off and sampling is not; a list of neighbours helps; a sample beats the grid on the largest degrees."""
    low = workloads.zipf_edges(spark, sf, 0.0).cache()
    seeds = tuple(f"t{i}/" for i in range(3))
    got = {(r["method"], r["seed"]): r["error"] for r in workloads.moment_errors(low, 130, 0.0, seeds).collect()}
    mean = lambda m: sum(e for (name, _), e in got.items() if name == m) / len(seeds)
    assert mean("tug-of-war") > 2 * max(mean("min-wise"), mean("min-wise, full degree"))
    assert mean("min-wise") < 0.15 and mean("min-wise, full degree") < 0.15
    assert len({got["min-wise", s] for s in seeds}) == 3
    skewed = workloads.zipf_edges(spark, sf, 1.2).cache()
    err = {(r["method"], s): r["error"] for s in seeds for r in workloads.degree_errors(skewed, 175, 1.2, methods=("sample", "grid"), seed=s).collect()}
    assert sum(err["sample", s] for s in seeds) < sum(err["grid", s] for s in seeds)
    rows = spark.createDataFrame([(10.0**i, 0.02 * 10 ** (i / 8)) for i in range(3, 8)], "size double, error double")
    assert metrics.growth_slope(rows, "size", "error").first()["slope"] == pytest.approx(0.125)
    assert workloads.sized(spark, sf, 1.0, 15_000).count() == pytest.approx(15_000, rel=0.05) and workloads.sized(spark, sf, 1.0, 1000).count() == pytest.approx(1000, rel=0.15)


def test_grids_trees_and_panes_take_one_exchange(spark, stream):
    c = BitPattern(6)
    ts = stream.withColumn("ts", F.timestamp_seconds("seq"))
    for df in (degrees.grid_build(stream, 3, 16, c), ranges.tree_build(stream, 8, 2, 16, c), windows.pane_build(ts, 500, 2, 16, c), c.build(stream, ["src"], ["dst"])):
        text = df._jdf.queryExecution().executedPlan().toString()
        assert text.count("Exchange") == 1 and text.count("partial_bit_or") >= 6, text
    # a task hands on at most one row per cell
    assert degrees.grid_build(stream.repartition(4), 3, 16, c).count() <= 3 * 16


def test_no_plan_gathers_its_rows_in_one_task(spark, stream, sf):
    single = lambda df: [line for line in df._jdf.queryExecution().executedPlan().toString().splitlines() if "SinglePartition" in line]
    many = spark.range(3000).select(F.col("id").alias("k"), F.lit(2).cast("long").alias("v"))
    summed, total = running_sums(many, "k", "v", "upto")
    assert len(single(summed)) == 1  # the blocks' totals
    got = summed.collect()
    assert total.first()["total"] == 6000 and all(r["upto"] == 2 * (r["k"] + 1) for r in got)
    assert running_sums(many.where("k < 0"), "k", "v", "upto")[0].count() == 0
    assert len(single(windows.queue_build(stream, 4))) == 0


def test_queue_of_records_that_share_positions(spark):
    rng = random.Random(6)
    rows = [(rng.randrange(5), rng.randrange(40), i // 2) for i in range(200)]
    q = windows.queue_build(spark.createDataFrame(rows, "src long, dst long, seq long").repartition(5), 3).collect()
    h = {(s, d): hashing.hashes_local("q", 3, s, d) for s, d, _ in rows}
    for j in range(3):
        got = {(r["seq"], r["h"]) for r in q if r["place"] == j}
        want = set()
        for at in {t for _, _, t in rows}:
            low = min(h[s, d][j] for s, d, t in rows if t == at)
            later = [h[s, d][j] for s, d, t in rows if t > at]
            if not later or low < min(later):
                want.add((at, low))
        assert got == want


def test_edge_files_of_users(spark, tmp_path):
    (tmp_path / "e.csv").write_text("1,2\n1,\n3,4\n")
    (tmp_path / "e.json").write_text('{"src": 1, "dst": 2}\n{"src": null, "dst": 5}\n')
    assert sorted((r["src"], r["dst"]) for r in read_edges(spark, str(tmp_path / "e.csv")).collect()) == [(1, 2), (3, 4)]
    assert [(r["src"], r["dst"]) for r in read_edges(spark, str(tmp_path / "e.json"), "json").collect()] == [(1, 2)]


def test_sql_aggregate_table_function_and_groups(spark, stream, sf):
    import pandas as pd

    from mgsketch import sqlapi

    sqlapi.register(spark)
    stream.createOrReplaceTempView("bounded_stream")
    got = {r["src"]: r["n"] for r in spark.sql("SELECT src, mg_distinct(dst) AS n FROM bounded_stream WHERE src < 5 GROUP BY src").collect()}
    c = BitPattern(10)
    want = {r["src"]: r["n"] for r in c.build(stream.where("src < 5"), ["src"], ["dst"]).select("src", c.size().alias("n")).collect()}
    assert got == {s: pytest.approx(n) for s, n in want.items()}
    best = spark.sql("SELECT r.grp, r.place, min(r.h) AS h FROM bounded_stream e, LATERAL mg_minwise_rows(e.src, e.dst, 8, 2) r GROUP BY ALL")
    assert {tuple(r) for r in best.collect()} == {(r["grp"], r["place"], r["h"]) for r in moments.sample(stream, 8, 2).collect()}
    d = sqlapi.per_source(stream, lambda f: pd.DataFrame({"src": f["src"].iloc[:1], "d": [len(f)]}), "src long, d long")
    assert {tuple(r) for r in d.collect()} == {tuple(r) for r in exact.degrees(stream).collect()}


def _stream_with_repeats(spark):
    """A node with most of the edges, repeats of them later in the order, and small nodes."""
    e = [(1, d) for d in range(300)] + [(2 + i % 7, i % 40) for i in range(200)]
    order = [(i * 7919) % 1000003 for i in range(900)]
    return spark.createDataFrame([(*e[i % len(e)], q) for i, q in enumerate(order)], "src long, dst long, seq long")


def test_capped_suffix_reads_a_record_once_and_ranks_as_pick_by_pick(spark):
    e = _stream_with_repeats(spark)
    records = [tuple(r) for r in e.collect()]
    picks = moments.sample(e, 8, 3, "all", "xx")
    taken = spark.createDataFrame(picks.collect(), picks.schema)
    assert taken.count() == 24
    for cap in (0, 5, 100):
        c = BitPattern(20)
        got = {(r["grp"], r["place"]): r["d"] for r in moments.sampled_degrees(e, taken, "suffix", cap, c).collect()}
        for p in taken.collect():
            first = {}
            for v, d, s in records:
                if v == p["src"] and s >= p["seq"]:
                    first[d] = min(s, first.get(d, s))
            order = sorted(first, key=lambda d: (first[d], d))
            bits = [0] * 20
            for d in order[cap:]:
                bits = [x | y for x, y in zip(bits, local_bits(20, d), strict=True)]
            want = len(order[:cap]) + (2.0 ** (sum((~b & (b + 1)).bit_length() - 1 for b in bits) / 20) / PHI if any(bits) else 0.0)
            assert abs(got[p["grp"], p["place"]] - want) < 1e-9


def test_picks_of_one_node_do_not_multiply_its_records(spark):
    e = _stream_with_repeats(spark)
    picks = moments.sample(e.where("src = 1"), 20, 4, "all", "xx")
    seen = spark.sparkContext.accumulator(0)

    def count(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    class Counted(BitPattern):
        def build(self, df, keys, value):
            return super().build(df.mapInArrow(count, df.schema), keys, value)

    assert len(moments.sampled_degrees(e, picks, "suffix", 0, Counted(20)).collect()) == 80
    assert 0 < seen.value <= e.where("src = 1").count()  # pick by pick: some 80 times as many at most


def test_picks_at_hand_give_the_same_moment(spark):
    e = _stream_with_repeats(spark)
    kb = 130
    by = [workloads.moment_methods(kb, picks=p) for p in (None, workloads.described_picks(e, kb))]
    for name in ("min-wise", "min-wise, no exact list"):
        assert by[0][name](e).first()["estimate"] == pytest.approx(by[1][name](e).first()["estimate"])


def test_fitting_eps_sorts_a_stream_once_and_tries_an_eps_once(spark, monkeypatch):
    df = _stream_with_repeats(spark)
    sorts, tried = [], []
    ordered, build = lossy.ordered, lossy.build
    monkeypatch.setattr(lossy, "ordered", lambda *a, **k: sorts.append(1) or ordered(*a, **k))
    monkeypatch.setattr(lossy, "build", lambda e, eps, *a, **k: tried.append(eps) or build(e, eps, *a, **k))
    records, met = lossy.ordered(df, family="xx").persist(), {}
    found = [lossy.fit_eps(df, kb, met=met, family="xx", records=records) for kb in (0.3, 0.5)]
    assert len(sorts) == 1 and len(tried) == len(set(tried)) == len(met) < 12
    monkeypatch.setattr(lossy, "build", build)
    assert found == [lossy.fit_eps(df, kb, family="xx") for kb in (0.3, 0.5)]
