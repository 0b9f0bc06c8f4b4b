"""Experiment workloads: Zipf streams, error by skew, by space and by size, lower-bound pair, port scans."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import h60, h60_sql
from ..functions.prefix import running_sums
from ..operators import degrees, exact, lossy, moments
from ..operators.counters import BitPattern
from ..sources.edges import edge_view, sql
from . import budgets, metrics

#: Ranks whose sums one block adds up.
_BLOCK_BITS = 12
#: The weight of rank 1. Weights are whole numbers, so their sums do not depend on the order of adding up and a stretch ends where the next one begins.
_UNIT = 1e24


def zipf_lines(spark: SparkSession, sf_dir: str, times: int = 1) -> DataFrame:
    """(seq, u): the lines' positions and uniform numbers, the same for every skew."""
    lines = edge_view(spark, sf_dir, "part_supp").select("seq")
    if times > 1:
        lines = lines.select("seq", F.explode(F.sequence(F.lit(0), F.lit(times - 1))).alias("t")).select(h60("t", "seq", "t").alias("seq"))
    return lines.withColumn("u", h60("u", "seq") / F.lit(2.0**60))


def zipf_stretches(spark: SparkSession, n: int, z: float) -> DataFrame:
    """(r, lo, hi): the stretch of the unit interval that each of n ranks holds, from lo on and below hi; blocks of ranks add up the weights side by side."""
    w = spark.range(1, n + 1).select(F.col("id").alias("r"), (F.lit(_UNIT) / F.pow(F.col("id").cast("double"), F.lit(float(z)))).cast("decimal(38,0)").alias("w"))
    cum, total = running_sums(w, "r", "w", "hi", F.shiftright(F.col("r") - 1, _BLOCK_BITS))
    share = lambda x: x.cast("double") / F.col("total").cast("double")
    return cum.crossJoin(F.broadcast(total)).select("r", share(F.col("hi") - F.col("w")).alias("lo"), share(F.col("hi")).alias("hi"))  # one row


def zipf_edges(spark: SparkSession, sf_dir: str, z: float, copies: int = 1, times: int = 1, lines: DataFrame | None = None) -> DataFrame:
    """src, dst, seq: one edge per line of lineitem; its source is a rank with chance in proportion to 1/rank^z, masked by a hash.

    There are as many ranks as parts. A line's uniform number finds the stretch of its rank by an equi-join on the cells of a raster as fine as there are ranks; every line finds
    one, so lines that share a position all stay. ``copies`` repeats every edge later in the order, which changes no distinct degree; ``times`` gives so many different edges per line, for
    streams longer than the table. ``lines``: the table's ``zipf_lines``, where they are held.
    """
    n = spark.read.parquet(f"{sf_dir}/part.parquet").count()
    grain = 1 << max(10, n.bit_length())
    cells = zipf_stretches(spark, n, z).withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") * grain), F.floor(F.col("hi") * grain))))
    lines = zipf_lines(spark, sf_dir, times) if lines is None else lines
    # the last stretch has no end: a number just below 1 may be rounded to 1
    met = lines.withColumn("cell", F.floor(F.col("u") * grain)).join(cells, "cell").where(f"lo <= u and (u < hi or r = {n})")
    once = met.select(h60("mask", "r").alias("src"), F.col("seq").alias("dst"), "seq")
    if copies == 1:
        return once
    return once.withColumn("c", F.explode(F.sequence(F.lit(0), F.lit(copies - 1)))).select("src", "dst", h60("copy", "c", "seq").alias("seq"))


def zipf_sql(z: float) -> str:
    """The same edges for DuckDB."""
    return f"""(SELECT {h60_sql('mask', 'r')} AS src, seq AS dst, seq FROM (SELECT seq, {h60_sql('u', 'seq')} / pow(2.0::DOUBLE, 60) AS u FROM {sql('part_supp')}) l
      ASOF JOIN (SELECT r, coalesce(lag(hi) OVER (ORDER BY r), 0) / sum(w) OVER () AS lo FROM (
        SELECT r, w, sum(w) OVER (ORDER BY r) AS hi FROM (SELECT r, 1.0::DOUBLE / pow(r::DOUBLE, {float(z)}::DOUBLE) AS w FROM (SELECT row_number() OVER (ORDER BY p_partkey) AS r FROM part)))) c
      ON l.u >= c.lo)"""


#: The described estimator's list: 1 / 0.1^2 neighbours are told apart.
LIST = 100
#: Kilobytes that count the edges; taken from the budget of the methods that need the count.
COUNT_KB = 4


def moment_methods(kb: float, reps: int = 20, groups: int = 5, seed: str = "", family: str = "xx", picks: DataFrame | None = None) -> dict:
    """The compared estimators of M_2 at equal space. The first is the described form: an own hash per estimator, neighbours from the sampled edge on, a list of LIST of
    them and a counter for the others; the second counts all of them; the third is ours: one hash per group, all neighbours of a sampled node, counted exactly in the second pass.
    The first two pick the same edges: ``described_picks``, where they are at hand."""
    k = budgets.fit_moment(kb - COUNT_KB, reps, groups, LIST)
    b = budgets.fit_tugofwar(kb, reps, groups)
    own = {"groups": groups, "reps": reps, "m": "hll", "family": family, "seed": seed}
    return {
        "min-wise": lambda e: moments.moment(e, places=k, sampler="all", rank="suffix", cap=LIST, picks=picks, **own),
        "min-wise, no exact list": lambda e: moments.moment(e, places=k, sampler="all", rank="suffix", cap=0, picks=picks, **own),
        "min-wise, full degree": lambda e: moments.moment(e, places=k, sampler="bins", rank="full", **own),
        "tug-of-war": lambda e: moments.tug_of_war(e, b, groups, reps, family=family, seed=seed),
    }


def described_picks(edges: DataFrame, kb: float, reps: int = 20, groups: int = 5, seed: str = "", family: str = "xx") -> DataFrame:
    """The described form's sample, drawn at once: a row per place, whatever the stream's size."""
    picks = moments.sample(edges, budgets.fit_moment(kb - COUNT_KB, reps, groups, LIST), groups, "all", family, seed)
    return edges.sparkSession.createDataFrame(picks.collect(), picks.schema)


def moment_errors(edges: DataFrame, kb: float, label: float, seeds=("",), methods=None, name: str = "") -> DataFrame:
    """(stream, label, method, seed, kb, estimate, truth, error) for each method and seed on one stream; a row is a single run."""
    truth = exact.moment(edges, 2).select(F.col("m2").cast("double").alias("truth"))
    out = None
    for seed in seeds:
        drawn = methods is None or {"min-wise", "min-wise, no exact list"} <= set(methods)
        for method, f in moment_methods(kb, seed=seed, picks=described_picks(edges, kb, seed=seed) if drawn else None).items():
            if methods is None or method in methods:
                row = f(edges).select(
                    F.lit(name).alias("stream"), F.lit(float(label)).alias("label"), F.lit(method).alias("method"), F.lit(seed).alias("seed"), F.lit(float(kb)).alias("kb"), "estimate"
                )
                out = row if out is None else out.union(row)
    return out.crossJoin(F.broadcast(truth)).withColumn("error", metrics.relative_error("estimate", "truth"))  # one row


def _held(edges: DataFrame) -> DataFrame:
    """A made stream that several methods read: kept where there is room, made again where an executor was lost."""
    return edges.persist()


def _each(items, f) -> DataFrame:
    out = None
    for i in items:
        out = f(i) if out is None else out.union(f(i))
    return out


def moment_by_skew(spark, sf_dir, zs=(0.0, 0.5, 1.0, 1.5, 2.0), kb: float = 130, **kw) -> DataFrame:
    lines = _held(zipf_lines(spark, sf_dir))
    return _each(zs, lambda z: moment_errors(_held(zipf_edges(spark, sf_dir, z, lines=lines)), kb, z, name="zipf", **kw))


#: The stand-ins of the two real streams: many destinations per source, and few that recur often.
REAL = ("cust_supp", "supp_nation")


def moment_by_space(spark, sf_dir, views=REAL, kbs=(25, 100, 400), **kw) -> DataFrame:
    return _each(views, lambda v: _each(kbs, lambda kb: moment_errors(edge_view(spark, sf_dir, v), kb, kb, name=v, **kw)))


def sized(spark, sf_dir, z: float, size: int) -> DataFrame:
    """A Zipf stream of about ``size`` edges, fewer or more than the table has lines."""
    lines = edge_view(spark, sf_dir, "part_supp").count()
    times = max(1, -(-size // max(1, lines)))
    share = size / max(1, lines * times)
    e = zipf_edges(spark, sf_dir, z, times=times)
    return e if share >= 1 else e.where(h60("part", "seq") < int(share * (1 << 60)))


def moment_by_size(spark, sf_dir, z: float = 1.5, kb: float = 130, sizes=(10_000, 100_000, 1_000_000), **kw) -> DataFrame:
    return _each(sizes, lambda n: moment_errors(_held(sized(spark, sf_dir, z, n)), kb, n, name="zipf", **kw))


def degree_errors(edges: DataFrame, kb: float, label: float, reps: int = 10, rows: int = 5, methods=("sample", "grid", "lossy"), seed: str = "", name: str = "", records: DataFrame | None = None, met: dict | None = None) -> DataFrame:
    """(stream, label, method, seed, error): mean absolute error over the 20 largest degrees, as a share of the number of edges.

    Lossy counting gets the eps at which its entries take up the budget; that takes a few passes over the stream in order, ``records`` (made and held here if not given).
    Each row is worked out at once, so what is held for it can go.
    """
    spark = edges.sparkSession
    here = lambda df: spark.createDataFrame(df.collect(), df.schema)
    top = here(exact.top_degrees(edges, 20))
    m = here(exact.moment(edges, 1).select(F.col("m1").alias("m")))
    out = None
    for method in methods:
        own = None
        if method == "sample":
            est = degrees.sample_point(edges, top.select("src"), budgets.fit_sample(kb), "bins", "xx", seed=seed).select("src", F.col("d").alias("est"))
        elif method == "grid":
            b = budgets.fit_grid(kb, reps, rows)
            c = BitPattern(reps, family="xx", salt=seed)
            est = degrees.grid_point(degrees.grid_build(edges, rows, b, c, seed=seed), top.select("src"), rows, b, c, seed=seed).select("src", F.col("d").alias("est"))
        else:
            if records is None:
                own = _held(lossy.ordered(edges, "bits", reps, family="xx", seed=seed))
            kw = {"family": "xx", "seed": seed, "records": own if records is None else records}
            eps = lossy.fit_eps(edges, kb, "bits", reps, met=met, **kw)
            est = lossy.degrees(edges, eps, "bits", reps, **kw).select(F.col("src").cast("long").alias("src"), F.col("d").alias("est"))
        row = here(metrics.topk_degree_error(top, est, m).select(F.lit(name).alias("stream"), F.lit(float(label)).alias("label"), F.lit(method).alias("method"), F.lit(seed).alias("seed"), "error"))
        out = row if out is None else out.union(row)
        if own is not None:
            own.unpersist()
    return out


def degree_by_skew(spark, sf_dir, zs=(0.5, 1.0, 1.5, 2.0), kb: float = 175, **kw) -> DataFrame:
    lines = _held(zipf_lines(spark, sf_dir))

    def one(z):
        e = _held(zipf_edges(spark, sf_dir, z, lines=lines))
        out = degree_errors(e, kb, z, name="zipf", **kw)
        e.unpersist()
        return out

    out = _each(zs, one)
    lines.unpersist()
    return out


def degree_by_space(spark, sf_dir, views=("nation_part", "supp_nation"), kbs=(25, 100, 400), reps: int = 10, seed: str = "", **kw) -> DataFrame:
    def one(v):
        e = _held(edge_view(spark, sf_dir, v).select("src", "dst", "seq"))
        records, met = _held(lossy.ordered(e, "bits", reps, family="xx", seed=seed)), {}
        out = _each(kbs, lambda kb: degree_errors(e, kb, kb, reps, name=v, seed=seed, records=records, met=met, **kw))
        records.unpersist()
        e.unpersist()
        return out

    return _each(views, one)


def degree_by_size(spark, sf_dir, z: float = 1.2, kb: float = 175, sizes=(10_000, 100_000, 1_000_000), **kw) -> DataFrame:
    return _each(sizes, lambda n: degree_errors(_held(sized(spark, sf_dir, z, n)), kb, n, name="zipf", **kw))


def update_seconds(edges: DataFrame, kb_moment: float = 130, kb_degree: float = 175, methods=None) -> dict[str, float]:
    """Seconds per million edges to build each method's summary and to ask it once, single runs."""
    n = edges.count()
    b, k = budgets.fit_grid(kb_degree), budgets.fit_sample(kb_degree)
    c = BitPattern(10, family="xx")
    eps = (10 + 2) * 8 / (kb_degree * 1000)
    runs = {f"M_2, {name}": lambda f=f: f(edges) for name, f in moment_methods(kb_moment).items()}
    runs |= {
        "degree, grid": lambda: degrees.grid_build(edges, 5, b, c),
        "degree, lossy": lambda: lossy.build(edges, eps, family="xx"),
        "degree, sample (bins)": lambda: degrees.sample_point(edges, None, k, "bins", "xx"),
        "degree, sample (a hash per place)": lambda: degrees.sample_point(edges, None, k, "all", "xx"),
    }
    return {name: metrics.seconds_per_million(f, n) for name, f in runs.items() if methods is None or name in methods}


def matching(spark, sf_dir, second: str = "fresh") -> DataFrame:
    """src, dst in both directions: customers in two halves by a hash, matched by rank; a second matching is fresh (shifted by one) or repeats the first."""
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("k"))
    h = F.md5(F.col("k").cast("string").cast("binary"))
    order = c.select("k", F.struct(h.alias("h"), "k").alias("o"), F.lit(1).cast("long").alias("one"))
    ranked, total = running_sums(order, "o", "one", "i", F.substring(F.col("o.h"), 1, 3))  # 4096 blocks of the hash
    ranked = ranked.crossJoin(F.broadcast(total)).select("k", (F.col("i") - 1).alias("i"), F.col("total").alias("n"))  # one row
    half = F.floor(F.col("n") / 2)
    x = ranked.where(F.col("i") < half).select(F.col("k").alias("src"), F.col("i").alias("x"), half.alias("h"))
    y = ranked.where((F.col("i") >= half) & (F.col("i") < 2 * half)).select(F.col("k").alias("dst"), (F.col("i") - half).alias("y"))
    first = x.join(y, F.col("x") == F.col("y")).select("src", "dst")
    again = first if second == "repeat" else x.join(y, (F.col("x") + 1) % F.col("h") == F.col("y")).select("src", "dst")
    e = first.union(again)
    return e.union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def port_scan(spark, sf_dir, copies: int = 40) -> DataFrame:
    """nation_part with one edge of the lowest nation repeated in bulk: heavy by records, not by degree."""
    e = edge_view(spark, sf_dir, "nation_part").select("src", "dst")
    bulk = e.groupBy().agg(F.min(F.struct("src", "dst")).alias("e")).select("e.src", "e.dst")
    return e.union(bulk.select("src", "dst", F.explode(F.sequence(F.lit(1), F.lit(copies * 1000))).alias("c")).select("src", "dst"))
