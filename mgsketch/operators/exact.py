"""Exact answers: ground truth for every sketch, and the only way for measures that need linear space.

Distinct edges are found first, by a two-phase aggregate on (src, dst), so a node with most of the edges is still
spread over all tasks; degrees are then counts of small rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.prefix import running_sums
from ..sources.edges import sql as view_sql


def degrees(edges: DataFrame) -> DataFrame:
    """(src, d): distinct neighbours of each node."""
    return edges.select("src", "dst").distinct().groupBy("src").agg(F.count("*").alias("d"))


def moment(edges: DataFrame, k: int) -> DataFrame:
    """One row: sum of d^k, as a long up to k = 2 and as decimal(38,0) beyond; k = 0 counts the nodes with an edge."""
    d = F.col("d") if k <= 2 else F.col("d").cast("decimal(19,0)")
    power = F.lit(1).cast("long")
    for i in range(k):
        power = d if i == 0 else (power * d).cast("long" if k <= 2 else "decimal(38,0)")
    return degrees(edges).agg(F.coalesce(F.sum(power), F.lit(0)).cast("long" if k <= 2 else "decimal(38,0)").alias(f"m{k}"))


def degree_values(edges: DataFrame) -> DataFrame:
    """One row: how many different degrees occur."""
    return degrees(edges).agg(F.countDistinct("d").alias("n_values"))


def top_degrees(edges: DataFrame, k: int = 20) -> DataFrame:
    return degrees(edges).orderBy(F.desc("d"), "src").limit(k)


def heavy(edges: DataFrame, phi: float) -> DataFrame:
    """Nodes with at least the share phi of all distinct edges."""
    d = degrees(edges)
    return d.crossJoin(F.broadcast(d.agg(F.sum("d").alias("m")))).where(F.col("d") >= F.col("m") * F.lit(phi)).select("src", "d")  # m is one row


def range_sum(edges: DataFrame, lo: int, hi: int) -> DataFrame:
    return edges.where(F.col("src").between(lo, hi)).select("src", "dst").distinct().agg(F.count("*").alias("range_sum"))


def range_union(edges: DataFrame, lo: int, hi: int) -> DataFrame:
    return edges.where(F.col("src").between(lo, hi)).agg(F.countDistinct("dst").alias("range_union"))


def range_many(edges: DataFrame, width: int) -> DataFrame:
    """Sum and union for every block of ``width`` identifiers."""
    block = F.floor(F.col("src") / width).cast("long")
    return edges.select(block.alias("block"), "src", "dst").distinct().groupBy("block").agg(F.count("*").alias("range_sum"), F.countDistinct("dst").alias("range_union"))


def quantiles(edges: DataFrame, phis: list[float]) -> DataFrame:
    """(phi, node): the smallest node up to which the share phi of all distinct edges starts.

    Degrees are summed in blocks of nodes side by side; only block totals meet in one place.
    """
    spark = edges.sparkSession
    cum, m = running_sums(degrees(edges), "src", "d", "upto")
    want = spark.createDataFrame([(float(p),) for p in phis], "phi double").crossJoin(m)
    return cum.join(F.broadcast(want), F.col("upto") >= F.col("phi") * F.col("total")).groupBy("phi").agg(F.min("src").alias("node"))  # one row per phi


def degree_percentiles(edges: DataFrame, phis: list[float]) -> DataFrame:
    return degrees(edges).agg(*[F.percentile("d", p).alias(f"p{round(p * 100)}") for p in phis])


def window_moment(edges: DataFrame, w: int) -> DataFrame:
    """M_2 over the last w positions."""
    last = edges.agg(F.max("seq").alias("now"))
    inside = edges.join(F.broadcast(last), F.col("seq") > F.col("now") - w)  # one row
    return moment(inside, 2)


def net_degrees(edges: DataFrame) -> DataFrame:
    """Degrees over edges whose inserts and deletes do not cancel."""
    return edges.groupBy("src", "dst").agg(F.sum("op").alias("net")).where("net != 0").groupBy("src").agg(F.count("*").alias("d"))


def degrees_sql(view: str) -> str:
    return f"(SELECT src, count(DISTINCT dst) AS d FROM {view_sql(view)} GROUP BY src)"
