"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def relative_error(estimate: str, truth: str) -> Column:
    return F.abs(F.col(estimate) - F.col(truth)) / F.col(truth)


def topk_degree_error(top: DataFrame, estimates: DataFrame, m: DataFrame) -> DataFrame:
    """One row (error): mean over ``top`` (src, d) of the absolute error of ``estimates`` (src, est), as a share of m; a node without an estimate has 0."""
    met = top.join(estimates, "src", "left").crossJoin(F.broadcast(m))  # ``top`` has k rows, m one
    return met.agg((F.avg(F.abs(F.coalesce("est", F.lit(0.0)) - F.col("d"))) / F.first("m")).alias("error"))


def band_check(found: DataFrame, truth: DataFrame, phi: float, eps: float) -> DataFrame:
    """One row: heavy nodes beyond phi + eps that are missed, and reported nodes below phi - 2 eps. ``truth`` has (src, d)."""
    m = truth.agg(F.sum("d").alias("m"))
    flagged = truth.join(found.select("src", F.lit(True).alias("hit")), "src", "left").crossJoin(F.broadcast(m))
    return flagged.agg(
        F.count_if((F.col("d") > (phi + eps) * F.col("m")) & F.col("hit").isNull()).alias("missed"),
        F.count_if((F.col("d") < (phi - 2 * eps) * F.col("m")) & F.col("hit")).alias("false_reports"),
        F.count_if(F.col("hit")).alias("reported"),
    )


def coverage(runs: list[float], truth: float, eps: float) -> float:
    """Share of runs within a relative error of eps."""
    return sum(abs(x - truth) <= eps * truth for x in runs) / len(runs)


def growth_slope(rows: DataFrame, size: str, error: str) -> DataFrame:
    """Exponent of the error's growth with size, by regression of logarithms."""
    return rows.where(f"{error} > 0").agg(F.regr_slope(F.log(error), F.log(size)).alias("slope"))


def variance_audit(degrees: DataFrame, k: int = 2) -> DataFrame:
    """One row: mean and variance of the full-degree estimator over a uniform edge, and both sides of the moment inequality behind its bound."""
    d = F.col("d").cast("double")
    s = degrees.agg(F.count("*").alias("n"), *[F.sum(F.pow(d, j)).alias(f"m{j}") for j in sorted({1, k, 2 * k - 1})])
    n = F.col("n")
    return s.select(
        F.col(f"m{k}").alias("mean"),
        (F.col("m1") * F.col(f"m{2 * k - 1}") - F.col(f"m{k}") * F.col(f"m{k}")).alias("variance"),
        (F.col("m1") * F.col(f"m{2 * k - 1}")).alias("left_side"),
        (F.pow(n, 1 - 1 / k) * F.col(f"m{k}") * F.col(f"m{k}")).alias("right_side"),
    )


def range_error(estimate: float, truth: float, m: float) -> float:
    return abs(estimate - truth) / m


def rank_error(edges: DataFrame, node: int, phi: float) -> DataFrame:
    """Distance of a reported quantile node's rank from phi, as a share of the edges."""
    d = edges.select("src", "dst").distinct()
    return d.agg(F.abs(F.count_if(F.col("src") <= node) / F.count("*") - phi).alias("error"))


def timed(f: Callable[[], DataFrame]) -> float:
    """Seconds to run a plan to its end, without its rows reaching the driver."""
    t = time.time()
    f().write.format("noop").mode("overwrite").save()
    return time.time() - t


def seconds_per_million(f: Callable[[], DataFrame], edges: int) -> float:
    return timed(f) / max(1, edges) * 1e6


def space_bytes(summary: DataFrame) -> int:
    """Bytes of a summary's rows at 8 a number and array element, and the length of text and sketches."""
    kinds = {"string": F.octet_length, "binary": F.octet_length}
    cost = F.lit(0)
    for f in summary.schema.fields:
        kind = f.dataType.typeName()
        one = F.lit(8) * F.size(F.col(f.name)) if kind == "array" else kinds[kind](F.col(f.name)) if kind in kinds else F.lit(8)
        cost = cost + F.coalesce(one, F.lit(0))
    return int(summary.agg(F.coalesce(F.sum(cost), F.lit(0)).alias("n")).first()["n"])


def entry_count(summary: DataFrame) -> int:
    return summary.count()
