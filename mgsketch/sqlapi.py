"""SQL surface: functions and views for users who write SQL."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from .functions.hashing import TOP, hashes_local
from .operators.counters import PHI, local_bits, local_size
from .operators.ranges import dyadic_cover
from .sources.edges import VIEWS, edge_view


@pandas_udf("double")
def mg_size(bits: pd.Series) -> pd.Series:
    """Estimate of a bit-pattern counter given as an array of bitmaps."""
    low = lambda b: min((~int(b) & (int(b) + 1)).bit_length() - 1, TOP)
    return bits.map(lambda a: None if a is None else 0.0 if not any(a) else 2.0 ** (sum(map(low, a)) / len(a)) / PHI)


@udtf(returnType="level int, block long")
class MgDyadicCover:
    """SELECT * FROM mg_dyadic_cover(lo, hi, bits)"""

    def eval(self, lo: int, hi: int, bits: int):
        yield from dyadic_cover(lo, hi, bits)


@pandas_udf("double")
def mg_distinct(values: pd.Series) -> float:
    """A grouped aggregate: the bit-pattern estimate (10 bitmaps) of the number of different values. For SQL users; the column form merges before the shuffle, this one does not."""
    bits = [0] * 10
    for v in values.dropna().unique():
        bits = [a | b for a, b in zip(bits, local_bits(10, v), strict=True)]
    return local_size(bits)


def per_source(edges: DataFrame, f: Callable[[pd.DataFrame], pd.DataFrame], schema: str) -> DataFrame:
    """``f`` on each source's distinct edges (src, dst), by applyInPandas. Repeats are dropped before the shuffle; a source must fit into a task's memory."""
    return edges.select("src", "dst").distinct().groupBy("src").applyInPandas(f, schema)


@udtf(returnType="grp int, place int, h long")
class MgMinwiseRows:
    """SELECT e.src, e.dst, r.* FROM edges e, LATERAL mg_minwise_rows(e.src, e.dst, places, groups) r: the place and the hash of an edge in each group, as the sampler ``bins`` has them."""

    def eval(self, src, dst, places: int, groups: int):
        for g, h in enumerate(hashes_local("b", groups, src, dst)):
            yield g, h % places, h


def register(spark: SparkSession, sf_dir: str | None = None, views: list[str] | None = None) -> None:
    """mg_size(bits), mg_distinct(values), mg_rho(x), mg_dyadic_cover(lo, hi, bits), mg_minwise_rows(src, dst, places, groups) and, with a folder of tables, a temporary view mg_<key> per edge view."""
    spark.udf.register("mg_size", mg_size)
    spark.udf.register("mg_distinct", mg_distinct)
    spark.udtf.register("mg_dyadic_cover", MgDyadicCover)
    spark.udtf.register("mg_minwise_rows", MgMinwiseRows)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION mg_rho(x BIGINT) RETURNS INT RETURN least(bit_count((x & -x) - 1), {TOP})")
    for key in views or (list(VIEWS) if sf_dir else []):
        edge_view(spark, sf_dir, key).createOrReplaceTempView(f"mg_{key}")


__all__ = ["MgDyadicCover", "MgMinwiseRows", "mg_distinct", "mg_size", "per_source", "register"]
