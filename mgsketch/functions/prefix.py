"""Running sums over a numeric key without a global window."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Blocks that a table is cut into; only their totals meet in one place.
BLOCKS = 64


def block_of(df: DataFrame, key: str, blocks: int = BLOCKS):
    """The number of approximate quantiles of ``key`` below it: blocks of about equal numbers of keys, in order."""
    cuts = df.agg(F.percentile_approx(key, [i / blocks for i in range(1, blocks)], 1000)).first()[0] or []
    out = F.lit(0)
    for c in sorted(set(cuts)):
        out = out + (F.col(key) > F.lit(c)).cast("int")
    return out


def running_sums(df: DataFrame, key: str, value: str, out: str, block=None) -> tuple[DataFrame, DataFrame]:
    """``df`` with ``out``, the sum of ``value`` up to and with its row by ``key`` (unique), and one row (total).

    Blocks sum side by side. ``block`` is a column that cuts the keys in order, by default by their quantiles.
    """
    dealt = df.withColumn("__block", block_of(df, key) if block is None else block)
    w = Window.partitionBy("__block").orderBy(key)
    totals = dealt.groupBy("__block").agg(F.sum(value).alias("__total"))
    before = Window.orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select("__block", F.sum("__total").over(before).alias("__before"))  # one row per block
    local = dealt.withColumn(out, F.sum(value).over(w)).join(F.broadcast(base), "__block")
    summed = local.withColumn(out, F.when(F.col("__before").isNull(), F.col(out)).otherwise(F.col("__before") + F.col(out))).drop("__block", "__before")
    return summed, totals.agg(F.sum("__total").alias("total"))
