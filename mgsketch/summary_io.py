"""Summaries as Parquet with their parameters beside them; unequal parameters do not merge."""

from __future__ import annotations

import json
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.merge import same_parameters


def save(summary: DataFrame, path: str, params: dict, sketch_id: str, partition_by: Sequence[str] = ()) -> None:
    """Appends one summary; partitions by sketch and, where asked, by level, which queries of a tree then prune."""
    spark = summary.sparkSession
    summary.withColumn("sketch_id", F.lit(sketch_id)).write.mode("append").partitionBy("sketch_id", *partition_by).parquet(f"{path}/rows")
    spark.createDataFrame([(sketch_id, json.dumps(params, sort_keys=True))], "sketch_id string, params string").write.mode("append").parquet(f"{path}/params")


def load(spark: SparkSession, path: str, sketch_ids: Sequence[str] | None = None) -> tuple[DataFrame, dict]:
    """Rows of the summaries and their common parameters."""
    known = spark.read.parquet(f"{path}/params")
    if sketch_ids is not None:
        known = known.where(F.col("sketch_id").isin(*sketch_ids))
    params = same_parameters(*[json.loads(r["params"]) for r in known.select("params").distinct().collect()])  # one row, or an error
    rows = spark.read.parquet(f"{path}/rows")
    return (rows if sketch_ids is None else rows.where(F.col("sketch_id").isin(*sketch_ids))), params
