"""Inserts and deletes: linear counters in the grid. Replays count twice here, so streams need exactly-once delivery."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .counters import Linear
from .degrees import _cells


def grid_signed(edges: DataFrame, rows: int, buckets: int, reps: int = 10, family: str = "md5") -> DataFrame:
    """(row, bucket, rep, bit, cnt, fp) from edges with ``op`` +1 or -1; what was inserted and deleted leaves nothing."""
    cells = edges.select("src", "dst", "op", _cells(rows, buckets).alias("c")).select("c.*", "dst", "op")
    return Linear(reps, family).build(cells, ["row", "bucket"], ["dst"])


def grid_signed_point(grid: DataFrame, nodes: DataFrame, rows: int, buckets: int, reps: int = 10) -> DataFrame:
    size = Linear(reps).sizes(grid, ["row", "bucket"])
    probes = nodes.select("src", _cells(rows, buckets).alias("c")).select("src", "c.*")
    return probes.join(F.broadcast(size), ["row", "bucket"], "left").groupBy("src").agg(F.min(F.coalesce("size", F.lit(0.0))).alias("d"))


def net_edges(edges: DataFrame) -> DataFrame:
    return edges.groupBy("src", "dst").agg(F.sum("op").alias("net")).where("net != 0").select("src", "dst")
