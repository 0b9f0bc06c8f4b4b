"""Cascaded aggregates P(Q): Q over each source's record counts per destination, P over the vector of Q's.

``exact`` runs all sixteen. ``sketch`` runs those that small space allows; for the others it refuses and says why.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import poly_hash, poly_sign
from . import degrees, moments

OUTER = ("F0", "F1", "F2", "Freq")
INNER = ("F0", "F1", "F2", "L2")
_LINEAR = "the number of different values needs space in proportion to the number of sources; use method='exact'"
_OPEN = "no small summary is known for this pair; use method='exact'"


def _inner(q: str) -> Column:
    f = F.col("f")
    return {"F0": F.count("*"), "F1": F.sum("f"), "F2": F.sum(f * f), "L2": F.sqrt(F.sum(f * f))}[q].alias("q")


def vector(edges: DataFrame, q: str) -> DataFrame:
    return edges.groupBy("src", "dst").agg(F.count("*").alias("f")).groupBy("src").agg(_inner(q))


def _exact(edges: DataFrame, p: str, q: str, phi: float) -> DataFrame:
    v = vector(edges, q)
    if p == "Freq":
        total = v.agg(F.sum("q").alias("total"))
        return v.crossJoin(F.broadcast(total)).where(F.col("q") > F.col("total") * phi).select("src", F.round(F.col("q").cast("double"), 6).alias("q"))
    # square roots of whole numbers are equal where the numbers are, so values of L2 can be told apart by themselves
    value = F.col("q")
    out = {"F0": F.countDistinct("q"), "F1": F.sum(value), "F2": F.sum(value * value)}[p]
    return v.agg(F.round(out.cast("double"), 4).alias("value"))


def _records_squared(edges: DataFrame, by: list[str], width: int, turns: int) -> DataFrame:
    """Sum of squared record counts over groups ``by``: signed sums in hashed cells, squared; the median over turns."""
    from ..functions.hashing import h60

    key = (h60("cell", *by) % 2147483629).alias("x")
    rows = edges.select(key).select("x", F.explode(F.array(*[
        F.struct(F.lit(t).alias("turn"), poly_hash("x", f"c{t}", width).alias("cell"), (poly_sign("x", f"g{t}") * 2 - 1).alias("sign")) for t in range(turns)
    ])).alias("c"))
    cells = rows.groupBy("c.turn", "c.cell").agg(F.sum("c.sign").alias("s"))
    return cells.groupBy("turn").agg(F.sum(F.col("s") * F.col("s")).alias("x")).agg(F.percentile("x", 0.5).alias("value"))


def cascade(edges: DataFrame, p: str, q: str, phi: float = 0.05, method: str = "exact") -> DataFrame:
    """One row (value), or for Freq the sources (src, q) whose Q exceeds the share phi of all Q's."""
    if p not in OUTER or q not in INNER:
        raise ValueError(f"P is one of {OUTER}, Q one of {INNER}")
    if method == "exact":
        return _exact(edges, p, q, phi)
    if p == "F0":
        raise ValueError(f"F0({q}): {_LINEAR}")
    if (p, q) in (("F1", "L2"), ("F2", "F2"), ("Freq", "L2")):
        raise ValueError(f"{p}({q}): {_OPEN}")
    if (p, q) == ("F1", "F0"):
        return moments.edge_count(edges).select(F.col("m").alias("value"))
    if (p, q) == ("F1", "F1"):
        return edges.agg(F.count("*").cast("double").alias("value"))
    if (p, q) in (("F1", "F2"), ("F2", "L2")):
        return _records_squared(edges, ["src", "dst"], 256, 5)
    if (p, q) == ("F2", "F1"):
        return _records_squared(edges, ["src"], 256, 5)
    if (p, q) == ("F2", "F0"):
        return moments.moment(edges, 2, sampler="bins", rank="full").select(F.col("estimate").alias("value"))
    if q == "F0":
        return degrees.heavy_batch(edges, phi, "grid").select("src", F.col("d").alias("q"))
    return degrees.heavy_records_grid(edges, phi, squared=q == "F2")
