"""Merging summaries of several sites. All keep their parameters beside them; unequal ones do not merge."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .counters import BitPattern
from .moments import estimator, sample, sampled_degrees


def same_parameters(*params: dict) -> dict:
    if any(p != params[0] for p in params[1:]):
        raise ValueError(f"summaries with different parameters do not merge: {params}")
    return params[0]


def _all(parts: Sequence[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def merge_bits(parts: Sequence[DataFrame], keys: Sequence[str], counter: BitPattern) -> DataFrame:
    """Grids, trees and paired counters: matching cells are united."""
    return counter.merge(_all(parts), keys)


def merge_minwise(parts: Sequence[DataFrame]) -> DataFrame:
    """Edge samples: the lower hash of each place."""
    p = F.min(F.struct("h", "seq", "src", "dst")).alias("p")
    return _all(parts).groupBy("grp", "place").agg(p).select("grp", "place", "p.h", "p.seq", "p.src", "p.dst")


def suffix_state(edges: DataFrame, places: int, groups: int, sampler: str = "bins", family: str = "md5", cap: int | None = None, reps: int = 20) -> DataFrame:
    """(grp, place, h, src, items, b0..): one site's estimators, with the neighbours that it saw from its own sampling point on:
    the first ``cap`` (all, without a cap) as a list, the others in a bitmap counter."""
    counter = BitPattern(reps, family=family)
    picks = sample(edges, places, groups, sampler, family)
    few = F.broadcast(picks.select("grp", "place", F.col("src").alias("v"), F.col("seq").alias("at")))  # one row per place
    seen = edges.select("src", "dst", F.col("seq").alias("s")).join(few, (F.col("src") == F.col("v")) & (F.col("s") >= F.col("at")))
    first = seen.groupBy("grp", "place", "dst").agg(F.min("s").alias("first"))
    ranked = first.withColumn("n", F.row_number().over(Window.partitionBy("grp", "place").orderBy("first", "dst")))
    listed = F.lit(True) if cap is None else F.col("n") <= cap
    hashed = ranked.withColumn("listed", listed).select("grp", "place", "listed", "dst", *[b.alias(c) for b, c in zip(counter.bits(["dst"]), counter.columns, strict=True)])
    state = hashed.groupBy("grp", "place").agg(
        F.collect_set(F.when(F.col("listed"), F.col("dst"))).alias("items"),
        *[F.coalesce(F.bit_or(F.when(~F.col("listed"), F.col(c))), F.lit(0).cast("long")).alias(c) for c in counter.columns],
    )
    return picks.join(state, ["grp", "place"]).select("grp", "place", "h", "src", "items", *counter.columns)


def merge_suffix(parts: Sequence[DataFrame], cap: int | None = None) -> DataFrame:
    """The lower minimum wins a place; equal ones unite their lists and their counters, and what a united list has beyond ``cap`` goes into the counter. What a losing site
    saw of the winner's node is lost, since that site never kept it: the result can be smaller than that of one site that saw everything."""
    rows = _all(parts)
    counter = BitPattern(sum(c[:1] == "b" and c[1:].isdigit() for c in rows.columns) or 1)
    columns = [c for c in counter.columns if c in rows.columns]
    low = rows.groupBy("grp", "place").agg(F.min("h").alias("h"))
    united = rows.join(low, ["grp", "place", "h"]).groupBy("grp", "place", "h", "src").agg(
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"), *[F.bit_or(c).alias(c) for c in columns]
    )
    if cap is None or not columns:
        return united
    kept, rest = F.slice("items", 1, cap), F.slice("items", cap + 1, F.greatest(F.size("items"), F.lit(1)))
    over = united.select("grp", "place", F.explode(rest).alias("dst"))
    more = counter.build(over, ["grp", "place"], ["dst"]).select("grp", "place", *[F.col(c).alias(f"o_{c}") for c in columns])
    return united.join(more, ["grp", "place"], "left").select(
        "grp", "place", "h", "src", kept.alias("items"), *[F.col(c).bitwiseOR(F.coalesce(f"o_{c}", F.lit(0).cast("long"))).alias(c) for c in columns]
    )


def suffix_size(rows: DataFrame) -> DataFrame:
    """(grp, place, src, d): degrees of merged estimators, list and counter together."""
    columns = [c for c in rows.columns if c[:1] == "b" and c[1:].isdigit()]
    many = BitPattern(len(columns)).size() if columns else F.lit(0.0)
    return rows.select("grp", "place", "src", (F.size("items") + many).alias("d"))


def merge_two_round(sites: Sequence[DataFrame], places: int, groups: int, k: int = 2, family: str = "md5") -> DataFrame:
    """(grp, place, h, src, x per edge): samples merge first; then every site reports its neighbours of the winners, so nothing is lost."""
    winners = merge_minwise([sample(s, places, groups, "bins", family) for s in sites])
    d = sampled_degrees(_all([s.select("src", "dst", "seq") for s in sites]), winners, "full")
    return d.select("grp", "place", "h", "src", "d", estimator("full", k).alias("x"))
