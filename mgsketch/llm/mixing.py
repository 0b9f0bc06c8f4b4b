"""Mixing sources to target weights by weighted fair queueing.

Targets: a budget is shared by weight; a source stops at ``repeats`` times its own size and the excess is
shared again among the rest (found in closed form from the sources sorted by size over weight). Each source's
documents are shuffled by a hash; a copy's virtual finish time is the source's words up to its end, over the
source's target. All copies are range-sorted by that time and cut where the running total of words would pass the budget.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import running_sums, table, written

#: The weights that sources take in turn, in order of their names.
WEIGHTS = (5, 2, 1)
SHARE = 1.5
REPEATS = 2


def word_count(text: str) -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def source_targets(sized: DataFrame, weights=WEIGHTS, share: float = SHARE, repeats: int = REPEATS) -> DataFrame:
    """source, pos, source_size, target for each source of ``sized`` (source, size); one row per source throughout."""
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*[F.lit(x) for x in weights]), ((F.col("pos") - 1) % len(weights) + 1).cast("int"))
    ranked = sums.withColumn("pos", F.row_number().over(by_name)).withColumn("w", w)
    whole = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    fill = Window.orderBy(F.col("source_size") * repeats / F.col("w"), "pos")
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    level = (
        ranked.withColumn("budget", F.sum("source_size").over(whole) * F.lit(share))
        .withColumn("all_w", F.sum("w").over(whole))
        .withColumn("done", F.coalesce(F.sum(F.col("source_size") * repeats).over(before), F.lit(0)))
        .withColumn("done_w", F.coalesce(F.sum("w").over(before), F.lit(0)))
        .withColumn("lam", (F.col("budget") - F.col("done")) / (F.col("all_w") - F.col("done_w")))
        .withColumn("fits", F.col("lam") * F.col("w") <= F.col("source_size") * repeats)
    )
    first = F.min(F.when(F.col("fits"), F.col("lam"))).over(whole)
    return level.withColumn("level", F.min(F.when(F.col("fits"), F.struct("done_w", "lam"))).over(whole)["lam"]).select(
        "source", "pos", "source_size",
        F.least((F.col("source_size") * repeats).cast("double"), F.coalesce("level", first) * F.col("w")).alias("target"),
    )


def mix_sources(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, repeats: int = REPEATS) -> DataFrame:
    """doc_id, size, source_size, target, taken for each document of ``docs`` (doc_id, text, source).

    A null text has size 0; a null source is a source of its own, named last. Documents without words are taken
    0 times. Equal hashes are ordered by doc_id and size; rows equal in all of these are interchangeable.
    An empty table gives an empty result. Extra columns of ``docs`` are not read.
    """
    sized = written(
        docs.select("doc_id", "source", word_count("text").alias("size"))
        .withColumn("h", F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")))
    )
    targets = written(source_targets(sized, weights, share, repeats))
    placed = running_sums(sized, ["source"], ["h", "doc_id", "size"], "size", "before")
    placed = written(
        placed.withColumnRenamed("source", "__s")
        .join(targets, F.col("__s").eqNullSafe(F.col("source")))
        .select("doc_id", "h", "size", "before", "pos", "source_size", "target")
    )
    queued = placed.where("size > 0").select("*", F.explode(F.sequence(F.lit(0), F.lit(repeats - 1))).alias("copy"))
    finish = ((F.col("source_size") * F.col("copy") + F.col("before") + F.col("size")) / F.col("target"))
    order = ["finish", "pos", "copy", "h", "doc_id", "size"]
    timed = written(queued.select(finish.alias("finish"), "pos", "copy", "h", "doc_id", "size"))
    served = running_sums(timed, [], order, "size", "served")
    budget = targets.agg(F.sum("source_size").alias("all")).select((F.coalesce("all", F.lit(0)) * F.lit(share)).alias("budget"))
    cut = (
        served.join(budget, F.col("served") + F.col("size") > F.col("budget"))
        .agg(F.min(F.struct(*order)).alias("cut"))
    )
    final = placed.join(F.broadcast(cut))  # one row
    taken = F.lit(0).cast("long")
    for c in range(repeats):
        own = F.struct(
            ((F.col("source_size") * c + F.col("before") + F.col("size")) / F.col("target")).alias("finish"),
            "pos", F.lit(c).alias("copy"), "h", "doc_id", "size",
        )
        taken += F.when((F.col("size") > 0) & (F.col("cut").isNull() | (own < F.col("cut"))), F.col("size")).otherwise(0)
    return final.select("doc_id", "size", "source_size", "target", taken.alias("taken"))


def op10_mix_sources(spark, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents"))


OP10_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, '')) AS h FROM documents),
sums AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
ranked AS (
  SELECT *, CASE (pos - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w
  FROM (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS pos FROM sums)),
filled AS (
  SELECT *, (sum(source_size) OVER ())::DOUBLE * 1.5 AS budget, (sum(w) OVER ())::DOUBLE AS all_w,
    coalesce(sum(source_size * 2) OVER o, 0)::DOUBLE AS done, coalesce(sum(w) OVER o, 0)::DOUBLE AS done_w
  FROM ranked WINDOW o AS (ORDER BY (source_size * 2)::DOUBLE / w, pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
lv AS (
  SELECT arg_min((budget - done) / (all_w - done_w), done_w) AS lam FROM filled
  WHERE (budget - done) / (all_w - done_w) * w <= source_size * 2),
targets AS (SELECT source, pos, source_size, least((source_size * 2)::DOUBLE, lam * w) AS target FROM ranked, lv),
placed AS (
  SELECT s.doc_id, s.h, s.size, t.pos, t.source_size, t.target,
    (sum(s.size) OVER (PARTITION BY t.pos ORDER BY s.h, s.doc_id, s.size ROWS UNBOUNDED PRECEDING))::BIGINT AS upto
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source),
queued AS (
  SELECT *, (source_size * copy + upto)::DOUBLE / target AS finish
  FROM placed, (VALUES (0), (1)) c(copy) WHERE size > 0),
served AS (
  SELECT *, sum(size) OVER (ORDER BY finish, pos, copy, h, doc_id, size ROWS UNBOUNDED PRECEDING) AS words FROM queued),
used AS (
  SELECT pos, h, doc_id, sum(size)::BIGINT AS taken FROM served
  WHERE words <= (SELECT sum(source_size) * 1.5 FROM targets) GROUP BY pos, h, doc_id)
SELECT p.doc_id, p.size, p.source_size, p.target, coalesce(u.taken, 0)::BIGINT AS taken
FROM placed p LEFT JOIN used u ON p.pos = u.pos AND p.h = u.h AND p.doc_id IS NOT DISTINCT FROM u.doc_id
"""
