"""Corpus pipeline: language, near duplicates, repeated passages, mixing, packing.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes each result as Parquet in the shared
folder and reads it again as the next stage's documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mgsketch.llm import langid, minhash, mixing, packing, suffix
from mgsketch.llm.common import discard, table, written
from mgsketch.runtime import ship

#: A text whose likeliest language is less probable than this has no language that the model knows.
LEAST_PROBABLE = 0.4


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a recognised language. Rejected: null texts, texts without a letter, and those of no likely language.

    If no row has a language to learn from, texts with a letter stay.
    """
    ship(spark)
    model = langid.fit(langid.training_rows(docs))
    judged = langid.predictions(docs, model, docs.columns, "__lang", "__p")
    known = (F.col("__lang") != "und") & (F.col("__p") >= LEAST_PROBABLE)
    return judged.where(known if model.langs else F.col("text").rlike(r"\p{L}")).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates (five-word shingles, similarity of at least 0.8): the one with the smallest id.

    Of rows that repeat that id one stays; rows without an id stay.
    """
    ship(spark)
    groups = minhash.near_duplicates(docs, num=80, den=100)
    gone = groups.where("not kept").select("doc_id").distinct()
    stay = docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    repeats = groups.where("kept and doc_id is not null").groupBy("doc_id").count().where("count > 1").limit(1).count()
    if not repeats:
        return stay
    named = stay.where("doc_id is not null").groupBy("doc_id").agg(F.min(F.struct(*[c for c in docs.columns if c != "doc_id"])).alias("__r"))
    return named.select("doc_id", "__r.*").select(*docs.columns).union(stay.where("doc_id is null"))


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the strings of 100 bytes that start earlier in the corpus; a document of which nothing is left goes."""
    ship(spark)
    return suffix.without_repeats(docs).where("text is null or text != ''")


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them: not at all, once or twice."""
    ship(spark)
    taken = mixing.mix_sources(docs).where("size > 0").groupBy("doc_id", "size").agg(
        F.sum("taken").alias("__taken"), F.count("*").alias("__rows")
    )
    sized = docs.withColumn("__size", mixing.word_count("text"))
    met = sized.join(  # texts pass by a table of figures, unsorted
        taken.withColumnsRenamed({"doc_id": "__id", "size": "__n"}).hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__size") == F.col("__n"))
    )
    copies = F.round(F.col("__taken") / F.col("__n") / F.col("__rows")).cast("int")
    return met.select(*docs.columns, copies.alias("__copies")).where("__copies > 0").select(
        *docs.columns, F.explode(F.array_repeat(F.lit(0), F.col("__copies"))).alias("__copy")
    ).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 2048 tokens with their sequence and place, as ``packing.pack`` gives them."""
    ship(spark)
    return packing.pack(docs)


STAGES = [
    ("language_id", identify_language),
    ("minhash_near_dedup", drop_near_duplicates),
    ("suffix_array_dedup", drop_repeated_passages),
    ("mix_sources", mix),
    ("best_fit_packing", pack),
]

#: Language, near-duplicate classes and tokens have no SQL form; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = before = None
    for _, stage in STAGES[:-1]:
        docs = written(stage(spark, table(spark, sf_dir, "documents") if docs is None else docs, sf_dir))
        if before is not None:
            discard(before)
        before = docs
    return STAGES[-1][1](spark, docs, sf_dir)
