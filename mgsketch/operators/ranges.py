"""Distinct sums and unions over ranges of identifiers, by a tree of grids over aligned power-of-two blocks.

A level whose blocks fit into a grid row is stored by block number, without a hash and so without collisions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import poly_hash, poly_hash_sql
from .counters import BitPattern
from .moments import edge_count, sample


def dyadic_cover(lo: int, hi: int, bits: int) -> list[tuple[int, int]]:
    """(level, block) of the fewest aligned blocks that make up [lo, hi]; at most two per level."""
    if not 0 <= lo <= hi < 1 << bits:
        raise ValueError(f"[{lo}, {hi}] is not a range within {bits} bits")
    out = []
    while lo <= hi:
        level = min((lo & -lo).bit_length() - 1 if lo else bits, (hi - lo + 1).bit_length() - 1)
        out.append((level, lo >> level))
        lo += 1 << level
    return out


def _bucket(level: int, bits: int, buckets: int, row: int):
    block = F.shiftright(F.col("src").cast("long"), level)
    return (block if 1 << (bits - level) <= buckets else poly_hash(block, f"t{level}/{row}", buckets)).cast("int")


def bucket_sql(block: str, level: int, bits: int, buckets: int, row: int) -> str:
    return f"({block})" if 1 << (bits - level) <= buckets else poly_hash_sql(block, f"t{level}/{row}", buckets)


def key_bits(edges: DataFrame, least: int = 1) -> int:
    """The bits that the largest source needs, ``least`` at least: one aggregate over the edges."""
    return max(least, int(edges.agg(F.max("src")).first()[0] or 0).bit_length())


def tree_build(edges: DataFrame, bits: int, rows: int = 3, buckets: int = 64, counter=None, value: str = "dst", forest: bool = False) -> DataFrame:
    """(level, row, bucket, summary) for levels 0 to ``bits``. ``value='pair'`` for sums, ``'dst'`` for unions.

    Rows are hashed once and folded per source before the levels multiply them: levels x rows x sources at most, not records.
    A source outside ``bits`` would be left out of every total that is read from block 0 of the top level, so it is an error; ``key_bits`` gives enough.
    ``forest`` takes any source: larger ones make more blocks, down from more roots, and every edge is in each level.
    """
    if not forest:
        fits = F.shiftright(F.col("src").cast("long"), bits) == 0
        edges = edges.where(F.assert_true(fits, F.lit(f"a source does not fit into {bits} bits")).isNull())
    counter = counter or BitPattern(10)
    cells = F.array(*[
        F.struct(F.lit(v).alias("level"), F.lit(r).alias("row"), _bucket(v, bits, buckets, r).alias("bucket")) for v in range(bits + 1) for r in range(rows)
    ])
    return counter.spread(edges.select("src", "dst"), cells, ["level", "row", "bucket"], ["dst"] if value == "dst" else ["src", "dst"])


def _probes(spark, ranges: list[tuple[int, int]], bits: int, rows: int, buckets: int) -> DataFrame:
    pieces = [(i, n, v, a) for i, (lo, hi) in enumerate(ranges) for n, (v, a) in enumerate(dyadic_cover(lo, hi, bits))]
    cover = spark.createDataFrame(pieces, "range int, piece int, level int, block long")
    per = F.explode(F.array(*[F.struct(F.lit(r).alias("row")) for r in range(rows)]))
    bucket = F.lit(None).cast("int")
    for v in range(bits + 1):
        for r in range(rows):
            b = F.col("block") if 1 << (bits - v) <= buckets else poly_hash("block", f"t{v}/{r}", buckets)
            bucket = F.when((F.col("level") == v) & (F.col("row") == r), b.cast("int")).otherwise(bucket)
    return cover.select("range", "piece", "level", "block", per.alias("c")).select("range", "piece", "level", "block", "c.row").withColumn("bucket", bucket)


def range_query(tree: DataFrame, ranges: list[tuple[int, int]], bits: int, rows: int = 3, buckets: int = 64, counter=None, combine: str = "merge") -> DataFrame:
    """(range, estimate) for each of ``ranges``.

    ``merge`` unites the cells of the pieces row by row and takes the least size; right for sums and unions. ``add`` takes the least size per piece and adds; for sums only.
    """
    counter = counter or BitPattern(10)
    probes = F.broadcast(_probes(tree.sparkSession, ranges, bits, rows, buckets))  # at most two pieces per level and range
    met = tree.join(probes, ["level", "row", "bucket"])
    if combine == "merge":
        whole = counter.merge(met, ["range", "row"]).select("range", "row", counter.size().alias("size"))
        out = whole.groupBy("range").agg(F.min("size").alias("estimate"))
    else:
        piece = met.select("range", "piece", counter.size().alias("size")).groupBy("range", "piece").agg(F.min("size").alias("size"))
        out = piece.groupBy("range").agg(F.sum("size").alias("estimate"))
    names = probes.select("range").distinct()
    return names.join(out, "range", "left").select("range", F.coalesce("estimate", F.lit(0.0)).alias("estimate"))


def range_sum(tree, lo, hi, bits, combine="merge", **kw):
    return range_query(tree, [(lo, hi)], bits, combine=combine, **kw)


def range_union(tree, lo, hi, bits, **kw):
    return range_query(tree, [(lo, hi)], bits, combine="merge", **kw)


def range_sample(edges: DataFrame, lo: int, hi: int, places: int = 512, family: str = "md5") -> DataFrame:
    """The share of sampled edges in the range, times the number of edges: unbiased for the sum, a rough guess for the union."""
    picks = sample(edges.select("src", "dst"), places, 1, "bins", family)
    share = picks.agg((F.count_if(F.col("src").between(lo, hi)) / F.count("*")).alias("share"))
    return share.crossJoin(edge_count(edges, BitPattern(20, family=family))).select((F.col("share") * F.col("m")).alias("estimate"))


def range_lossy(edges: DataFrame, lo: int, hi: int, bits: int, eps: float, reps: int = 10) -> DataFrame:
    """Lossy counting at each level that the cover uses, added over its pieces. Every level has its own buckets and entries; all are folded in one pass
    over the ordered records, and each range of the order keeps only the cover's blocks of the entries that it is left with."""
    from . import lossy

    cover = dyadic_cover(lo, hi, bits)
    levels = sorted({v for v, _ in cover})
    at = edges.select(F.explode(F.array(*[
        F.struct(F.lit(v).alias("level"), F.shiftright(F.col("src").cast("long"), v).alias("block")) for v in levels
    ])).alias("c"), F.concat_ws("|", "src", "dst").alias("dst"), "seq")
    named = at.select(F.concat_ws("/", "c.level", "c.block").alias("src"), "dst", "seq")
    # each record stands once per level in a row, so a bucket of all levels holds as many records as one of a single level
    own = lossy.merge(lossy.build(named, eps / len(levels), "bits", reps), "bits").where(F.col("src").isin(*[f"{v}/{a}" for v, a in cover]))
    return own.agg(F.coalesce(F.sum("d"), F.lit(0.0)).alias("estimate"))


def heavy_descent(tree: DataFrame, phi: float, m: float, bits: int, rows: int = 3, buckets: int = 64, counter=None) -> DataFrame:
    """(src, d): heavy nodes found by opening only the children of heavy blocks, from the root down; needs a tree of pairs."""
    counter = counter or BitPattern(10)
    spark = tree.sparkSession
    blocks = [0]
    for level in range(bits, -1, -1):
        found = range_at(tree, level, blocks, bits, rows, buckets, counter).where(F.col("size") >= phi * m).collect()  # at most rows/phi blocks
        if level == 0:
            return spark.createDataFrame([(int(r["block"]), float(r["size"])) for r in found], "src long, d double")
        blocks = [2 * int(r["block"]) + i for r in found for i in (0, 1)]
        if not blocks:
            return spark.createDataFrame([], "src long, d double")


def range_at(tree, level: int, blocks: list[int], bits: int, rows: int, buckets: int, counter) -> DataFrame:
    """(block, size) of given blocks of one level."""
    probes = tree.sparkSession.createDataFrame([(b,) for b in blocks], "block long")
    per = F.explode(F.array(*[
        F.struct(F.lit(r).alias("row"), (F.col("block") if 1 << (bits - level) <= buckets else poly_hash("block", f"t{level}/{r}", buckets)).cast("int").alias("bucket"))
        for r in range(rows)
    ]))
    cells = tree.where(F.col("level") == level).select("row", "bucket", counter.size().alias("size"))
    return cells.join(F.broadcast(probes.select("block", per.alias("c")).select("block", "c.*")), ["row", "bucket"]).groupBy("block").agg(F.min("size").alias("size"))
