"""Near-duplicate classes by b-bit MinHash.

1. One Arrow pass turns each text into its set of word shingles, an order-free digest of that set, minima
   under ``bands * rows`` hash functions (of which ``bits`` low bits are kept, packed into 64-bit words)
   and one key per band of full minima.
2. Documents with equal digests form a class; only its smallest id goes on (copies never meet in pairs).
3. Representatives that share a band key are candidates. In each of a few rounds every one is tried against the
   likeliest (by collision-corrected estimate) of some that precede it in its bands, in a random order (large bands in
   several lines); components contract; then every band is swept for all pairs that still lie in different components.
4. A pair goes if its sizes or the parities of its sets (bits that differ bound the symmetric difference from below, an exact
   test) rule the threshold out, or if its estimate lies far below; all others are confirmed on full shingle sets.
5. Components by alternating hooking to the smallest neighbour and pointer jumping.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import U64, chunked, discard, mix, table, tidied, word_hashes, written

ROWS, BITS = 5, 4
PER_WORD = 64 // BITS
#: With so many bands that a pair at the threshold shares none of them with this chance at most.
MISSED = 1e-6
#: A pair whose estimate lies this far below the threshold is not confirmed: 5.9 standard deviations at 0.85, 6.3 at 0.80.
SLACK = 0.2
#: Bits that hold the parities of a set's fingerprints; texts that are sketched at a time.
PARITIES, AT_A_TIME = 2048, 512
#: Rounds that try each member only against some before it, against how many of each band, and how many members of a band stand in one line on average.
ROUNDS, LOOK_BACK, LINE = 2, 2, 256
#: Members of a band that one tile of the final sweep holds on a side, on average; copies from which a class is joined apart.
TILE, COPIES = 1024, 65_536


def bands_for(threshold: float, rows: int = ROWS) -> int:
    """Bands of ``rows`` minima of which a pair at the threshold shares one but for a chance of ``MISSED``: 24 at 0.85, 35 at 0.80.

    At 1 equal sets share every band, so one is enough; at 0 and below all pairs would be links, which is refused.
    """
    if threshold <= 0:
        raise ValueError("the threshold must be above 0")
    if threshold >= 1:
        return 1
    return math.ceil(math.log(MISSED) / math.log1p(-(threshold**rows)))


def shingle_sets(texts: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle fingerprints of each lower-cased text, ascending, and where each text's begin.

    A text with fewer words than ``width`` has its whole sequence as its one shingle.
    """
    words, at = word_hashes(texts)
    n = np.diff(at)
    odd = (np.arange(1, width + 1, dtype=U64) * U64(0xC2B2AE3D27D4EB4F)) | U64(1)
    made = np.maximum(n - width + 1, np.minimum(n, 1))
    owner = np.repeat(np.arange(len(texts)), made)
    start = np.concatenate(([0], np.cumsum(made)))
    first = at[:-1][owner] + (np.arange(start[-1]) - start[:-1][owner])
    have = np.minimum(n, width)[owner]
    total = have.astype(U64) * U64(0x165667B19E3779F9)
    for j in range(width):
        ok = have > j
        total[ok] += words[first[ok] + j] * odd[j]
    value = mix(total)
    order = np.lexsort((value, owner))
    value, owner = value[order], owner[order]
    keep = np.ones(len(value), dtype=bool)
    keep[1:] = (value[1:] != value[:-1]) | (owner[1:] != owner[:-1])
    value, owner = value[keep], owner[keep]
    return value, np.searchsorted(owner, np.arange(len(texts) + 1))


def _multipliers(k: int) -> np.ndarray:
    seeds = mix(np.arange(1, 2 * k + 1, dtype=U64) * U64(0x2545F4914F6CDD1D))
    return (seeds >> U64(32)).astype(np.uint32) | np.uint32(1)


def sketch_batches(width: int, bands: int, rows: int) -> object:
    k = bands * rows
    words = -(-k // PER_WORD)
    m = _multipliers(k)

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column("doc_id")
            raw = [(t or "").encode("utf-8", "surrogatepass").lower() for t in b.column("text").to_pylist()]
            for first, texts in chunked(raw, most=AT_A_TIME):
                value, at = shingle_sets(texts, width)
                size = np.diff(at)
                slot = np.repeat(np.arange(len(texts)) * PARITIES, size) + (value & U64(PARITIES - 1)).astype(np.int64)
                odd = (np.bincount(slot, minlength=len(texts) * PARITIES) & 1).astype(np.uint8)
                odd = np.packbits(odd, bitorder="little").view(np.int64)
                full = np.flatnonzero(size)
                minima = np.zeros((k, len(texts)), dtype=np.uint32)
                digest = np.zeros((2, len(texts)), dtype=U64)
                if len(full):
                    begins = at[:-1][full]
                    x = (value >> U64(32)).astype(np.uint32)
                    y = value.astype(np.uint32)
                    t = np.empty_like(x)
                    for j in range(k):
                        np.multiply(x, m[j], out=t)
                        t ^= y
                        t *= m[k + j]
                        minima[j, full] = np.minimum.reduceat(t, begins)
                    digest[0, full] = np.add.reduceat(value, begins)
                    digest[1, full] = np.bitwise_xor.reduceat(mix(value + U64(0x51ED270B)), begins)
                low = np.zeros((words * PER_WORD, len(texts)), dtype=U64)
                low[:k] = minima & np.uint32((1 << BITS) - 1)
                shift = (np.arange(PER_WORD, dtype=U64) * U64(BITS))[None, :, None]
                packed = np.bitwise_or.reduce(low.reshape(words, PER_WORD, -1) << shift, axis=1)
                keys = np.zeros((bands, len(texts)), dtype=U64)
                for r in range(rows):
                    keys = mix(keys * U64(0x9E3779B97F4A7C15) + minima[r::rows][:bands])
                keys ^= (np.arange(bands, dtype=U64) * U64(0xA0761D6478BD642F))[:, None]
                listed = lambda a, w: pa.ListArray.from_arrays(
                    pa.array(np.arange(0, a.size + 1, w, dtype=np.int32)), pa.array(a.T.reshape(-1).view(np.int64))
                )
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.slice(first, len(texts)),
                        pa.array(size.astype(np.int64)),
                        pa.array(digest[0].view(np.int64)),
                        pa.array(digest[1].view(np.int64)),
                        listed(np.ascontiguousarray(packed), words),
                        pa.ListArray.from_arrays(pa.array(np.arange(0, len(odd) + 1, PARITIES // 64, dtype=np.int32)), pa.array(odd)),
                        listed(np.ascontiguousarray(mix(keys)), bands),
                    ],
                    names=["doc_id", "n_shingles", "d1", "d2", "sig", "odd", "bands"],
                )

    return run


def set_batches(width: int) -> object:
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw = [(t or "").encode("utf-8", "surrogatepass").lower() for t in b.column("text").to_pylist()]
            for first, texts in chunked(raw):
                value, at = shingle_sets(texts, width)
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column("doc_id").slice(first, len(texts)),
                        pa.ListArray.from_arrays(pa.array(at.astype(np.int32)), pa.array(value.view(np.int64))),
                    ],
                    names=["rep", "grams"],
                )

    return run


def estimate(a: str, b: str, k: int):
    """Similarity from packed low bits: the share of equal fields, less the share expected by chance."""
    ones = int("".join(["0" * (BITS - 1) + "1"] * PER_WORD), 2)
    ones = ones - (1 << 64) if ones >= 1 << 63 else ones

    def unequal(x):
        folded = x
        for s in range(1, BITS):
            folded = folded.bitwiseOR(F.shiftrightunsigned(x, s))
        return F.bit_count(folded.bitwiseAND(F.lit(ones).cast("long")))

    differ = F.aggregate(
        F.zip_with(a, b, lambda x, y: unequal(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x.cast("int")
    )
    chance = 2.0**-BITS
    return ((F.lit(1.0) - differ / F.lit(float(k))) - chance) / (1 - chance)


def unlike(a: str, b: str):
    """Bits in which two arrays of parities differ. Each element of only one set flips one bit, so there are at least so many such elements."""
    return F.aggregate(
        F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x.cast("int")
    )


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of edges (a, b); the component is its smallest node.

    Each round hooks every node to the smallest label around it and then jumps one pointer; all state is a
    written table, and the only figure that reaches the driver is the number of changed labels.
    """
    both = written(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    label = state = written(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("c")))
    for _ in range(most_rounds):
        near = both.join(label.select(F.col("a").alias("b"), "c"), "b").groupBy("a").agg(F.min("c").alias("m"))
        hooked = label.join(near, "a").select("a", F.col("c").alias("old"), F.least("c", "m").alias("c"))
        roots = label.select(F.col("a").alias("c"), F.col("c").alias("up"))
        jumped = hooked.join(roots, "c", "left").select("a", "old", F.least("c", F.coalesce("up", "c")).alias("c"))
        jumped = written(jumped)
        discard(state)
        state = jumped
        label = jumped.select("a", "c")
        if jumped.where("old != c").limit(1).count() == 0:
            discard(both)
            return label.select(F.col("a").alias("node"), F.col("c").alias("component"))
    raise RuntimeError(f"labels still change after {most_rounds} rounds")


def near_duplicates(
    docs: DataFrame, num: int = 80, den: int = 100, width: int = 5, bands: int | None = None, rows: int = ROWS
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each document of ``docs`` (doc_id, text).

    Links are pairs whose shingle sets satisfy ``den * |A and B| >= num * |A or B|``. Null and empty texts, and
    texts of separators only, have an empty set and stand alone. Rows that repeat a doc_id give repeated rows
    and share a component with every text of that id; a null doc_id stands alone and is kept. Extra columns of ``docs`` are not read.
    Without ``bands`` there are as many as ``bands_for`` the threshold gives.
    """
    threshold = num / den
    bands = bands or bands_for(threshold, rows)
    k = bands * rows
    docs = docs.select("doc_id", "text")
    schema = "doc_id long, n_shingles long, d1 long, d2 long, sig array<long>, odd array<long>, bands array<long>"
    base = written(docs.mapInArrow(sketch_batches(width, bands, rows), schema))

    known = base.where("n_shingles > 0 and doc_id is not null")
    classes = known.groupBy("n_shingles", "d1", "d2").agg(
        F.min("doc_id").alias("rep"), F.min_by(F.struct("sig", "odd", "bands"), "doc_id").alias("s"), F.count("*").alias("copies")
    )
    classes = written(classes.select("n_shingles", "d1", "d2", "rep", "s.sig", "s.odd", "s.bands", "copies"))
    entries = classes.select("rep", F.explode("bands").alias("key"))
    crowded = entries.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    members = written(entries.join(crowded, "key").select("key", "rep", "n"))
    sigs = classes.select("rep", "sig", "odd", "n_shingles")

    facts = ("sig", "odd", "n_shingles")
    side = lambda df, n: df.select(*[F.col(c).alias(f"{c}_{n}" if c in (*facts, "comp") else n if c == "rep" else c) for c in df.columns])
    small, large = F.least("n_shingles_a", "n_shingles_b"), F.greatest("n_shingles_a", "n_shingles_b")
    apart, est = unlike("odd_a", "odd_b"), estimate("sig_a", "sig_b", k)
    #: May reach the threshold by set sizes, by parities (both exact bounds) and by packed signatures.
    possible = (small * den >= large * num) & ((small + large - apart) * den >= (small + large + apart) * num) & (est >= threshold - SLACK)

    # Sets are made again for representatives with company only, once for all rounds. The join's way is fixed: whether ids would
    # fit a broadcast depends on the size of the table, and the plan shall not.
    wanted = members.select(F.col("rep").alias("doc_id")).distinct().hint("shuffle_hash")
    texts = docs.join(wanted, "doc_id", "left_semi")
    sets = written(
        texts.mapInArrow(set_batches(width), "rep long, grams array<long>").groupBy("rep").agg(F.first("grams").alias("grams"))
    )

    def confirmed(pairs: DataFrame) -> DataFrame:
        """Those of ``pairs`` (a, b) that hold on full sets."""
        one = sets.select(F.col("rep").alias("a"), F.col("grams").alias("ga"))
        two = sets.select(F.col("rep").alias("b"), F.col("grams").alias("gb"))
        both = F.size(F.array_intersect("ga", "gb"))
        either = F.size("ga") + F.size("gb") - both
        return written(pairs.join(one, "a").join(two, "b").where(both * den >= either * num).select("a", "b"))

    def opened(label: DataFrame | None) -> DataFrame:
        """Members of the bands that hold several components."""
        if label is None:
            return members.withColumn("comp", F.col("rep"))
        placed = members.join(label.withColumnRenamed("node", "rep"), "rep", "left").select(
            "key", "rep", "n", F.coalesce("component", "rep").alias("comp")
        )
        split = placed.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("key")
        return written(placed.join(split, "key"))

    links = label = None
    for turn in range(ROUNDS):
        # A large band stands in many lines, others in each round, so that none is one task's work; the sweep meets all pairs in any case.
        lines = F.pmod(F.xxhash64("key", "rep", F.lit(turn)), F.ceil(F.col("n") / LINE))
        line = Window.partitionBy("key", "line").orderBy(F.xxhash64("rep", F.lit(turn)), "rep")
        near = F.array(*[F.lag(F.struct("rep", "comp"), j).over(line) for j in range(1, LOOK_BACK + 1)])
        tried = (
            opened(label).withColumn("line", lines).select("rep", "comp", near.alias("near")).select("rep", "comp", F.explode("near").alias("o")).where("o.comp != comp")
            .select(F.greatest("rep", "o.rep").alias("a"), F.least("rep", "o.rep").alias("b")).distinct()
        )
        likely = tried.join(side(sigs, "a"), "a").join(side(sigs, "b"), "b").where(possible).select("a", "b", est.alias("est"))
        best = likely.groupBy("a").agg(F.max_by("b", F.struct("est", -F.col("b"))).alias("b"))
        found = confirmed(best)
        links = found if links is None else links.union(found)
        label = components(links)

    # The sweep tests inside the join, so pairs that cannot reach the threshold are never rows. A large band is a square of tiles, each a key of its own:
    # every pair of members meets in exactly one tile, and no task gets more than a tile's tests at a time.
    rest = opened(label).withColumn("tiles", F.ceil(F.col("n") / TILE).cast("int")).drop("n")
    rest = written(rest.withColumn("tile", F.pmod(F.xxhash64("rep", F.lit(ROUNDS)), F.col("tiles")).cast("int")).join(sigs, "rep"))
    across = side(rest.withColumn("other", F.explode(F.sequence(F.col("tile"), F.col("tiles") - 1))).withColumnRenamed("tile", "i").withColumnRenamed("other", "j").drop("tiles"), "a")
    down = side(rest.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tile")))).withColumnRenamed("tile", "j").withColumnRenamed("other", "i").drop("tiles"), "b")
    once = (F.col("i") < F.col("j")) | (F.col("a") > F.col("b"))
    cross = across.join(down, ["key", "i", "j"]).where((F.col("comp_a") != F.col("comp_b")) & once & possible)
    label = components(links.union(confirmed(cross.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())))

    of_class = written(classes.join(label.withColumnRenamed("node", "rep"), "rep", "left").select(
        "n_shingles", "d1", "d2", "copies", F.coalesce("component", "rep").alias("component_id")
    ))
    # Texts without words belong to no class. Classes of very many copies are few and known by their size, so Spark can send them along; the others meet by a shuffle.
    key = ["n_shingles", "d1", "d2"]
    few = written(of_class.where(F.col("copies") >= COPIES).drop("copies"))
    rows = base.select("doc_id", *key)
    alone = rows.where("n_shingles = 0 or doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    named = rows.where("n_shingles > 0 and doc_id is not null").join(few.withColumnRenamed("component_id", "known"), key, "left")
    met = named.where("known is null").drop("known").join(of_class.where(F.col("copies") < COPIES).drop("copies"), key, "left")
    out = alone.union(named.where("known is not null").select("doc_id", "n_shingles", "known")).union(met.select("doc_id", "n_shingles", "component_id"))
    return (
        out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
        .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
    )


def op2_minhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), num=85)
