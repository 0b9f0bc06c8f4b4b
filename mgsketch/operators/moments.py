"""Frequency moments of distinct-neighbour degrees.

The sampling estimators take two passes. The first keeps, per (group, place), the least hash over all records as one struct with
the record's position and edge: a map-side aggregate whose shuffle does not depend on the number of records. The second scan joins the few sampled
nodes, by broadcast, to the edges and measures their degrees. Three ranks give the degree:

* ``suffix``: distinct neighbours seen from the sampled edge's first record on, so repeats inflate it;
* ``first_seen``: neighbours whose first record is not before that one, which repeats leave alone;
* ``full``: all neighbours of the node. Order does not matter and summaries merge; the default.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import h60, hash_halves_of, hashes, poly_hash, poly_sign
from .counters import BitPattern

#: Records that a task hashes for all places at a time.
CHUNK = 1024


def edge_count(edges: DataFrame, counter: BitPattern | None = None) -> DataFrame:
    """One row (m): the estimated number of distinct edges."""
    c = counter or BitPattern(20)
    return c.build(edges.select("src", "dst"), [], ["src", "dst"]).select(c.size().alias("m"))


def edge_count_hll(edges: DataFrame, lgk: int = 12) -> DataFrame:
    """One row (m), by register maxima: an error of 1.6 % in 4 KB and one hash per record. The error of m enters every moment estimate in full."""
    pair = edges.select(F.xxhash64("src", "dst").alias("e"))
    return pair.agg(F.hll_sketch_estimate(F.hll_sketch_agg("e", lgk)).cast("double").alias("m"))


def sample(edges: DataFrame, places: int, groups: int = 1, sampler: str = "bins", family: str = "md5", seed: str = "") -> DataFrame:
    """(grp, place, h, seq, src, dst): near-uniform picks among distinct edges, each at its first record.

    ``all``: an own hash per place, the form with independent picks; tasks keep one edge per place. ``bins``: one hash per group deals edges over the places and the least of
    each is picked; places that got no edge are missing. ``bottomk``: the edges of smallest hashes, without replacement; tasks keep their smallest ones.
    Another ``seed`` gives other picks.
    """
    has_seq = "seq" in edges.columns
    seq = F.col("seq") if has_seq else F.lit(0).cast("long")
    base = edges.select("src", "dst", seq.alias("seq"))
    pick = F.min(F.struct("h", "seq", "src", "dst")).alias("p")
    if sampler == "bottomk":
        firsts = []
        for g in range(groups):
            h = base.select(h60(f"{seed}k{g}", "src", "dst", family=family).alias("h"), "seq", "src", "dst")
            kinds = ", ".join(f"{c} {base.schema[c].dataType.simpleString()}" for c in ("seq", "src", "dst"))
            least = h.mapInArrow(_smallest(places), f"h long, {kinds}").groupBy("h", "src", "dst").agg(F.min("seq").alias("seq")).orderBy("h", "src", "dst").limit(places)
            firsts.append(least.withColumn("place", F.row_number().over(Window.orderBy("h", "src", "dst")) - 1).withColumn("grp", F.lit(g)))
        out = firsts[0]
        for f in firsts[1:]:
            out = out.unionByName(f)
        return out.select("grp", "place", "h", "seq", "src", "dst")
    if sampler == "bins":
        hashed = base.select("seq", "src", "dst", h60(f"{seed}b", "src", "dst", family=family).alias("__h"))
        per = F.explode(F.array(*[F.struct(F.lit(g).alias("grp"), h.alias("h")) for g, h in enumerate(hashes(f"{seed}b", groups, base=F.col("__h")))]))
        rows = hashed.select("seq", "src", "dst", per.alias("c")).select(
            "c.grp", (F.col("c.h") % places).cast("int").alias("place"), F.col("c.h").alias("h"), "seq", "src", "dst"
        )
    else:
        hashed = base.select(h60(f"{seed}a", "src", "dst", family=family).alias("h"), "seq", "src", "dst")
        kinds = ", ".join(f"{c} {base.schema[c].dataType.simpleString()}" for c in ("seq", "src", "dst"))
        rows = hashed.mapInArrow(_least_of_each(f"{seed}a", places, groups), f"grp int, place int, h long, {kinds}")
    return rows.groupBy("grp", "place").agg(pick).select("grp", "place", "p.h", "p.seq", "p.src", "p.dst")


def _first_records(b):
    """Rows of a batch (h, seq, src, dst) with the first record of each h."""
    import numpy as np
    import pyarrow as pa

    h, seq = b.column("h").to_numpy(zero_copy_only=False), b.column("seq").to_numpy(zero_copy_only=False)
    order = np.lexsort((seq, h))
    keep = np.ones(len(order), dtype=bool)
    keep[1:] = h[order][1:] != h[order][:-1]
    return b.take(pa.array(order[keep]))


def _smallest(k: int):
    """The k smallest hashes of a task, each with its first record."""

    def run(batches):
        import pyarrow as pa

        held = None
        for b in batches:
            t = _first_records(b)
            if held is not None:
                t = _first_records(pa.Table.from_batches([held, t]).combine_chunks().to_batches()[0]) if held.num_rows + t.num_rows else t
            held = t.slice(0, k)
        if held is not None:
            yield held

    return run


def _least_of_each(seed: str, places: int, groups: int):
    """The least hash of each place over a task's records, with its first record."""
    (upper, lower), n = hash_halves_of(seed, places * groups), places * groups

    def run(batches):
        import numpy as np
        import pyarrow as pa

        best = [None] * n
        least = np.full(n, np.iinfo(np.int64).max)  # the upper halves of the hashes in ``best``
        kinds = None
        for b in batches:
            kinds = b.schema
            t = _first_records(b)
            for at in range(0, t.num_rows, CHUNK):
                part = t.slice(at, CHUNK)
                base = part.column("h").to_numpy(zero_copy_only=False)
                up = upper(base)
                low = up.min(axis=0)
                better = np.flatnonzero(low <= least)
                if not len(better):
                    continue
                # the lower halves decide only between records that share a place's least upper half
                row, col = np.nonzero(up[:, better] == low[better])
                place = better[col]
                h = (low[place] << 31) + lower(base[row], place)
                order = np.lexsort((row, h, place))
                first = order[np.flatnonzero(np.diff(place[order], prepend=-1))]
                picked = part.take(pa.array(row[first])).to_pylist()
                for i, x, r in zip(place[first].tolist(), h[first].tolist(), picked, strict=True):
                    item = (x, r["seq"], r["src"], r["dst"])
                    best[i] = item if best[i] is None else min(best[i], item)
                least[better] = low[better]
        rows = [(i // places, i % places, *e) for i, e in enumerate(best) if e is not None]
        if rows:
            columns = list(zip(*rows, strict=True))
            types = [pa.int32(), pa.int32(), pa.int64(), *(kinds.field(c).type for c in ("seq", "src", "dst"))]
            yield pa.RecordBatch.from_arrays([pa.array(c, type=t) for c, t in zip(columns, types, strict=True)], names=["grp", "place", "h", "seq", "src", "dst"])

    return run


def sampled_degrees(edges: DataFrame, picks: DataFrame, rank: str = "full", cap: int | None = None, counter: BitPattern | None = None) -> DataFrame:
    """``picks`` with d, the degree by ``rank``. Neighbours beyond ``cap`` (by first position) are counted by ``counter``, not exactly.

    The picks are broadcast: they are as many as there are places, whatever the table's size.
    """
    few = F.broadcast(picks.select("grp", "place", F.col("src").alias("v"), F.col("seq").alias("at")))
    key = ["grp", "place"]
    if rank == "full":
        own = edges.select("src", "dst").join(F.broadcast(picks.select(F.col("src").alias("v")).distinct()), F.col("src") == F.col("v"))
        d = own.groupBy("src").agg(F.countDistinct("dst").cast("double").alias("d"))
        return picks.join(d, "src").select(*key, "h", "seq", "src", "dst", "d")
    if rank == "suffix" and cap is not None:
        return _capped_suffix(edges, picks, cap, counter or BitPattern(20))
    met = edges.select("src", "dst", F.col("seq").alias("s")).join(few, F.col("src") == F.col("v"))
    if rank == "suffix":
        kept = met.where("s >= at").groupBy(*key, "dst").agg(F.min("s").alias("first"))
    else:
        kept = met.groupBy(*key, "dst").agg(F.min("s").alias("first"), F.first("at").alias("at")).where("first >= at")
    if cap is None:
        d = kept.groupBy(*key).agg(F.count("*").cast("double").alias("d"))
    else:
        c = counter or BitPattern(20)
        # a node's neighbours in the order of their first records; only the first ``cap`` positions are told apart
        ranked = kept.withColumn("n", F.row_number().over(Window.partitionBy(*key).orderBy("first", "dst")))
        exact = ranked.groupBy(*key).agg(F.sum(F.when(F.col("n") <= cap, 1).otherwise(0)).cast("double").alias("few"))
        rest = c.build(ranked.where(F.col("n") > cap), key, ["dst"]).select(*key, c.size().alias("many"))
        d = exact.join(rest, key, "left").select(*key, (F.col("few") + F.coalesce("many", F.lit(0.0))).alias("d"))
    return picks.join(d, key).select(*key, "h", "seq", "src", "dst", "d")


def _capped_suffix(edges: DataFrame, picks: DataFrame, cap: int, c: BitPattern) -> DataFrame:
    """``picks`` with d by the suffix rank: the first ``cap`` neighbours from the pick on are told apart, the others counted by ``c``.

    A node's picks cut its records into stretches, and a record is read once, for its stretch, not once per pick of its node: a pick's suffix is its stretch and all later
    ones. A stretch gives the lists its first ``cap`` neighbours and the counters one summary; only records of listed neighbours meet the picks one by one, since a neighbour
    that one pick lists another may count.
    """
    key = ["grp", "place"]
    cuts = picks.where("seq is not null").groupBy(F.col("src").alias("v")).agg(F.sort_array(F.collect_set("seq")).alias("cuts"))
    own = edges.select("src", "dst", F.col("seq").alias("s")).join(F.broadcast(cuts), F.col("src") == F.col("v"))  # as many rows as places at most
    own = own.select("v", "dst", "s", F.size(F.filter("cuts", lambda a: a <= F.col("s"))).alias("part")).where("part > 0")
    # as many rows as there are places
    at = F.broadcast(picks.join(cuts, F.col("src") == F.col("v")).select(*key, "v", F.array_position("cuts", F.col("seq")).alias("from")))
    out = at
    if cap:
        firsts = own.groupBy("v", "part", "dst").agg(F.min("s").alias("s"))
        early = firsts.withColumn("n", F.row_number().over(Window.partitionBy("v", "part").orderBy("s", "dst"))).where(F.col("n") <= cap)
        met = early.join(at, "v").where("part >= from").groupBy(*key, "v", "dst").agg(F.min("s").alias("s"))
        lists = met.withColumn("n", F.row_number().over(Window.partitionBy(*key).orderBy("s", "dst"))).where(F.col("n") <= cap).select(*key, "v", "dst")
        lists = lists.persist()  # cap rows per place at most; read four times
        out = at.join(lists.groupBy(*key).agg(F.count("*").cast("double").alias("few")), key)
        listed = F.broadcast(lists.select("v", "dst").distinct())  # cap per place at most, as the lists
        again = own.join(listed, ["v", "dst"], "left_semi").select("v", "part", "dst").distinct().join(at, "v").where("part >= from")
        again = again.join(F.broadcast(lists.select(*key, "dst")), [*key, "dst"], "left_anti")
        own = own.join(listed, ["v", "dst"], "left_anti")
    else:
        out = at.withColumn("few", F.lit(0.0))
    met = c.build(own, ["v", "part"], ["dst"]).join(at, "v").where("part >= from").select(*key, *c.columns)
    if cap:
        met = met.unionByName(c.build(again, key, ["dst"]))
    rest = c.merge(met, key).select(*key, c.size().alias("many"))
    d = out.join(rest, key, "left").select(*key, (F.col("few") + F.coalesce("many", F.lit(0.0))).alias("d"))
    return picks.join(d, key).select(*key, "h", "seq", "src", "dst", "d")


def estimator(rank: str, k: int) -> Column:
    """What an edge's rank a is worth per distinct edge: over a node's edges it adds up to the kth power of its degree."""
    d = F.col("d")
    return F.pow(d, k - 1) if rank == "full" else F.pow(d, k) - F.pow(d - 1, k)


def median_of_means(x: DataFrame, value: str = "x") -> DataFrame:
    """One row (estimate): the mean within each group, and the median over groups."""
    return x.groupBy("grp").agg(F.avg(value).alias("mean")).agg(F.percentile("mean", 0.5).alias("estimate"))


def moment(
    edges: DataFrame, k: int = 2, places: int = 64, groups: int = 5, sampler: str = "bins", rank: str = "full",
    cap: int | None = None, reps: int = 20, m: str = "sketch", family: str = "md5", seed: str = "", picks: DataFrame | None = None,
) -> DataFrame:
    """One row (estimate): the kth moment by min-wise sampling. ``cap=0`` counts every neighbour approximately.

    ``m`` is how the number of edges is had: ``sketch`` (bitmaps), ``hll`` or ``exact``. ``picks``: the sample, where it is at hand.
    """
    picks = sample(edges, places, groups, sampler, family, seed) if picks is None else picks
    d = sampled_degrees(edges, picks, rank, cap, BitPattern(reps, family=family, salt=seed))
    if m == "exact":
        count = edges.select("src", "dst").distinct().agg(F.count("*").cast("double").alias("m"))
    else:
        count = edge_count_hll(edges) if m == "hll" else edge_count(edges, BitPattern(reps, family=family, salt=seed))
    return median_of_means(d.crossJoin(F.broadcast(count)).select("grp", (F.col("m") * estimator(rank, k)).alias("x")))


def sample_sketch(edges: DataFrame, rows: int = 5, buckets: int = 256, reps: int = 10, places: int = 64, groups: int = 5, family: str = "md5") -> DataFrame:
    """M_2 in one pass over mergeable state: the sampled nodes' degrees are read from the grid of counters."""
    from .degrees import grid_build, grid_point

    picks = sample(edges.select("src", "dst"), places, groups, "bins", family)
    grid = grid_build(edges, rows, buckets, BitPattern(reps, family=family))
    d = grid_point(grid, picks.select("src").distinct(), rows, buckets, BitPattern(reps, family=family))
    x = picks.join(d, "src").crossJoin(F.broadcast(edge_count(edges, BitPattern(20, family=family))))
    return median_of_means(x.select("grp", (F.col("m") * F.col("d")).alias("x")))


def tug_of_war(edges: DataFrame, buckets: int = 32, turns: int = 5, reps: int = 10, counter: str = "bits", family: str = "md5", seed: str = "") -> DataFrame:
    """M_2 by pairs of counters: each node's edges go to one of a bucket's two counters; squared differences add up. Heuristic: errors of large counters drown small differences."""
    cells = F.array(*[
        F.struct(F.lit(t).alias("turn"), poly_hash("src", f"{seed}s{t}", buckets).alias("bucket"), poly_sign("src", f"{seed}p{t}").alias("side")) for t in range(turns)
    ])
    keys = ["turn", "bucket", "side"]
    if counter == "exact":
        rows = edges.select("src", "dst").distinct().select(F.explode(cells).alias("c")).select("c.*")
        size = rows.groupBy(*keys).agg(F.count("*").cast("double").alias("size"))
    else:
        c = BitPattern(reps, family=family, salt=seed)
        # a node's edges all go to the same cells: they are folded before the turns multiply them
        own = c.build(edges, ["src"], ["src", "dst"]).select(F.explode(cells).alias("c"), *c.columns)
        size = c.merge(own.select("c.*", *c.columns), keys).select(*keys, c.size().alias("size"))
    signed = size.groupBy("turn", "bucket").agg(F.sum(F.when(F.col("side") == 1, F.col("size")).otherwise(-F.col("size"))).alias("diff"))
    return signed.groupBy("turn").agg(F.sum(F.col("diff") * F.col("diff")).alias("x")).agg(F.percentile("x", 0.5).alias("estimate"))


def records_tug_of_war(edges: DataFrame, buckets: int = 32, turns: int = 5) -> DataFrame:
    """Second moment of record counts per node: the single-graph method, which repeats lead astray."""
    per = F.explode(F.array(*[
        F.struct(F.lit(t).alias("turn"), poly_hash("src", f"s{t}", buckets).alias("bucket"), (poly_sign("src", f"p{t}") * 2 - 1).alias("sign")) for t in range(turns)
    ]))
    cells = edges.select(per.alias("c")).groupBy("c.turn", "c.bucket").agg(F.sum("c.sign").alias("s"))
    return cells.groupBy("turn").agg(F.sum(F.col("s") * F.col("s")).alias("x")).agg(F.percentile("x", 0.5).alias("estimate"))


def domain_sample(edges: DataFrame, rate: float, seed: str = "dom") -> DataFrame:
    """M_2 from nodes chosen beforehand by a hash; their squared degrees, scaled up."""
    chosen = edges.where(h60(seed, "src") < int(rate * (1 << 60)))
    return chosen.select("src", "dst").distinct().groupBy("src").agg(F.count("*").alias("d")).agg(
        (F.coalesce(F.sum(F.col("d") * F.col("d")), F.lit(0)) / rate).alias("estimate")
    )


def record_sample(edges: DataFrame, rate: float, seed: str = "rec") -> DataFrame:
    """M_2 from a uniform sample of records, as if they were edges: each node's pairs of sampled records, scaled up. Repeats bias it."""
    chosen = edges.where(h60(seed, "seq") < int(rate * (1 << 60)))
    n = chosen.groupBy("src").agg(F.count("*").alias("n"))
    pairs = F.col("n") * (F.col("n") - 1) / (rate * rate)
    return n.agg((F.coalesce(F.sum(pairs), F.lit(0.0)) + F.coalesce(F.sum("n"), F.lit(0)) / rate).alias("estimate"))
