"""Degrees of single nodes and heavy nodes: grid of counters, min-wise edge sample, tracking, and biased baselines."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import h60, poly_hash, poly_sign
from . import exact
from .counters import PHI, BitPattern, Exact
from .moments import edge_count, sample


def _cell_array(rows: int, buckets: int, src: str = "src", seed: str = ""):
    return F.array(*[F.struct(F.lit(r).alias("row"), poly_hash(src, f"{seed}f{r}", buckets).cast("int").alias("bucket")) for r in range(rows)])


def _cells(rows: int, buckets: int, src: str = "src", seed: str = ""):
    return F.explode(_cell_array(rows, buckets, src, seed))


def grid_build(edges: DataFrame, rows: int = 5, buckets: int = 448, counter=None, value: str = "dst", seed: str = "") -> DataFrame:
    """(row, bucket, summary): in each row every edge goes to its source's cell. ``value='pair'`` counts edges instead of destinations.

    One exchange with at most rows x buckets summaries per task (``Exact`` cells: their sets); neither records nor heavy nodes make it larger. Another ``seed`` gives another grid.
    """
    counter = counter or BitPattern(10)
    return counter.spread(edges.select("src", "dst"), _cell_array(rows, buckets, seed=seed), ["row", "bucket"], ["dst"] if value == "dst" else ["src", "dst"])


def grid_point(grid: DataFrame, nodes: DataFrame, rows: int = 5, buckets: int = 448, counter=None, seed: str = "") -> DataFrame:
    """(src, d): the least size over a node's cells."""
    counter = counter or BitPattern(10)
    sizes = grid.select("row", "bucket", counter.size().alias("size"))
    probes = nodes.select("src", _cells(rows, buckets, seed=seed).alias("c")).select("src", "c.*")
    return probes.join(F.broadcast(sizes), ["row", "bucket"]).groupBy("src").agg(F.min("size").alias("d"))  # rows x buckets rows


def sample_point(edges: DataFrame, nodes: DataFrame | None, places: int, sampler: str = "bins", family: str = "md5", reps: int = 20, seed: str = "") -> DataFrame:
    """(src, hits, d): a node's share of the sampled edges, times the number of edges."""
    picks = sample(edges.select("src", "dst"), places, 1, sampler, family, seed)
    total = picks.agg(F.count("*").alias("n"))
    hits = picks.groupBy("src").agg(F.count("*").alias("hits"))
    if nodes is not None:
        hits = nodes.select("src").join(F.broadcast(hits), "src", "left").select("src", F.coalesce("hits", F.lit(0)).alias("hits"))
    m = edge_count(edges, BitPattern(reps, family=family, salt=seed))
    return hits.crossJoin(F.broadcast(total)).crossJoin(F.broadcast(m)).select("src", "hits", (F.col("hits") * F.col("m") / F.col("n")).alias("d"))


def heavy_batch(edges: DataFrame, phi: float, method: str = "grid", rows: int = 5, buckets: int = 448, reps: int = 10, places: int = 1024, candidates: str = "all", family: str = "md5") -> DataFrame:
    """(src, d): nodes whose estimated degree is at least the share phi of the estimated number of edges.

    ``candidates='sample'`` scores only sources met in a min-wise sample, which a heavy node misses with a chance of
    (1 - phi)^places; ``all`` scores every source.
    """
    if method == "exact":
        return exact.heavy(edges, phi)
    m = edge_count(edges, BitPattern(20, family=family))
    if method == "sample":
        scored = sample_point(edges, None, places, "bins", family).select("src", "d")
    else:
        counter = BitPattern(reps, family=family)
        who = (sample(edges.select("src", "dst"), places, 1, "bins", family) if candidates == "sample" else edges).select("src").distinct()
        scored = grid_point(grid_build(edges, rows, buckets, counter), who, rows, buckets, counter)
    return scored.crossJoin(F.broadcast(m)).where(F.col("d") >= phi * F.col("m")).select("src", "d")


def heavy_records(edges: DataFrame, phi: float) -> DataFrame:
    """Nodes with at least the share phi of all records: bulk talkers, whoever they talk to."""
    n = edges.groupBy("src").agg(F.count("*").alias("n"))
    return n.crossJoin(F.broadcast(n.agg(F.sum("n").alias("total")))).where(F.col("n") >= phi * F.col("total")).select("src", "n")


def heavy_records_grid(edges: DataFrame, phi: float, squared: bool = False, rows: int = 5, buckets: int = 448, width: int = 16) -> DataFrame:
    """Heavy sources by records (or by squared record counts per edge) from a grid of counts (or of signed sums)."""
    base = edges.select("src", "dst", _cells(rows, buckets).alias("c")).select("c.*", "src", "dst")
    if squared:
        x = h60("sq", "src", "dst") % 2147483629
        cell = base.select("row", "bucket", x.alias("x")).select("row", "bucket", poly_hash("x", "w", width).alias("at"), (poly_sign("x", "g") * 2 - 1).alias("s"))
        cell = cell.groupBy("row", "bucket", "at").agg(F.sum("s").alias("s")).groupBy("row", "bucket").agg(F.sum(F.col("s") * F.col("s")).alias("q"))
    else:
        cell = base.groupBy("row", "bucket").agg(F.count("*").alias("q"))
    total = cell.groupBy("row").agg(F.sum("q").alias("t")).agg(F.min("t").alias("total"))
    probes = edges.select("src").distinct().select("src", _cells(rows, buckets).alias("c")).select("src", "c.*")
    est = probes.join(F.broadcast(cell), ["row", "bucket"]).groupBy("src").agg(F.min("q").cast("double").alias("q"))
    return est.crossJoin(F.broadcast(total)).where(F.col("q") > phi * F.col("total")).select("src", "q")


def record_sample(edges: DataFrame, rate: float, seed: str = "rec") -> DataFrame:
    """(src, d) from a uniform sample of records: distinct sampled neighbours, scaled up; repeats and heavy edges bias it."""
    chosen = edges.where(h60(seed, "seq") < int(rate * (1 << 60)))
    return chosen.select("src", "dst").distinct().groupBy("src").agg((F.count("*") / rate).alias("d"))


def domain_sample(edges: DataFrame, rate: float, seed: str = "pair") -> DataFrame:
    """(src, d) from pairs chosen beforehand by a hash over the whole domain: those present, scaled up."""
    chosen = edges.select("src", "dst").where(h60(seed, "src", "dst") < int(rate * (1 << 60))).distinct()
    return chosen.groupBy("src").agg((F.count("*") / rate).alias("d"))


def _lower(samples: DataFrame) -> DataFrame:
    """Two samples' rows to one: the lower hash of each place."""
    p = F.min(F.struct("h", "seq", "src", "dst")).alias("p")
    return samples.groupBy("grp", "place").agg(p).select("grp", "place", "p.h", "p.seq", "p.src", "p.dst")


def heavy_track(edges: DataFrame, phi: float, batches: int = 8, rows: int = 5, buckets: int = 448, reps: int = 10, family: str = "md5", point: str = "grid", places: int = 1024) -> DataFrame:
    """Candidate tracking over ``batches`` slices of the arrival order. ``point='sample'`` estimates by the share of a min-wise edge sample, which is merged
    slice by slice: its estimates can fall when others' edges displace a node's hits, so a node can be missed; the final filter is the same.

    State: the grid, the counter of edges, and at most 2/phi candidates (src, d). A slice is folded into the grid, its sources are estimated
    again, those at phi or more join, and at 2/phi candidates those below go. Estimates and counts only grow, so a node that is heavy at the end was
    so when its last slice was folded in.
    """
    spark = edges.sparkSession
    counter, pairs = BitPattern(reps, family=family), BitPattern(20, family=family)
    sampled = point == "sample"

    def score(summary: DataFrame, names: DataFrame, m: DataFrame) -> DataFrame:
        if not sampled:
            return grid_point(summary, names, rows, buckets, counter)
        hits = summary.groupBy("src").agg(F.count("*").alias("hits")).crossJoin(summary.agg(F.count("*").alias("n")))
        return names.join(F.broadcast(hits), "src").crossJoin(m).select("src", (F.col("hits") * F.col("m") / F.col("n")).alias("d"))  # one row per place at most

    cut = edges.stat.approxQuantile("seq", [i / batches for i in range(1, batches)], 0.01) if batches > 1 else []
    bounds = [None, *sorted(set(cut)), None]
    grid = total = held = None
    for lo, hi in zip(bounds, bounds[1:], strict=False):
        part = edges
        part = part if lo is None else part.where(F.col("seq") > lo)
        part = part if hi is None else part.where(F.col("seq") <= hi)
        g = sample(part.select("src", "dst"), places, 1, "bins", family) if sampled else grid_build(part, rows, buckets, counter)
        t = pairs.build(part.select("src", "dst"), [], ["src", "dst"])
        if grid is not None:
            g = _lower(grid.unionByName(g)) if sampled else counter.merge(grid.unionByName(g), ["row", "bucket"])
        grid = g
        total = t if total is None else pairs.merge(total.unionByName(t), [])
        grid = spark.createDataFrame(grid.collect(), grid.schema)  # rows x buckets rows: the sketch itself
        total = spark.createDataFrame(total.collect(), total.schema)
        m = total.select(pairs.size().alias("m"))
        scored = score(grid, part.select("src").distinct(), m)
        new = scored.crossJoin(F.broadcast(m)).where(F.col("d") >= phi * F.col("m")).select("src")
        names = (new if held is None else held.select("src").union(new)).distinct()
        kept = score(grid, names, m)
        rows_held = kept.collect()  # at most 2/phi and those of one slice at the threshold
        size = m.first()["m"]
        if len(rows_held) >= 2 / phi:
            rows_held = [r for r in rows_held if r["d"] >= phi * size]
        held = spark.createDataFrame(rows_held, kept.schema)
    return held.where(F.col("d") >= phi * size).select("src", "d")


class Tracker:
    """Candidate tracking edge by edge, in memory: a grid of bitmaps, a counter of edges, and the candidates.

    After each edge its source is estimated; at the share phi or more it joins the candidates, and when there are 2/phi of them those below go.
    """

    def __init__(self, phi: float, rows: int, buckets: int, reps: int, pair_reps: int = 20):
        self.phi, self.reps, self.buckets = phi, reps, buckets
        self.grid = np.zeros((rows, buckets, reps), dtype=np.int64)
        self.pairs = np.zeros(pair_reps, dtype=np.int64)
        self.held: dict[int, list[int]] = {}

    @staticmethod
    def _size(bits: np.ndarray) -> np.ndarray:
        low = ~bits & (bits + 1)
        return np.where(bits.any(axis=-1), 2.0 ** (np.bitwise_count(low - 1).sum(axis=-1) / bits.shape[-1]) / PHI, 0.0)

    def estimate(self, cells: list[int]) -> float:
        return float(self._size(self.grid[np.arange(len(cells)), cells]).min())

    def m(self) -> float:
        return float(self._size(self.pairs))

    def add(self, src, cells: list[int], bits: list[int], pair_bits: list[int]) -> None:
        at = (np.arange(len(cells)), cells)
        self.grid[at] |= np.array(bits, dtype=np.int64)
        self.pairs |= np.array(pair_bits, dtype=np.int64)
        if src not in self.held and self.estimate(cells) >= self.phi * self.m():
            self.held[src] = cells
            if len(self.held) >= 2 / self.phi:
                self.held = {s: c for s, c in self.held.items() if self.estimate(c) >= self.phi * self.m()}


def heavy_track_edges(edges: DataFrame, phi: float, rows: int = 5, buckets: int = 448, reps: int = 10, family: str = "md5", parts: int = 1) -> DataFrame:
    """(src, d): tracking after every single edge, in the order of arrival.

    ``parts`` ranges of the order are tracked side by side, each against its own edges; whoever is a candidate in one of them is scored on the whole stream's grid at the
    end. In one part this is the sequential procedure. With more, a node that is heavy in the stream is so in some range as long as edges rarely recur across ranges.
    """
    counter, pairs = BitPattern(reps, family=family), BitPattern(20, family=family)
    kind = edges.schema["src"].dataType.simpleString()
    ordered = edges.select(
        "seq", "src", F.transform(_cell_array(rows, buckets), lambda c: c["bucket"]).alias("cells"), F.array(*counter.bits(["dst"])).alias("bits"), F.array(*pairs.bits(["src", "dst"])).alias("pairs")
    ).repartitionByRange(parts, "seq").sortWithinPartitions("seq")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tracker = Tracker(phi, rows, buckets, reps)
        for f in frames:
            for src, cells, bits, both in zip(f["src"], f["cells"], f["bits"], f["pairs"], strict=True):
                tracker.add(src, cells, bits, both)
        yield pd.DataFrame({"src": pd.Series(list(tracker.held), dtype=object if kind == "string" else "int64")})

    names = ordered.select("src", "cells", "bits", "pairs").mapInPandas(run, f"src {kind}").distinct()
    m = edge_count(edges, pairs)
    scored = grid_point(grid_build(edges, rows, buckets, counter), names, rows, buckets, counter)
    return scored.crossJoin(F.broadcast(m)).where(F.col("d") >= phi * F.col("m")).select("src", "d")  # one row


__all__ = [
    "Exact", "Tracker", "domain_sample", "grid_build", "grid_point", "heavy_batch", "heavy_records", "heavy_records_grid", "heavy_track", "heavy_track_edges", "record_sample", "sample_point",
]
