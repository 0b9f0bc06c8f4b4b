"""Quantile nodes and histograms from a tree of grids. The tree is a sketch of bounded size, so a descent works on it collected once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, TOP, coefficients
from .counters import PHI, BitPattern


class LocalTree:
    """A tree's cells on the driver: levels x rows x buckets bitmaps."""

    def __init__(self, tree: DataFrame, bits: int, rows: int = 3, buckets: int = 64, reps: int = 10):
        self.bits, self.rows, self.buckets, self.reps = bits, rows, buckets, reps
        names = BitPattern(reps).columns
        self.cells = {(r["level"], r["row"], r["bucket"]): [r[c] for c in names] for r in tree.collect()}

    def _bucket(self, level: int, row: int, block: int) -> int:
        if 1 << (self.bits - level) <= self.buckets:
            return block
        a, b = coefficients(f"t{level}/{row}", 1)
        return (a * (block % PRIME) + b) % PRIME % self.buckets

    def _size(self, bits: list[int]) -> float:
        if not any(bits):
            return 0.0
        z = sum(min((~b & (b + 1)).bit_length() - 1, TOP) for b in bits)
        return 2.0 ** (z / self.reps) / PHI

    def size(self, pieces: list[tuple[int, int]], combine: str = "merge") -> float:
        empty = [0] * self.reps
        cell = lambda p, r: self.cells.get((p[0], r, self._bucket(p[0], r, p[1])), empty)
        if combine == "add":
            return sum(min(self._size(cell(p, r)) for r in range(self.rows)) for p in pieces)
        best = None
        for r in range(self.rows):
            whole = list(empty)
            for p in pieces:
                whole = [x | y for x, y in zip(whole, cell(p, r), strict=True)]
            s = self._size(whole)
            best = s if best is None else min(best, s)
        return best or 0.0

    def quantile(self, target: float, combine: str) -> int:
        """The smallest node whose prefix reaches the target, by descent: the left child is passed over while the prefix with it falls short."""
        block, taken = 0, []
        for level in range(self.bits - 1, -1, -1):
            left = 2 * block
            if self.size([*taken, (level, left)], combine) >= target:
                block = left
            else:
                taken.append((level, left))
                block = left + 1
        return block


def quantile_sum(tree: DataFrame, phis: list[float], bits: int, **kw) -> DataFrame:
    """(phi, node): the smallest node up to which the estimated number of edges reaches the share phi; needs a tree of pairs."""
    t = LocalTree(tree, bits, **kw)
    m = t.size([(bits, 0)])
    return tree.sparkSession.createDataFrame([(float(p), t.quantile(p * m, "merge")) for p in phis], "phi double, node long")


def quantile_union(tree: DataFrame, phis: list[float], bits: int, **kw) -> DataFrame:
    """The same for distinct destinations; needs a tree of destinations."""
    return quantile_sum(tree, phis, bits, **kw)


def histogram(tree: DataFrame, parts: int, bits: int, **kw) -> DataFrame:
    """Boundaries of ``parts`` ranges of about equal sums (or unions, by the tree's kind)."""
    return quantile_sum(tree, [i / parts for i in range(1, parts)], bits, **kw)


def diffuse_merge(summaries: list[DataFrame], keys: list[str], counter: BitPattern) -> DataFrame:
    """The union of summaries that were sent round any number of times: merging one twice changes nothing."""
    out = summaries[0]
    for s in summaries[1:]:
        out = out.unionByName(s)
    return counter.merge(out, keys)


def degree_value_quantiles(edges: DataFrame, phis: list[float], accuracy: int = 10000) -> DataFrame:
    """(phi, d): quantiles of the degrees themselves."""
    d = edges.select("src", "dst").distinct().groupBy("src").agg(F.count("*").alias("d"))
    q = d.agg(F.percentile_approx("d", phis, accuracy).alias("q"))
    return q.select(F.explode(F.arrays_zip(F.array(*[F.lit(float(p)) for p in phis]).alias("phi"), F.col("q").alias("d"))).alias("z")).select("z.phi", "z.d")
