"""Lossy counting over distinct counters.

An entry is (src, counter, allowance). Records are read in buckets of ceil(1/eps); a source without an entry gets one with the number of full
buckets so far as allowance, and at each bucket's end entries whose size and allowance do not exceed the bucket's number go. A source that
returns is counted from nothing, so the error has no bound.

Streams are read in ranges of ``seq``: one summary per range, by the same rules, and one merge. Within a range the order is exact. Entries only go at a
bucket's end, so the order within a bucket does not matter and a bucket is folded as a whole.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import TOP, hashes_of
from .counters import PHI, BitPattern, local_bits

#: Records that one range of the arrival order holds, about.
PART_RECORDS = 1 << 18
_ALL = (1 << 64) - 1


class BitSet:
    """A bit-pattern counter of one source."""

    def __init__(self, reps: int):
        self.bits = [0] * reps

    def add(self, value) -> None:
        self.bits = [a | b for a, b in zip(self.bits, local_bits(len(self.bits), value), strict=True)]

    def size(self) -> float:
        if not any(self.bits):
            return 0.0
        z = sum((~b & (b + 1)).bit_length() - 1 for b in self.bits)
        return 2.0 ** (z / len(self.bits)) / PHI


class ExactSet:
    def __init__(self, _reps: int):
        self.items = set()

    def add(self, value) -> None:
        self.items.add(value)

    def size(self) -> float:
        return float(len(self.items))


class Records(ExactSet):
    """Counts records, repeats included: the original method."""

    def __init__(self, _reps: int):
        self.n = 0

    def add(self, value) -> None:
        self.n += 1

    def size(self) -> float:
        return float(self.n)


KINDS = {"bits": BitSet, "exact": ExactSet, "records": Records}


def reference(records, eps: float, counter: str = "bits", reps: int = 10) -> dict:
    """src -> (counter, allowance) after one pass over an ordered iterable of (src, dst)."""
    width = math.ceil(1 / eps)
    kept: dict = {}
    for n, (src, dst) in enumerate(records, 1):
        bucket = math.ceil(n / width)
        if src not in kept:
            kept[src] = (KINDS[counter](reps), bucket - 1)
        kept[src][0].add(dst)
        if n % width == 0:
            kept = {s: e for s, e in kept.items() if e[0].size() + e[1] > bucket}
    return kept


class _Fold:
    """Entries of one range: source -> [state, allowance]. A source's bitmaps are one whole number of 64 bits each, so adding to them is one operation.

    Sizes only grow, so an entry cannot go before the bucket that its size reaches when it is last read; it is read again only then. Narrow buckets cost no more than wide ones.
    """

    def __init__(self, width: int, counter: str, reps: int):
        self.width, self.counter, self.reps, self.bucket = width, counter, reps, 0
        self.kept: dict[str, list] = {}
        self.due: dict[int, list[str]] = {}
        self.by_zeros = [2.0 ** (z / reps) / PHI for z in range(64 * reps + 1)]

    def bitmaps(self, state: int) -> list[int]:
        return [state >> 64 * r & _ALL for r in range(self.reps)]

    def size(self, state) -> float:
        if self.counter != "bits":
            return float(state if self.counter == "records" else len(state))
        return self.by_zeros[sum((~b & (b + 1)).bit_length() - 1 for b in self.bitmaps(state))] if state else 0.0

    def add(self, src: list, items: list, full: bool) -> None:
        self.bucket += 1
        kept, counter, fresh = self.kept, self.counter, []
        for s, i in zip(src, items, strict=True):
            e = kept.get(s)
            if e is None:
                kept[s] = [{i} if counter == "exact" else i, self.bucket - 1]
                fresh.append(s)
            elif counter == "bits":
                e[0] |= i
            elif counter == "records":
                e[0] += i
            else:
                e[0].add(i)
        if fresh:
            self.due.setdefault(self.bucket, []).extend(fresh)
        if full:
            for s in self.due.pop(self.bucket, ()):
                state, allowance = kept[s]
                last = math.ceil(self.size(state) + allowance)
                if last <= self.bucket:
                    del kept[s]
                else:
                    self.due.setdefault(last, []).append(s)

    def frame(self, part: int, records: int) -> pd.DataFrame:
        items = [self.bitmaps(e[0]) if self.counter == "bits" else sorted(e[0]) if self.counter == "exact" else [e[0]] for e in self.kept.values()]
        return pd.DataFrame({
            "part": [part] * len(items), "src": list(self.kept), "items": [[str(x) for x in i] for i in items],
            "allowance": np.array([e[1] for e in self.kept.values()], dtype=np.int64), "buckets": [records // self.width] * len(items),
        })


def ordered(edges: DataFrame, counter: str = "bits", reps: int = 10, parts: int | None = None, family: str = "md5", seed: str = "") -> DataFrame:
    """(part, src, item): the records dealt into as many ranges of the arrival order as they need, or ``parts``, and sorted. It does not depend on eps, so one can serve
    many builds. An item is the hash that the destination's bits come from, or the destination."""
    parts = max(1, -(-edges.count() // PART_RECORDS)) if parts is None else parts
    dst = F.col("dst").cast("string")
    item = {"bits": BitPattern(reps, family=family, salt=seed).hash(["dst"]), "exact": dst, "records": F.lit(1)}[counter].alias("item")
    return edges.select("src", dst.alias("dst"), "seq").repartitionByRange(parts, "seq").sortWithinPartitions("seq").select(
        F.spark_partition_id().alias("part"), F.col("src").cast("string").alias("src"), item
    )


def build(edges: DataFrame | None, eps: float, counter: str = "bits", reps: int = 10, parts: int | None = None, family: str = "md5", seed: str = "", records: DataFrame | None = None) -> DataFrame:
    """(part, src, items, allowance, buckets): the entries of each range of the arrival order. ``records``: the edges ``ordered`` with the same settings, where they are at hand.

    A record is hashed once in the plan; a task makes its bitmaps and folds them, one bucket at a time.
    """
    width = math.ceil(1 / eps)
    records = ordered(edges, counter, reps, parts, family, seed) if records is None else records
    all_hashes = hashes_of(f"{seed}r", reps)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fold, n, part = _Fold(width, counter, reps), 0, 0
        held_src, held = [], []
        for f in frames:
            if not len(f):
                continue
            part = int(f["part"].iloc[0])
            own = f["item"].tolist()
            if counter == "bits":
                h = all_hashes(f["item"].to_numpy())
                bits = np.left_shift(np.int64(1), np.where(h == 0, TOP, np.minimum(np.bitwise_count((h & -h) - 1), TOP))).astype("<i8").tobytes()
                own = [int.from_bytes(bits[i : i + 8 * reps], "little") for i in range(0, len(bits), 8 * reps)]
            src, items = held_src + f["src"].tolist(), held + own
            whole = len(src) // width * width
            for i in range(0, whole, width):
                fold.add(src[i : i + width], items[i : i + width], True)
            n += whole
            held_src, held = src[whole:], items[whole:]
        if held_src:
            fold.add(held_src, held, False)
            n += len(held_src)
        yield fold.frame(part, n)

    return records.mapInPandas(run, "part int, src string, items array<string>, allowance long, buckets long")


def fit_eps(edges: DataFrame, kb: float, counter: str = "bits", reps: int = 10, tries: int = 6, met: dict[float, int] | None = None, **kw) -> float:
    """The eps at which the entries' space (as ``budgets.lossy_words`` has it) comes nearest to ``kb`` from below, by bisection of its logarithm.
    ``met`` keeps the numbers of entries found on a stream, for other sizes. Give ``records`` that are held, or every try sorts the stream anew."""
    lo, hi = math.log(1e-5), math.log(0.5)
    best = math.exp(hi)
    met = {} if met is None else met
    for _ in range(tries):
        mid = (lo + hi) / 2
        if mid not in met:
            met[mid] = build(edges, math.exp(mid), counter, reps, **kw).count()
        if met[mid] * (reps + 2) * 8 <= kb * 1000:
            best, hi = math.exp(mid), mid
        else:
            lo = mid
    return best


def merge(entries: DataFrame, counter: str = "bits", prune: bool = True) -> DataFrame:
    """(src, d, upper): counters united; a part that lacks the source may have dropped up to its number of buckets."""
    totals = entries.select("part", "buckets").distinct().agg(F.sum("buckets").alias("all"))
    if counter == "bits":
        reps = F.posexplode("items").alias("rep", "b")
        bits = entries.select("src", reps).groupBy("src", "rep").agg(F.bit_or(F.col("b").cast("long")).alias("b"))
        low = F.bit_count(F.bitwise_not("b").bitwiseAND(F.col("b") + 1) - 1)
        size = bits.groupBy("src").agg(F.when(F.max("b") == 0, 0.0).otherwise(F.pow(F.lit(2.0), F.avg(low)) / PHI).alias("d"))
    elif counter == "exact":
        size = entries.select("src", F.explode("items").alias("i")).groupBy("src").agg(F.countDistinct("i").cast("double").alias("d"))
    else:
        size = entries.groupBy("src").agg(F.sum(F.col("items")[0].cast("long")).cast("double").alias("d"))
    slack = entries.groupBy("src").agg(F.sum("allowance").alias("own"), F.sum("buckets").alias("seen"))
    out = size.join(slack, "src").crossJoin(F.broadcast(totals)).select("src", "d", (F.col("d") + F.col("own") + F.col("all") - F.col("seen")).alias("upper"), "all")
    return (out.where("upper > all") if prune else out).drop("all")


def degrees(edges: DataFrame, eps: float, counter: str = "bits", reps: int = 10, parts: int | None = None, **kw) -> DataFrame:
    return merge(build(edges, eps, counter, reps, parts, **kw), counter)
