"""Distinct counters with one interface.

``build(df, keys, value)`` gives a summary row per key, ``merge(summaries, keys)`` the summary of the union, and ``size()`` the
estimate as a column of a summary. All but the linear counter ignore repeats, and all merge in any order.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import TOP, bit_of, bit_of_sql, h60, h60_sql, hashes, hashes_local, hashes_sql, rho, rho_sql

#: Fixed value: the correction factor of bit-pattern counting.
PHI = 0.77351


class Exact:
    """The set itself."""

    def build(self, df: DataFrame, keys: Sequence[str], value: Sequence[str]) -> DataFrame:
        return df.groupBy(*keys).agg(F.collect_set(F.struct(*value)).alias("items"))

    def spread(self, df: DataFrame, cells: Column, keys: Sequence[str], value: Sequence[str]) -> DataFrame:
        """A summary for each of the cells (an array of structs of the keys) that a row belongs to."""
        at = df.select(*dict.fromkeys([*value, *[c for c in df.columns if c in keys]]), F.explode(cells).alias("__c"))
        return self.build(at.select("__c.*", *at.drop("__c").columns), keys, value)

    def merge(self, df: DataFrame, keys: Sequence[str]) -> DataFrame:
        return df.groupBy(*keys).agg(F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"))

    def size(self) -> Column:
        return F.size("items").cast("double")


class BitPattern:
    """R bitmaps, each of which has a bit set for the trailing zeros of each value's hash.

    ``independent``: a hash function per bitmap, all derived from one hash of the value. ``stochastic``: one hash picks a bitmap and its bit; counts below about 10 R are then
    read from the number of bitmaps still empty.
    """

    def __init__(self, reps: int = 10, mode: str = "independent", family: str = "md5", salt: str = ""):
        self.reps, self.mode, self.family, self.salt = reps, mode, family, salt
        self.columns = [f"b{r}" for r in range(reps)]

    def hash(self, value: Sequence[str]) -> Column:
        """The one hash of a value that its bits come from."""
        return h60(f"{self.salt}{'r' if self.mode == 'independent' else 's'}", *value, family=self.family)

    def bits(self, value: Sequence[str], h: Column | None = None) -> list[Column]:
        h = self.hash(value) if h is None else h
        if self.mode == "independent":
            return [bit_of(x) for x in hashes(f"{self.salt}r", self.reps, base=h)]
        own = bit_of(F.shiftright(h, 8))
        return [F.when(h % self.reps == r, own).otherwise(F.lit(0).cast("long")) for r in range(self.reps)]

    def build(self, df: DataFrame, keys: Sequence[str], value: Sequence[str]) -> DataFrame:
        hashed = df.select(*keys, self.hash(value).alias("__h"))
        return hashed.groupBy(*keys).agg(*[F.coalesce(F.bit_or(b), F.lit(0).cast("long")).alias(c) for b, c in zip(self.bits(value, F.col("__h")), self.columns, strict=True)])

    def spread(self, df: DataFrame, cells: Column, keys: Sequence[str], value: Sequence[str]) -> DataFrame:
        """A summary for each of the cells (an array of structs of the keys) that a row belongs to; each row is hashed once.

        One exchange: tasks fold their rows into cells first, so it carries at most as many summaries per task as there are cells.
        """
        own = [c for c in df.columns if c in keys]
        hashed = df.select(*own, cells.alias("__cells"), self.hash(value).alias("__h"))
        marked = hashed.select(*own, "__cells", *[b.alias(c) for b, c in zip(self.bits(value, F.col("__h")), self.columns, strict=True)])
        at = marked.select(*own, F.explode("__cells").alias("__c"), *self.columns)
        return self.merge(at.select("__c.*", *own, *self.columns), keys)

    def merge(self, df: DataFrame, keys: Sequence[str]) -> DataFrame:
        return df.groupBy(*keys).agg(*[F.bit_or(c).alias(c) for c in self.columns])

    def zeros(self) -> Column:
        """Sum over the bitmaps of the lowest bit that is not set."""
        return sum((rho(F.bitwise_not(F.col(c))) for c in self.columns[1:]), rho(F.bitwise_not(F.col(self.columns[0])))).cast("long")

    def size(self) -> Column:
        filled = [(F.col(c) != 0).cast("int") for c in self.columns]
        used = sum(filled[1:], filled[0])
        raw = F.pow(F.lit(2.0), self.zeros() / F.lit(float(self.reps))) / PHI
        if self.mode == "independent":
            return F.when(used == 0, 0.0).otherwise(raw)
        raw = raw * self.reps
        empty = F.lit(float(self.reps)) - used
        linear = -self.reps * F.log(empty / self.reps)
        return F.when(used == 0, 0.0).when((raw < 10 * self.reps) & (empty > 0), linear).otherwise(raw)

    # the same in DuckDB
    def build_sql(self, value: Sequence[str]) -> str:
        if self.mode == "independent":
            return ", ".join(f"bit_or({bit_of_sql(h)}) AS b{r}" for r, h in enumerate(hashes_sql(f"{self.salt}r", self.reps, *value)))
        h = h60_sql(f"{self.salt}s", *value)
        return ", ".join(f"bit_or(CASE WHEN {h} % {self.reps} = {r} THEN {bit_of_sql(f'({h} >> 8)')} ELSE 0::BIGINT END) AS b{r}" for r in range(self.reps))

    def merge_sql(self) -> str:
        return ", ".join(f"bit_or({c}) AS {c}" for c in self.columns)

    def zeros_sql(self) -> str:
        return "(" + " + ".join(rho_sql(f"~{c}") for c in self.columns) + ")::BIGINT"

    def size_sql(self) -> str:
        used = "(" + " + ".join(f"({c} <> 0)::INT" for c in self.columns) + ")"
        raw = f"(pow(2.0::DOUBLE, {self.zeros_sql()} / {float(self.reps)}::DOUBLE) / {PHI}::DOUBLE)"
        if self.mode == "independent":
            return f"CASE WHEN {used} = 0 THEN 0.0::DOUBLE ELSE {raw} END"
        raw = f"{raw} * {self.reps}"
        return (
            f"CASE WHEN {used} = 0 THEN 0.0::DOUBLE WHEN {raw} < {10 * self.reps} AND {used} < {self.reps} "
            f"THEN {-self.reps} * ln(({self.reps} - {used})::DOUBLE / {self.reps}) ELSE {raw} END"
        )


def local_bits(reps: int, *value) -> list[int]:
    """The bitmaps of one value, as ``BitPattern(reps)`` sets them."""
    return [1 << min(((h & -h) - 1).bit_count() if h else TOP, TOP) for h in hashes_local("r", reps, *value)]


def local_size(bits: Sequence[int]) -> float:
    """The size that ``BitPattern`` reads from bitmaps."""
    if not any(bits):
        return 0.0
    return 2.0 ** (sum(min((~b & (b + 1)).bit_length() - 1, TOP) for b in bits) / len(bits)) / PHI


class Hll:
    """Register maxima, by Spark's own sketch."""

    def __init__(self, lgk: int = 12):
        self.lgk = lgk

    def build(self, df, keys, value):
        return df.groupBy(*keys).agg(F.hll_sketch_agg(F.concat_ws("|", *value), self.lgk).alias("sketch"))

    def merge(self, df, keys):
        return df.groupBy(*keys).agg(F.hll_union_agg("sketch").alias("sketch"))

    def size(self) -> Column:
        return F.hll_sketch_estimate("sketch").cast("double")


class Theta:
    """The smallest hashes with a threshold; also gives intersections and differences."""

    def build(self, df, keys, value):
        return df.groupBy(*keys).agg(F.theta_sketch_agg(F.concat_ws("|", *value)).alias("sketch"))

    def merge(self, df, keys):
        return df.groupBy(*keys).agg(F.theta_union_agg("sketch").alias("sketch"))

    def size(self) -> Column:
        return F.theta_sketch_estimate("sketch").cast("double")

    def both(self, a: str, b: str) -> Column:
        """The estimated number of values that two sketches share."""
        return F.theta_sketch_estimate(F.theta_intersection(a, b)).cast("double")

    def only(self, a: str, b: str) -> Column:
        """The estimated number of values of the first sketch that the second lacks."""
        return F.theta_sketch_estimate(F.theta_difference(a, b)).cast("double")


def native(df: DataFrame, keys: Sequence[str], value: Sequence[str], rsd: float = 0.05) -> DataFrame:
    """Spark's closed counter, which leaves no summary to merge."""
    return df.groupBy(*keys).agg(F.approx_count_distinct(F.struct(*value), rsd).cast("double").alias("size"))


class Kmv:
    """The k smallest distinct hashes; (k - 1) over the kth, scaled to the unit interval."""

    def __init__(self, k: int = 64, family: str = "md5"):
        self.k, self.family = k, family

    def build(self, df, keys, value):
        from pyspark.sql import Window

        h = df.select(*keys, h60("kmv", *value, family=self.family).alias("h")).distinct()
        return self._least(h, keys, Window)

    def _least(self, h, keys, window):
        return h.withColumn("n", F.row_number().over(window.partitionBy(*keys).orderBy("h"))).where(F.col("n") <= self.k).groupBy(*keys).agg(
            F.count("*").alias("n"), F.max("h").alias("kth"), F.sort_array(F.collect_list("h")).alias("least")
        )

    def merge(self, df, keys):
        from pyspark.sql import Window

        return self._least(df.select(*keys, F.explode("least").alias("h")).distinct(), keys, Window)

    def size(self) -> Column:
        return F.when(F.col("n") < self.k, F.col("n").cast("double")).otherwise((self.k - 1) / (F.col("kth") / F.lit(2.0**60)))


class Linear:
    """Signed counts per (bitmap, bit), so values can be taken out again; a bit is on where its count is not zero.

    ``fp`` sums a second hash with the same sign: different values that cancel in the count leave it unequal to zero.
    """

    def __init__(self, reps: int = 10, family: str = "md5", salt: str = ""):
        self.reps, self.family, self.salt = reps, family, salt

    def build(self, df, keys, value, op: str = "op"):
        cells = F.explode(F.array(*[
            F.struct(F.lit(r).alias("rep"), rho(h).cast("int").alias("bit")) for r, h in enumerate(hashes(f"{self.salt}r", self.reps, *value, family=self.family))
        ]))
        rows = df.select(*keys, F.col(op).cast("long").alias("op"), (h60(f"{self.salt}fp", *value, family=self.family) % 1000003).alias("g"), cells.alias("c"))
        return rows.groupBy(*keys, "c.rep", "c.bit").agg(F.sum("op").alias("cnt"), F.sum(F.col("op") * F.col("g")).alias("fp")).where("cnt != 0 or fp != 0")

    def merge(self, df, keys):
        return df.groupBy(*keys, "rep", "bit").agg(F.sum("cnt").alias("cnt"), F.sum("fp").alias("fp")).where("cnt != 0 or fp != 0")

    def sizes(self, df, keys):
        """(keys, size): bitmaps that stay empty count as such."""
        on = df.groupBy(*keys, "rep").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("bit"))).alias("bits"))
        z = on.groupBy(*keys).agg(F.sum(rho(F.bitwise_not("bits"))).alias("zeros"))
        return z.select(*keys, F.col("zeros").cast("long").alias("zeros"), (F.pow(F.lit(2.0), F.col("zeros") / self.reps) / PHI).alias("size"))


class Stamped:
    """The last position at which each (bitmap, bit) was set; a window's bitmap has the bits whose stamp lies in it."""

    def __init__(self, reps: int = 10, family: str = "md5"):
        self.reps, self.family = reps, family

    def build(self, df, keys, value, seq: str = "seq"):
        cells = F.explode(F.array(*[
            F.struct(F.lit(r).alias("rep"), rho(h).cast("int").alias("bit")) for r, h in enumerate(hashes("r", self.reps, *value, family=self.family))
        ]))
        return df.select(*keys, F.col(seq).alias("seq"), cells.alias("c")).groupBy(*keys, "c.rep", "c.bit").agg(F.max("seq").alias("last"))

    def merge(self, df, keys):
        return df.groupBy(*keys, "rep", "bit").agg(F.max("last").alias("last"))

    def sizes(self, df, keys, after: int):
        return Linear(self.reps).sizes(df.where(F.col("last") > after), keys)


__all__ = ["PHI", "TOP", "BitPattern", "Exact", "Hll", "Kmv", "Linear", "Stamped", "Theta", "local_bits", "local_size", "native"]
