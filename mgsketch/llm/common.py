"""Shared plumbing: reading tables, written intermediates, vectorised text kernels, prefix sums.

Every intermediate that cuts lineage is a Parquet table below ``spark.checkpoint.dir`` (read from
the session; a private folder is used only where that setting is absent, as in tests), so a lost
executor costs a re-read and never a result.
"""

from __future__ import annotations

import atexit
import functools
import tempfile
import uuid
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

_OWN_DIR: list[str] = []
_WRITTEN: list[tuple[object, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: the session's, or a private one where it is unset."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not _OWN_DIR:
        _OWN_DIR.append(tempfile.mkdtemp(prefix="mgsketch_"))
    return "file://" + _OWN_DIR[0]


#: A step's shuffle files go as soon as its result is written.
_CLEAN_UP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def written(df: DataFrame, *partition_by: str) -> DataFrame:
    """``df`` written to the shared folder and read again; its shuffle files go at once, the table by ``discard`` or when the process ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/mgsketch-{uuid.uuid4().hex}"
    _WRITTEN.append((spark, path))
    before = spark.conf.get(_CLEAN_UP, None)
    spark.conf.set(_CLEAN_UP, "true")
    try:
        df.write.parquet(path, partitionBy=list(partition_by) or None, compression="zstd")
    finally:
        if before is None:
            spark.conf.unset(_CLEAN_UP)
        else:
            spark.conf.set(_CLEAN_UP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._mgsketch_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes tables of ``written`` that no plan will read again."""
    for t in tables:
        entry = (t.sparkSession, t._mgsketch_path)
        if entry in _WRITTEN:
            _WRITTEN.remove(entry)
            _delete(*entry)


def parts_of(table_: DataFrame, column: str, values: Sequence) -> list[DataFrame]:
    """The parts of a table that ``written`` has partitioned by ``column``, each as a table of its own, without that column."""
    spark, path = table_.sparkSession, table_._mgsketch_path
    schema = StructType([f for f in table_.schema.fields if f.name != column])
    out = []
    for v in values:
        part = f"{path}/{column}={v}"
        target = spark._jvm.org.apache.hadoop.fs.Path(part)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(target)  # a value that no row has
        t = spark.read.schema(schema).parquet(part)
        t._mgsketch_path = part
        _WRITTEN.append((spark, part))
        out.append(t)
    return out


def _delete(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _clean() -> None:
    for spark, path in _WRITTEN:
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001  the session has ended; the folder belongs to it
            return


def n_shuffle(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def tidied(run):
    """A batch function that hands its worker's free memory back when its task ends; workers live on through all stages."""

    @functools.wraps(run)
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            import ctypes

            import pyarrow

            pyarrow.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):  # another C library keeps its own counsel
                pass

    return wrapped


# ------------------------------------------------------------------ byte and word kernels

#: Work is cut into pieces of about this many bytes, so temporaries stay within tens of MB.
CHUNK_BYTES = 1 << 18

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INV = pow(_BASE, -1, 1 << 64)
_POW: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2^64, at least n + 1 of each."""
    size = 1 << max(16, int(n + 1).bit_length())
    if size not in _POW:
        _POW.clear()
        out = []
        for b in (_BASE, _BASE_INV):
            p = np.ones(size, dtype=U64)
            done, step = 1, b
            while done < size:
                p[done : 2 * done] = p[:done] * U64(step)
                step = step * step % (1 << 64)
                done *= 2
            out.append(p)
        _POW[size] = (out[0], out[1])
    return _POW[size]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64 bits, so that every output bit depends on every input bit."""
    x = x ^ (x >> U64(30))
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


class Rolling:
    """Fingerprints of any slices of a byte array: a polynomial modulo 2^64, then ``mix``."""

    def __init__(self, data: np.ndarray):
        n = len(data)
        power, self.inverse = _powers(n)
        self.prefix = np.zeros(n + 1, dtype=U64)
        np.cumsum((data.astype(U64) + U64(1)) * power[:n], out=self.prefix[1:])

    def slices(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        raw = (self.prefix[end] - self.prefix[start]) * self.inverse[start]
        return mix(raw + (end - start).astype(U64) * U64(0xD6E8FEB86659FD93))

    def grams(self, q: int) -> np.ndarray:
        """Fingerprint of the q bytes from each position on."""
        n = len(self.prefix) - q
        if n <= 0:
            return np.zeros(0, dtype=U64)
        raw = (self.prefix[q:] - self.prefix[:n]) * self.inverse[:n]
        return mix(raw + U64(q * 0xD6E8FEB86659FD93 % (1 << 64)))


#: The bytes that separate words.
SEPARATORS = b" \t\n\x0b\x0c\r"
_IS_SEPARATOR = np.zeros(256, dtype=bool)
_IS_SEPARATOR[list(SEPARATORS)] = True


def words_of(text: str | None) -> list[bytes]:
    """Words ``[^\\x20\\x09-\\x0D]+`` of a text, A-Z lower-cased, as UTF-8 bytes."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def chunked(texts: Iterable[bytes], limit: int = CHUNK_BYTES, most: int = 1 << 30) -> Iterator[tuple[int, list[bytes]]]:
    """Consecutive runs of at most ``most`` texts of about ``limit`` bytes, with the index of their first."""
    run: list[bytes] = []
    first = size = 0
    for i, t in enumerate(texts):
        if run and (size + len(t) > limit or len(run) >= most):
            yield first, run
            run, first, size = [], i, 0
        run.append(t)
        size += len(t) + 1
    if run:
        yield first, run


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Fingerprint of each word of the (lower-cased) texts, and the number of words before each text."""
    data = np.frombuffer(b"\n".join(texts) + b"\n", dtype=np.uint8)
    gap = _IS_SEPARATOR[data]
    edge = np.diff(np.concatenate(([True], gap)).view(np.int8))
    start, end = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    lengths = np.fromiter((len(t) + 1 for t in texts), dtype=np.int64, count=len(texts))
    text_start = np.concatenate(([0], np.cumsum(lengths)))
    return Rolling(data).slices(start, end), np.searchsorted(start, text_start)


# ------------------------------------------------------------------ distributed prefix sums

def running_sums(df: DataFrame, group: list[str], order: list[str], value: str, out: str) -> DataFrame:
    """Adds ``out``: the sum of ``value`` over the rows before this one in its group, by ``order``.

    Rows are range-sorted on (group, order), so a group of any size spreads over many partitions;
    each partition sums locally, and only one row per (partition, group) meets in the second step.
    ``group`` may be empty. ``value`` is a long. (group, order) should be unique for a fixed result.
    """
    import pyarrow as pa

    spark = df.sparkSession
    keys = [*group, *order]
    ranged = (
        df.repartitionByRange(n_shuffle(spark), *[F.col(k).asc_nulls_first() for k in keys])
        .sortWithinPartitions(*[F.col(k).asc_nulls_first() for k in keys])
        .withColumn("__pid", F.spark_partition_id())
    )
    schema = ranged.withColumn("__local", F.lit(0).cast("long")).withColumn("__run", F.lit(0).cast("long")).schema

    @tidied
    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, total, run = None, 0, 0
        for b in batches:
            if not b.num_rows:
                continue
            v = b.column(value).to_numpy(zero_copy_only=False).astype(np.int64)
            cum = np.cumsum(v)
            fresh = np.zeros(len(v), dtype=bool)
            for g in group:
                c = b.column(g)
                same = pa.compute.equal(c.slice(1), c.slice(0, len(c) - 1)).fill_null(False)
                both = pa.compute.and_(pa.compute.is_null(c.slice(1)), pa.compute.is_null(c.slice(0, len(c) - 1)))
                fresh[1:] |= ~pa.compute.or_(same, both).to_numpy(zero_copy_only=False)
            first = [b.column(g)[0].as_py() for g in group]
            fresh[0] = last is None or first != last
            starts = np.flatnonzero(fresh)
            before = cum - v
            base = np.full(len(v), -total, dtype=np.int64)  # rows that carry on the last batch's run
            which = np.cumsum(fresh) - 1
            has = which >= 0
            base[has] = before[starts[which[has]]]
            yield pa.RecordBatch.from_arrays(
                [*b.columns, pa.array(before - base), pa.array(which + 1 + run, type=pa.int64())],
                names=[*b.schema.names, "__local", "__run"],
            )
            run += len(starts)
            total = int(cum[-1] - base[-1])
            last = [b.column(g)[-1].as_py() for g in group]

    import pyarrow.compute  # noqa: F401  registers pa.compute on the driver; workers import with pyarrow

    rows = written(ranged.mapInArrow(local, schema))
    sums = rows.groupBy("__pid", "__run").agg(
        F.sum(value).alias("__sum"), *[F.first(g).alias(f"__g_{i}") for i, g in enumerate(group)]
    )
    w = Window.partitionBy(*[f"__g_{i}" for i in range(len(group))]).orderBy("__pid", "__run")
    base = sums.select(
        "__pid", "__run", (F.sum("__sum").over(w.rowsBetween(Window.unboundedPreceding, -1))).alias("__before")
    )
    return (
        rows.join(base, ["__pid", "__run"], "left")
        .withColumn(out, F.col("__local") + F.coalesce("__before", F.lit(0)))
        .drop("__pid", "__run", "__local", "__before")
    )
