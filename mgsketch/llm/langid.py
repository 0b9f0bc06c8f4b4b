"""Language identification: multinomial logistic regression on TF-IDF character n-grams.

Letters are folded to lower case and everything else to a space; grams of one to three characters within
a word and its edges are hashed into a fixed number of buckets. Document frequencies come from all training rows. Weights are fitted by
follow-the-regularised-leader with elastic-net penalties on a bounded sample, a few thousand rows spread
evenly over the languages; one fifth of the sample sets the temperature instead.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, tidied

BUCKETS = 1 << 14
#: Bounds of the fit: rows in all, shared evenly by the languages, but so many of each language at least.
FIT_ROWS, LEAST_EACH = 6000, 20
CHARS = 1 << 18


@cache
def _folded() -> np.ndarray:
    """Code point to lower-case letter, or to a space, for the basic plane; others are letters as they are."""
    fold = np.full(1 << 16, 32, dtype=np.uint32)
    for i in range(1 << 16):
        if (c := chr(i)).isalpha():
            fold[i] = ord(low) if len(low := c.lower()) == 1 else i
    return fold


def gram_counts(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows, buckets and counts of the texts' grams, in order of rows and buckets."""
    code = np.frombuffer((" ".join(texts) + " ").encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    fold = _folded()
    c = np.where(code < (1 << 16), fold[np.minimum(code, (1 << 16) - 1)], code)
    owner = np.repeat(np.arange(len(texts), dtype=np.int64), [len(t) + 1 for t in texts])
    letter = c != 32
    found = []
    odd = (np.uint32(0x9E3779B1), np.uint32(0x85EBCA6B), np.uint32(0xC2B2AE35))
    one = c * odd[0]
    two = one[:-1] * odd[1] + c[1:]
    three = two[:-1] * odd[2] + c[2:]
    for value, ok, salt in ((one, letter, 1), (two, letter[:-1] | letter[1:], 2), (three, letter[1:-1], 3)):
        h = (value[ok] ^ np.uint32(salt * 0x27D4EB2F)) * np.uint32(0x165667B1)
        h ^= h >> np.uint32(15)
        h *= np.uint32(0x2C1B3C6D)
        found.append(owner[: len(value)][ok] * BUCKETS + (h >> np.uint32(18)).astype(np.int64))
    counts = np.bincount(np.concatenate(found), minlength=len(texts) * BUCKETS)
    at = np.flatnonzero(counts)
    return at // BUCKETS, at % BUCKETS, counts[at]


def _runs(texts: list[str | None]) -> Iterator[tuple[list[int], list[str]]]:
    """Numbers and texts of those with a letter, in runs of bounded size."""
    which, run, size = [], [], 0
    for i, t in enumerate(texts):
        if t and any(map(str.isalpha, t)):
            which.append(i)
            run.append(" " + t)
            size += len(t)
            if size > CHARS or len(run) >= 64:
                yield which, run
                which, run, size = [], [], 0
    if run:
        yield which, run


@tidied
def _document_frequency(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    df, rows = np.zeros(BUCKETS, dtype=np.int64), 0
    for b in batches:
        for _, texts in _runs(b.column("text").to_pylist()):
            _, bucket, _ = gram_counts(texts)
            df += np.bincount(bucket, minlength=BUCKETS)
            rows += len(texts)
    used = np.flatnonzero(df)
    yield pa.RecordBatch.from_arrays(
        [pa.array(np.append(used, -1).astype(np.int32)), pa.array(np.append(df[used], rows))], names=["bucket", "n"]
    )


def weighted(rows: np.ndarray, bucket: np.ndarray, count: np.ndarray, idf: np.ndarray, n: int) -> np.ndarray:
    """TF-IDF values, each text's scaled to unit length."""
    x = (1.0 + np.log(count)) * idf[bucket]
    norm = np.sqrt(np.bincount(rows, weights=x * x, minlength=n))
    return x / np.maximum(norm, 1e-12)[rows]


def _features(idf: np.ndarray):
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            langs, out = b.column("lang").to_pylist(), ([], [], [])
            for which, texts in _runs(b.column("text").to_pylist()):
                rows, bucket, count = gram_counts(texts)
                x = weighted(rows, bucket, count, idf, len(texts))
                cut = np.searchsorted(rows, np.arange(1, len(texts)))
                out[0].extend(langs[i] for i in which)
                out[1].extend(p.astype("<i4").tobytes() for p in np.split(bucket, cut))
                out[2].extend(p.astype("<f4").tobytes() for p in np.split(x, cut))
            yield pa.RecordBatch.from_arrays(
                [pa.array(out[0], type=pa.string()), pa.array(out[1], type=pa.binary()), pa.array(out[2], type=pa.binary())],
                names=["lang", "at", "x"],
            )

    return run


def ftrl(data, classes: int, epochs: int = 3, alpha: float = 1.0, beta: float = 1.0, l1: float = 1e-3, l2: float = 1e-3) -> np.ndarray:
    """Weights (buckets + 1, classes) by per-coordinate follow-the-regularised-leader; the last row is the bias."""
    z, g2 = np.zeros((BUCKETS + 1, classes)), np.zeros((BUCKETS + 1, classes))

    def leader(at):
        zz = z[at]
        return np.where(np.abs(zz) <= l1, 0.0, -(zz - np.sign(zz) * l1) / ((beta + np.sqrt(g2[at])) / alpha + l2))

    for _ in range(epochs):
        for at, x, y in data:
            w = leader(at)
            s = x @ w
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y] -= 1.0
            g = x[:, None] * p
            step = (np.sqrt(g2[at] + g * g) - np.sqrt(g2[at])) / alpha
            z[at] += g - step * w
            g2[at] += g * g
    return leader(slice(None))


def temperature(data, w: np.ndarray) -> float:
    """The divisor of the logits that makes the labels likeliest, by golden-section search over its logarithm."""
    if not data:
        return 1.0
    logits = np.stack([x @ w[at] for at, x, _ in data])
    y = np.array([k for _, _, k in data])

    def loss(t):
        s = logits / np.exp(t)
        s = s - s.max(axis=1, keepdims=True)
        return float((np.log(np.exp(s).sum(axis=1)) - s[np.arange(len(y)), y]).mean())

    lo, hi, r = -4.0, 4.0, (5**0.5 - 1) / 2
    for _ in range(60):
        a, b = hi - r * (hi - lo), lo + r * (hi - lo)
        lo, hi = (lo, b) if loss(a) < loss(b) else (a, hi)
    return float(np.exp((lo + hi) / 2))


class Model:
    def __init__(self, langs: list[str], idf: np.ndarray, w: np.ndarray, t: float):
        self.langs, self.idf, self.w, self.t = langs, idf, w, t

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        lang, score = ["und"] * len(texts), [0.0] * len(texts)
        for which, run in _runs(texts) if self.langs else ():
            rows, bucket, count = gram_counts(run)
            x = weighted(rows, bucket, count, self.idf, len(run))
            s = np.stack([np.bincount(rows, weights=x * self.w[bucket, j], minlength=len(run)) for j in range(len(self.langs))], axis=1)
            s = (s + self.w[-1]) / self.t
            p = np.exp(s - s.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            best = np.argmax(p, axis=1)
            for i, k, v in zip(which, best.tolist(), p[np.arange(len(run)), best].tolist(), strict=True):
                lang[i], score[i] = self.langs[k], min(1.0, v)
        return lang, score


#: Bits of the hash that draws the sample: a share of any table is far from rounding to nothing.
GRAIN_BITS = 60


def share_of(each: float, n: int) -> int:
    """The hashes, of 2^GRAIN_BITS, that pick about ``each`` of ``n`` rows; one at least."""
    return max(1, int(min(1.0, each / n) * (1 << GRAIN_BITS)))


def fit(train: DataFrame) -> Model:
    """A model from ``train`` (doc_id, text, lang) of every language there; rows without a language or a letter are passed over.

    The fit holds 16 bytes per bucket and language, so its memory grows with the number of languages and not with that of rows.
    """
    train = train.where(F.col("lang").isNotNull() & F.col("text").isNotNull())
    size = {r["lang"]: r["count"] for r in train.groupBy("lang").count().collect()}  # one row per language
    freq = train.select("text").mapInArrow(_document_frequency, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n"))
    df, rows = np.zeros(BUCKETS), 0
    for r in freq.collect():  # one row per bucket
        if r["bucket"] < 0:
            rows = r["n"]
        else:
            df[r["bucket"]] = r["n"]
    idf = np.log((1 + rows) / (1 + df)) + 1.0
    names = sorted(size)
    each = max(LEAST_EACH, FIT_ROWS / max(1, len(names)))
    shares = pa.table({"lang": pa.array(list(size), type=pa.string()), "__share": pa.array([share_of(each, n) for n in size.values()], type=pa.int64())})
    shares = train.sparkSession.createDataFrame(shares)  # from Arrow, so Spark knows its size
    mark = F.shiftrightunsigned(F.xxhash64("doc_id", "text", F.lit(11)), 64 - GRAIN_BITS)  # by row: copies of one text are drawn apart
    picked = train.join(shares, "lang").where(mark < F.col("__share")).select("text", "lang")  # sent along if Spark finds it small
    picked = picked.mapInArrow(_features(idf), "lang string, at binary, x binary").collect()  # about FIT_ROWS rows
    data = [
        (np.append(np.frombuffer(r["at"], "<i4"), BUCKETS), np.append(np.frombuffer(r["x"], "<f4"), 1.0).astype(float), names.index(r["lang"]))
        for r in sorted(picked, key=lambda r: (r["lang"], bytes(r["at"]), bytes(r["x"])))
    ]
    data = [data[i] for i in np.random.default_rng(3).permutation(len(data))]
    if not data:
        return Model([], idf, np.zeros((BUCKETS + 1, 0)), 1.0)
    held = len(data) // 5
    w = ftrl(data[held:], len(names))
    return Model(names, idf, w, temperature(data[:held], w))


def predictions(docs: DataFrame, model: Model, keep: list[str], lang_out: str, score_out: str) -> DataFrame:
    """``keep`` columns of ``docs`` with the predicted language and its probability; the text goes unless it is kept."""
    from pyspark.sql.types import DoubleType, StringType, StructField, StructType

    shared = docs.sparkSession.sparkContext.broadcast(model)
    columns = [*dict.fromkeys([*keep, "text"])]
    schema = StructType([*[docs.schema[c] for c in keep], StructField(lang_out, StringType()), StructField(score_out, DoubleType())])

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lang, p = shared.value.predict(b.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays(
                [*[b.column(c) for c in keep], pa.array(lang, type=pa.string()), pa.array(p, type=pa.float64())], names=[*keep, lang_out, score_out]
            )

    return docs.select(*columns).mapInArrow(run, schema)


def training_rows(docs: DataFrame) -> DataFrame:
    return docs.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 != 2).select("doc_id", "text", "lang")


def identify(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score for each row of ``docs`` (doc_id, text, lang).

    Learnt from rows whose crc32(doc_id as text) mod 4 is not 2 and whose language is not null. A null text, one without a letter,
    and every text if nothing can be learnt, is ``und`` with score 0. A null id is neither learnt from nor held out. Equal texts get equal predictions.
    Extra columns of ``docs`` are not read.
    """
    model = fit(training_rows(docs))
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    return predictions(docs, model, ["doc_id"], "lang_pred", "score").select("doc_id", held.alias("held_out"), "lang_pred", "score")


def op1_language_id(spark, sf_dir: str) -> DataFrame:
    return identify(table(spark, sf_dir, "documents"))
