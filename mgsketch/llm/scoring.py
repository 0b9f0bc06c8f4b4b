"""Language-model scoring by the marginal probability of a subword lattice.

A text is a sequence of words and an end. A word's probability sums over all its segmentations into pieces of an existing
vocabulary, by a forward recursion over its characters. The pieces' probabilities come from the corpus: how often the
vocabulary's own segmentation uses each in the training words (smoothed). Because a piece never spans two words, a text's marginal is the product of
its words', so every distinct word is scored once.

Word counts are a table that grows with the corpus. The most frequent words (a fixed number) travel with the
tasks and settle most tokens on the spot; all others meet the table in a join on the word.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import n_shuffle, table, tidied, words_of, written

#: Words that travel with the tasks, the bytes of the longest of them, distinct words that a task counts before it hands them on.
FREQUENT, FREQUENT_BYTES, HELD = 65_536, 64, 300_000
ADD = 0.1
SMOOTH = 0.01


class Lattice:
    """Piece probabilities and the forward recursion over a word's segmentations."""

    def __init__(self, pieces: dict[str, float], of_bytes: list[float], end: float):
        self.pieces, self.of_bytes, self.end = pieces, of_bytes, end
        self.longest = max(map(len, pieces), default=1)

    def _unknown(self, char: str) -> float:
        """A character outside the vocabulary is written as its bytes; the log of their product."""
        return sum(math.log(self.of_bytes[b]) for b in char.encode("utf-8", "surrogatepass"))

    def log10(self, word: bytes) -> float:
        s = "▁" + word.decode("utf-8", "surrogatepass")
        n, get, longest = len(s), self.pieces.get, self.longest
        if n <= 48:
            f = [0.0] * (n + 1)
            f[0] = 1.0
            for i in range(n):
                a = f[i]
                if a:
                    for j in range(i + 1, min(n, i + longest) + 1):
                        p = get(s[i:j])
                        if p:
                            f[j] += a * p
                    if s[i] not in self.pieces:
                        f[i + 1] += a * math.exp(self._unknown(s[i]))
            if f[n] > 1e-250:
                return math.log10(f[n])
        f = [-math.inf] * (n + 1)
        f[0] = 0.0
        for j in range(1, n + 1):
            terms = [f[i] + math.log(p) for i in range(max(0, j - longest), j) if (p := get(s[i:j]))]
            if s[j - 1] not in self.pieces:
                terms.append(f[j - 1] + self._unknown(s[j - 1]))
            top = max(terms)
            f[j] = top + math.log(sum(math.exp(t - top) for t in terms))
        return f[n] / math.log(10)


def _processor(name: str):
    from mgsketch import _tokenizer_assets as P
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=P.path(name))


@tidied
def _count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    learnt, other = Counter(), Counter()

    def out() -> pa.RecordBatch:
        words = [*learnt, *(w for w in other if w not in learnt)]
        c = pa.array([learnt[w] for w in words], type=pa.int64())
        o = pa.array([other[w] for w in words], type=pa.int64())
        learnt_now = pa.RecordBatch.from_arrays([pa.array(words, type=pa.binary()), c, o], names=["word", "c", "other"])
        learnt.clear()
        other.clear()
        return learnt_now

    for b in batches:
        for t, learn in zip(b.column("text").to_pylist(), b.column("learn").to_pylist(), strict=True):
            (learnt if learn else other).update(words_of(t))
            if len(learnt) + len(other) > HELD:
                yield out()
    if learnt or other:
        yield out()


def _count_pieces(name: str):
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sp = _processor(name)
        total = np.zeros(sp.vocab_size(), dtype=np.float64)
        for b in batches:
            words = [w.decode("utf-8", "replace") for w in b.column("word").to_pylist()]
            ids = sp.encode(words, num_threads=1) if words else []
            n = np.fromiter(map(len, ids), dtype=np.int64, count=len(ids))
            flat = np.fromiter((i for x in ids for i in x), dtype=np.int64, count=int(n.sum()))
            total += np.bincount(flat, weights=np.repeat(b.column("c").to_numpy().astype(float), n), minlength=len(total))
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array(total[used].astype(np.int64))], names=["piece", "n"])

    return run


def lattice(name: str, counts: dict[int, int], ends: int) -> Lattice:
    """Probabilities from piece counts: add-``SMOOTH`` over the vocabulary and the end."""
    sp = _processor(name)
    size = sp.vocab_size()
    total = sum(counts.values()) + ends + SMOOTH * (size + 1)
    prob = lambda i: (counts.get(i, 0) + SMOOTH) / total
    pieces, of_bytes = {}, [SMOOTH / total] * 256
    for i in range(size):
        p = sp.id_to_piece(i)
        if sp.is_byte(i):
            of_bytes[int(p[3:5], 16)] = prob(i)
        elif not (sp.is_control(i) or sp.is_unknown(i)) and "▁" not in p[1:]:
            pieces[p] = prob(i)
    return Lattice(pieces, of_bytes, math.log10((ends + SMOOTH) / total))


def _score_words(model):
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        log10 = model.value.log10
        for b in batches:
            words = b.column("word").to_pylist()
            yield pa.RecordBatch.from_arrays(
                [b.column("word"), b.column("c"), pa.array([log10(w) for w in words], type=pa.float64())], names=["word", "c", "logp"]
            )

    return run


def _score_texts(frequent):
    """One row per text for what is settled here, and one per text and rarer word (whose own row has no figures).

    A row is named by its id and a hash of its text. A settled row's word is a space and that hash: no word has a space, so it meets nothing in the join and lands anywhere.
    """

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = frequent.value
        for b in batches:
            cols: tuple[list, ...] = ([], [], [], [], [], [], [], [], [])
            for uid, t, doc, held in zip(*(b.column(c).to_pylist() for c in ("mark", "text", "doc_id", "held_out")), strict=True):
                counts = Counter(words_of(t))
                n = n_known = 0
                base = score = 0.0
                rare, times = [], []
                for w, k in counts.items():
                    n += k
                    if f := known.get(w):
                        base += k * f[0]
                        score += k * f[1]
                        n_known += k if f[2] else 0
                    else:
                        rare.append(w)
                        times.append(k)
                m = len(rare)
                own = ([uid] * (m + 1), [b" %d" % uid, *rare], [0, *times], [n, *[0] * m], [n_known, *[0] * m], [base, *[0.0] * m], [score, *[0.0] * m], [doc] * (m + 1), [held, *[None] * m])
                for c, v in zip(cols, own, strict=True):
                    c += v
                if len(cols[0]) > 200_000:
                    yield _rows(cols)
                    for c in cols:
                        c.clear()
            if cols[0]:
                yield _rows(cols)

    return run


def _rows(cols) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int64(), pa.bool_())
    return pa.RecordBatch.from_arrays(
        [pa.array(c, type=k) for c, k in zip(cols, kinds, strict=True)], names=["mark", "word", "k", "n", "n_known", "base", "score", "doc_id", "held_out"]
    )


def score(docs: DataFrame, name: str = "piece_bpe_32k.model", folds: int = 10) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for each row of ``docs`` (doc_id, text).

    Learnt from rows whose crc32(doc_id as text) mod ``folds`` is not 0. A null text is empty: its one token is the end. A null id is neither
    learnt from nor held out. If nothing is learnt from, counts are 0 and the pieces are equally likely. Both scores are log10. A
    text's score is that of its lower-cased words and the end. Extra columns of ``docs`` are not read.
    """
    spark = docs.sparkSession
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % folds
    rows = docs.select("doc_id", "text", F.coalesce(fold == 0, F.lit(False)).alias("held_out"), F.coalesce(fold != 0, F.lit(False)).alias("learn"))

    words = rows.select("text", "learn").mapInArrow(_count_words, "word binary, c long, other long")
    words = written(words.groupBy("word").agg(F.sum("c").alias("c"), F.sum("other").alias("other")))
    ends = rows.where("learn").count()
    total = words.agg(F.sum("c").alias("n"), F.count_if(F.col("c") > 0).alias("v")).first()
    n, v = (total["n"] or 0) + ends, (total["v"] or 0) + (1 if ends else 0)
    pieces = words.where("c > 0").select("word", "c").mapInArrow(_count_pieces(name), "piece int, n long")
    counts = {r["piece"]: r["n"] for r in pieces.groupBy("piece").agg(F.sum("n").alias("n")).collect()}  # the vocabulary's size
    model = lattice(name, counts, ends)
    shared = spark.sparkContext.broadcast(model)
    below = math.log10(n + ADD * (v + 1))
    top = words.withColumn("all", F.col("c") + F.col("other")).where(F.octet_length("word") <= FREQUENT_BYTES).orderBy(F.desc("all"), "word").limit(FREQUENT).select("word", "c").collect()
    frequent = spark.sparkContext.broadcast(
        {bytes(r["word"]): (math.log10(r["c"] + ADD) - below, model.log10(bytes(r["word"])), r["c"] > 0) for r in top}
    )

    rows = rows.withColumn("mark", F.xxhash64("text"))
    pieces_of = rows.select("mark", "doc_id", "held_out", "text").mapInArrow(
        _score_texts(frequent), "mark long, word binary, k long, n long, n_known long, base double, score double, doc_id long, held_out boolean"
    )
    scored = words.select("word", "c").mapInArrow(_score_words(shared), "word binary, c long, logp double")
    met = pieces_of.join(scored.hint("merge"), "word", "left")
    c = F.coalesce("c", F.lit(0))
    sums = met.groupBy("doc_id", "mark").agg(
        F.count("held_out").alias("copies"),  # rows that repeat an id and its text
        F.max("held_out").alias("held_out"),
        F.sum("n").alias("n"),
        F.sum(F.col("n_known") + F.when(c > 0, F.col("k")).otherwise(0)).alias("n_known"),
        F.sum(F.col("base") + F.when(F.col("k") > 0, F.col("k") * (F.log10(c + ADD) - below)).otherwise(0.0)).alias("base"),
        F.sum(F.col("score") + F.when(F.col("k") > 0, F.col("k") * F.col("logp")).otherwise(0.0)).alias("score"),
    )
    end_base = math.log10(ends + ADD) - below
    each = lambda x: F.col(x) / F.col("copies")
    one = sums.select(
        "doc_id", "held_out", "copies",
        (each("n").cast("long") + 1).alias("n_tokens"),
        (each("n_known").cast("long") + (1 if ends else 0)).alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (each("base") + end_base).alias("base_score"),
        (each("score") + model.end).alias("score"),
    )
    return one.select("*", F.explode(F.sequence(F.lit(1).cast("long"), "copies")).alias("copy")).drop("copies", "copy")


def op3_lattice_scoring(spark, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"))
