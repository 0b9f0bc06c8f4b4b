"""Best-fit packing in bulk-synchronous steps.

Pieces are range-sorted by length and ranked within their length. Because a length and a gap are integers of
at most the capacity, the state of a step is a histogram: how many pieces of each length, how many sequences of
each gap. A step takes the longest lengths left, sweeps the gaps upward from the smallest that holds them (the
successor), resolves which piece goes into which sequence by rank, and moves the sequences to their new gaps;
what no gap holds opens new sequences. The plan has one row per (length, run of ranks); a join on length and rank then
places every piece, so no step moves rows.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import running_sums, table, tidied, written

CAPACITY = 2048
#: Encoded units that a worker remembers, of at most so many characters.
REMEMBERED, REMEMBERED_CHARS = 80_000, 40

#: White space as the tokenizer's pattern has it.
WHITE = "\t\n\x0b\x0c\r \x85\xa0  -     　"
_UNIT = re.compile(f" ?[^{WHITE}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+")
_RUN = re.compile(f"[{WHITE}][{WHITE}]")


class _Units(dict):
    """Token ids, as little-endian 32-bit bytes, of units that never merge with their neighbours."""

    def __init__(self, encode, lead: str):
        super().__init__()
        self.encode, self.lead = encode, lead

    def __missing__(self, unit: str) -> bytes:
        out = np.array(self.encode(self.lead + unit), dtype="<u4").tobytes()
        if len(unit) <= REMEMBERED_CHARS and len(self) < REMEMBERED:
            self[unit] = out
        return out


class TokenBytes:
    """Text to token ids of a byte-level BPE file, through remembered units.

    The pattern always cuts before a space that stands between two other characters, and around a single line
    end, so such pieces can be encoded one by one; texts with longer runs of white space are cut by the pattern's own units.
    """

    def __init__(self, name: str):
        import base64

        from mgsketch import _tokenizer_assets as P
        import tiktoken

        with open(P.path(name.replace(".json", ".tiktoken")), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        encode = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.bare, self.led = _Units(encode, ""), _Units(encode, " ")
        self.end = self.bare["\n"]

    def __call__(self, text: str | None) -> bytes:
        if not text:
            return b""
        bare, led = self.bare, self.led
        if _RUN.search(text):
            return b"".join([led[u[1:]] if u[0] == " " and len(u) > 1 else bare[u] for u in _UNIT.findall(text)])
        lines = []
        for line in text.split("\n"):
            first, *rest = line.split(" ")
            lines.append(b"".join([bare[first] if first else b"", *map(led.__getitem__, rest)]))
        return self.end.join(lines)


_LOADED: dict[str, TokenBytes] = {}


def tokens(name: str) -> TokenBytes:
    if name not in _LOADED:
        _LOADED[name] = TokenBytes(name)
    return _LOADED[name]


def piece_batches(name: str, capacity: int):
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = tokens(name)
        tail = np.zeros(1, dtype="<u4").tobytes()
        for b in batches:
            rows = ([], [], [], [], [])
            for d, t in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True):
                ids = encode(t) + tail
                n = len(ids) // 4
                at = 0
                for k in range(-(-n // capacity)):
                    size = (n - 1) % capacity + 1 if k == 0 else capacity
                    for r, v in zip(rows, (d, k, at, size, zlib.crc32(ids[4 * at : 4 * (at + size)])), strict=True):
                        r.append(v)
                    at += size
            yield pa.RecordBatch.from_arrays(
                [pa.array(r, type=t) for r, t in zip(rows, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)],
                names=["doc_id", "piece", "start", "length", "ids_crc32"],
            )

    return run


def plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Rows (length, first rank, last rank + 1, first sequence, pieces of that length in each sequence, offset).

    ``gaps`` maps a gap to runs (first sequence, number); a step's sweep goes from the successor of the length upward.
    """
    gaps: dict[int, list[tuple[int, int]]] = {}
    rows, opened = [], 0
    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        for gap in sorted(g for g in gaps if g >= length):
            each = gap // length
            runs, keep = gaps.pop(gap), []
            for first, number in runs:
                used = min(number, -(-left // each))
                if used:
                    taken = min(left, used * each)
                    rows.append((length, rank, rank + taken, first, each, capacity - gap))
                    rank, left = rank + taken, left - taken
                    full = taken // each
                    if full:
                        gaps.setdefault(gap - each * length, []).append((first, full))
                    if full < used:
                        gaps.setdefault(gap - (taken - full * each) * length, []).append((first + full, 1))
                if used < number:
                    keep.append((first + used, number - used))
            if keep:
                gaps.setdefault(gap, []).extend(keep)
            if not left:
                break
        if left:
            each = capacity // length
            full, rest = divmod(left, each)
            rows.append((length, rank, rank + left, opened, each, 0))
            for number, inside in ((full, each), (1 if rest else 0, rest)):
                if number:
                    gaps.setdefault(capacity - inside * length, []).append((opened, number))
                    opened += number
    return rows


def pack(docs: DataFrame, name: str = "byte_bpe_50k.json", capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for each piece of ``docs`` (doc_id, text).

    A document is its token ids and then id 0; a null or empty text is the id 0 alone. Only documents longer than
    ``capacity`` are cut, and their first piece is the short one. Rows that repeat a document are packed as often.
    An empty table gives an empty result. Extra columns of ``docs`` are not read.
    """
    spark: SparkSession = docs.sparkSession
    pieces = written(
        docs.select("doc_id", "text").mapInArrow(
            piece_batches(name, capacity), "doc_id long, piece int, start long, length long, ids_crc32 long"
        )
    )
    ranked = running_sums(
        pieces.withColumn("__one", F.lit(1).cast("long")), ["length"], ["doc_id", "piece", "ids_crc32"], "__one", "__rank"
    )
    counts = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}  # at most ``capacity`` rows
    steps = plan(counts, capacity)
    rows = spark.createDataFrame(
        steps or [(0, 0, 0, 0, 1, 0)], "length long, __from long, __to long, __first long, __each long, __base long"
    )
    place = F.col("__rank") - F.col("__from")
    return (
        ranked.join(F.broadcast(rows), "length")  # bounded by the capacity: lengths and gaps, not documents
        .where("__rank >= __from and __rank < __to")
        .select(
            "doc_id", "piece", "start", "length", "ids_crc32",
            (F.col("__first") + F.floor(place / F.col("__each"))).cast("long").alias("sequence_id"),
            (F.col("__base") + place % F.col("__each") * F.col("length")).alias("offset"),
        )
    )


def op4_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
