"""Removal of repeated byte strings by bucket-pointer refinement of suffixes.

Suffixes that share their first q bytes form a bucket, numbered by its first suffix. A bucket is refined by sorting it on identifiers
found at later offsets, and the number that one step leaves is the pointer that the next step reads at an offset: ``suffix_array`` does
so until all suffixes of one text are in order, removal until strings of ``depth`` bytes are told apart.

Not every suffix has to be sorted. In each string of ``depth`` bytes the q-gram of least fingerprint is chosen, which depends
on the string alone: equal strings choose it at the same place. Chosen suffixes (about one in 26 for depth 100, q 50) are the
initial buckets. Two steps refine them:

1. Suffixes are sorted on (q-gram, everything that a string of ``depth`` bytes through the q-gram can touch). Equal context as an
   earlier suffix: all of it is repeated, and the suffix is done. A bucket in which several contexts are left stays open; it gets the number of its
   first suffix, which goes back to the documents.
2. Each string that chose an open suffix is sorted on (bucket number at the offset of that suffix, offset, the string's bytes before and behind the q-gram). Of equal
   ones the first stays.

A string's earliest place is always the first suffix of its context, so both steps together are exact. Identifiers of bytes are fingerprints, so that
those at later offsets are read from the same document. Rows are dealt by all that they are sorted on, never by a bucket
alone: a line that stands in a third of all documents, each time in another context, spreads over all tasks, and a bucket is opened by a count that is
aggregated before it is shuffled. Within a task, equal contexts are resolved before the shuffle, so a repeated passage costs one row per block of suffixes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CHUNK_BYTES, U64, Rolling, discard, mix, n_shuffle, parts_of, table, tidied, written

DEPTH, Q = 100, 50
#: Suffixes that a task gathers before it resolves equal ones among them.
BLOCK = 1 << 17
_ROWS = "h long, ctx long, doc long, at long, ext int"
_MARKS = "doc long, code long, h long, first boolean"


def suffix_array(data: bytes, q: int = 2) -> np.ndarray:
    """Start positions of all suffixes of ``data`` in order: q-gram buckets, refined by pointers at doubled offsets.

    Only suffixes in buckets of more than one are sorted again; their pointers are the bucket numbers that
    the last refinement left at the offset reached so far.
    """
    n = len(data)
    if n == 0:
        return np.zeros(0, dtype=np.int64)
    byte = np.zeros(n + q, dtype=np.int64)
    byte[:n] = np.frombuffer(data, dtype=np.uint8).astype(np.int64) + 1
    gram = np.zeros(n, dtype=np.int64)
    for j in range(q):
        gram = gram * 257 + byte[j : j + n]
    order = np.argsort(gram, kind="stable")
    sorted_gram = gram[order]
    starts = np.flatnonzero(np.concatenate(([True], sorted_gram[1:] != sorted_gram[:-1])))
    pointer = np.zeros(n + 1, dtype=np.int64)  # a bucket is named by its first slot; past the end is below all
    pointer[n] = -1
    pointer[order] = np.repeat(starts, np.diff(np.append(starts, n)))
    offset = q
    while True:
        size = np.bincount(pointer[:n], minlength=n)
        slots = np.flatnonzero(size[pointer[order]] > 1)
        if not len(slots):
            return order
        rest = order[slots]
        later = pointer[np.minimum(rest + offset, n)]
        again = np.lexsort((later, pointer[rest]))
        rest, later = rest[again], later[again]
        order[slots] = rest
        fresh = np.ones(len(rest), dtype=bool)
        fresh[1:] = (pointer[rest[1:]] != pointer[rest[:-1]]) | (later[1:] != later[:-1])
        first = np.flatnonzero(fresh)
        pointer[rest] = np.repeat(slots[first], np.diff(np.append(first, len(rest))))
        offset *= 2


def _slide(a: np.ndarray, width: int, best) -> np.ndarray:
    """best over a[i : i + width] for each i, by doubling."""
    size = 1
    while size * 2 <= width:
        a = best(a[:-size], a[size:])
        size *= 2
    return best(a[: len(a) - (width - size)], a[width - size :]) if width > size else a


def anchors(data: np.ndarray, ends: np.ndarray, depth: int, q: int):
    """Chosen suffixes of the documents that end at ``ends``: position, bucket, context identifier, bytes to its left and right; and each gram's value, of which the least is chosen."""
    n, width = len(data), depth - q + 1
    begins = np.concatenate(([0], ends[:-1]))
    if not len(data) or np.max(ends - begins) < depth:
        return None
    roll = Rolling(data)
    gram = roll.grams(q)
    end_of = np.repeat(ends, ends - begins)
    value = (gram >> U64(32)).astype(np.uint32) >> np.uint32(1)
    at = np.arange(len(gram))
    inside = at + q <= end_of[: len(gram)]
    value[~inside] = np.iinfo(np.uint32).max
    least = _slide(value, width, np.minimum)
    least[np.arange(len(least)) + depth > end_of[: len(least)]] = 0
    padded = np.zeros(len(gram) + width - 1, dtype=np.uint32)
    padded[width - 1 : width - 1 + len(least)] = least + np.uint32(1)
    most = _slide(padded, width, np.maximum)[: len(gram)]
    pos = np.flatnonzero(inside & (most == value + np.uint32(1)))
    begin_of = np.repeat(begins, ends - begins)[pos]
    lo = np.minimum(depth - q, pos - begin_of)
    hi = np.minimum(depth, end_of[pos] - pos)
    ctx = mix(roll.slices(pos - lo, pos + hi) + lo.astype(U64) * U64(0x9FB21C651E98DF25))
    return pos, gram[pos], ctx, lo, hi, value


def _documents(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, list[int]]]:
    """Blocks of about CHUNK_BYTES: bytes, ends, ids and row numbers of documents with an id."""
    ids = batch.column("doc_id").to_pylist()
    run, size = [], 0
    texts = batch.column("text").to_pylist()

    def block(run):
        raw = [texts[i].encode("utf-8", "surrogatepass") for i in run]
        return (np.frombuffer(b"".join(raw), dtype=np.uint8), np.cumsum([len(r) for r in raw]), np.array([ids[i] for i in run], dtype=np.int64), run)

    for i, t in enumerate(texts):
        if t and ids[i] is not None:
            run.append(i)
            size += len(t)
            if size > CHUNK_BYTES:
                yield block(run)
                run, size = [], 0
    if run:
        yield block(run)


def _resolved(rows: list[tuple[np.ndarray, ...]]) -> pa.RecordBatch:
    """Rows (h, ctx, doc, at, lo, hi) of one task: the first of each (h, ctx), and the others as known repeats (negative ext)."""
    h, ctx, doc, at, lo, hi = (np.concatenate(c) for c in zip(*rows, strict=True))
    order = np.lexsort((at, doc, ctx, h))
    h, ctx, doc, at, lo, hi = (c[order] for c in (h, ctx, doc, at, lo, hi))
    fresh = np.ones(len(h), dtype=bool)
    fresh[1:] = (h[1:] != h[:-1]) | (ctx[1:] != ctx[:-1])
    first = np.flatnonzero(fresh)[np.cumsum(fresh) - 1]
    repeat = (doc != doc[first]) | (at != at[first])
    ext = (lo * 256 + hi).astype(np.int32)
    ext[repeat] *= -1
    key = np.where(repeat, mix(doc.astype(U64) + at.astype(U64)), h)  # repeats go anywhere
    return pa.RecordBatch.from_arrays(
        [pa.array(key.view(np.int64)), pa.array(np.where(repeat, U64(0), ctx).view(np.int64)), pa.array(doc), pa.array(at), pa.array(ext)],
        names=["h", "ctx", "doc", "at", "ext"],
    )


def chosen(depth: int, q: int):
    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in batches:
            for data, ends, ids, _ in _documents(b):
                if (found := anchors(data, ends, depth, q)) is None:
                    continue
                pos, gram, ctx, lo, hi, _ = found
                owner = np.searchsorted(ends, pos, side="right")
                held.append((gram, ctx, ids[owner], pos - np.concatenate(([0], ends[:-1]))[owner], lo, hi))
                size += len(pos)
                if size >= BLOCK:
                    yield _resolved(held)
                    held, size = [], 0
        if held:
            yield _resolved(held)

    return run


def strings(depth: int, q: int):
    """Strings of ``depth`` bytes that chose an open suffix, named by that suffix's bucket number and offset and by their other bytes.

    Equal strings choose the suffix at the same place. Where a repeat is not known yet, both suffixes are the first of their contexts and their
    bucket holds both contexts, so both are open; a string that chose a suffix that is not open has nothing left to find.
    """

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in batches:
            places = b.column("places")
            cut = places.offsets.to_numpy() - places.offsets[0].as_py()
            flat = places.flatten()
            at, number = (flat.field(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            for data, ends, ids, rows in _documents(b):
                begins = np.concatenate(([0], ends[:-1]))
                if (found := anchors(data, ends, depth, q)) is None:
                    continue
                roll = Rolling(data)
                pointer = np.full(len(data) + 1, -1, dtype=np.int64)  # into the bucket numbers
                for k, i in enumerate(rows):
                    pointer[begins[k] + at[cut[i] : cut[i + 1]]] = np.arange(cut[i], cut[i + 1])
                least = _slide((found[5].astype(U64) << U64(32)) | np.arange(len(found[5]), dtype=U64), depth - q + 1, np.minimum)
                chose = (least & U64(0xFFFFFFFF)).astype(np.int64)
                for k, i in enumerate(rows):
                    p = np.flatnonzero(pointer[chose[begins[k] : max(begins[k], ends[k] - depth + 1)]] >= 0)
                    if not len(p):
                        continue
                    s = p + begins[k]
                    a = chose[s]
                    bucket = mix(number[pointer[a]].astype(U64) + (a - s).astype(U64) * U64(0x9FB21C651E98DF25))
                    rest = mix(roll.slices(s, a) * U64(0xC2B2AE3D27D4EB4F) + roll.slices(a + q, s + depth))
                    zero = np.zeros(len(p), dtype=np.int64)
                    held.append((bucket, rest, zero + ids[k], p, zero, zero + depth))
                    size += len(p)
                    if size >= BLOCK:
                        yield _resolved(held)
                        held, size = [], 0
        if held:
            yield _resolved(held)

    return run


@tidied
def refined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (h, ctx, doc, at) to marks: spans that repeat an earlier one, and the place of each context's first suffix.

    Streams in constant space: only the current context's first row is held.
    """
    last = None  # h, ctx, doc, at: of the current context, its first row
    for b in batches:
        h, ctx, doc, at, ext = (b.column(c).to_numpy(zero_copy_only=False) for c in ("h", "ctx", "doc", "at", "ext"))
        known = ext < 0
        wide = np.abs(ext.astype(np.int64))
        rest = np.flatnonzero(~known)
        first = np.zeros(len(h), dtype=bool)
        repeat = known.copy()
        if len(rest):
            hh, cc, dd, aa = h[rest], ctx[rest], doc[rest], at[rest]
            fresh = np.ones(len(rest), dtype=bool)
            fresh[1:] = (hh[1:] != hh[:-1]) | (cc[1:] != cc[:-1])
            fresh[0] = last is None or (hh[0], cc[0]) != last[:2]
            starts = np.flatnonzero(fresh)
            of = np.cumsum(fresh)
            first_doc = np.concatenate(([last[2] if last else 0], dd[starts]))[of]
            first_at = np.concatenate(([last[3] if last else 0], aa[starts]))[of]
            first[rest[starts]] = True
            repeat[rest] = (dd != first_doc) | (aa != first_at)
            last = (hh[-1], cc[-1], first_doc[-1], first_at[-1])
        keep = first | repeat  # the rest repeats a row of the same place
        span = ((at - wide // 256) << 9) | (wide // 256 + wide % 256)
        yield pa.RecordBatch.from_arrays(
            [pa.array(doc[keep]), pa.array(np.where(first, at, span)[keep]), pa.array(np.where(first, h, 0)[keep]), pa.array(first[keep])], names=["doc", "code", "h", "first"]
        )


def repeated_spans(docs: DataFrame, depth: int = DEPTH, q: int = Q) -> DataFrame:
    """(doc_id, spans) for documents with repeats; a span is start * 512 + length, spans may overlap."""
    parts = n_shuffle(docs.sparkSession)

    def refine(rows: DataFrame) -> DataFrame:
        dealt = rows.repartition(parts, "h", "ctx").sortWithinPartitions("h", "ctx", "doc", "at")
        return dealt.mapInArrow(refined, _MARKS)

    docs = docs.select("doc_id", "text")
    marks = written(refine(docs.mapInArrow(chosen(depth, q), _ROWS)), "first")
    firsts, repeats = parts_of(marks, "first", ("true", "false"))
    slot = F.min(F.struct("doc", "code")).alias("slot")
    buckets = firsts.groupBy("h").agg(F.count("*").alias("n"), slot).where("n > 1").select("h", F.xxhash64("slot.doc", "slot.code").alias("bucket"))
    # a bucket with very many contexts is one key of this join; Spark splits it where it is large (skew join)
    opened = firsts.join(buckets, "h").groupBy(F.col("doc").alias("doc_id")).agg(F.collect_list(F.struct("code", "bucket")).alias("places"))
    opened = written(opened)
    discard(firsts)
    more = written(refine(docs.join(opened.hint("shuffle_hash"), "doc_id").mapInArrow(strings(depth, q), _ROWS)).where("not first").select("doc", "code"))
    discard(opened)
    spans = repeats.select("doc", "code").union(more)
    return spans.groupBy(F.col("doc").alias("doc_id")).agg(F.collect_list("code").alias("spans"))


def _cut(text: str | None, spans) -> tuple[bytes, int, int, int]:
    """What is left of the text's bytes; bytes in all, bytes removed, maximal runs removed."""
    raw = text.encode("utf-8", "surrogatepass") if text else b""
    if spans is None or not len(spans):
        return raw, len(raw), 0, 0
    s = np.sort(np.asarray(spans, dtype=np.int64))
    start, end = np.minimum(s >> 9, len(raw)), np.minimum((s >> 9) + (s & 511), len(raw))
    end = np.maximum.accumulate(end)
    fresh = np.concatenate(([True], start[1:] > end[:-1]))
    lo = start[fresh]
    hi = np.append(end[np.flatnonzero(fresh)[1:] - 1], end[-1])
    kept, at = [], 0
    for a, z in zip(lo.tolist(), hi.tolist(), strict=True):
        kept.append(raw[at:a])
        at = z
    kept.append(raw[at:])
    return b"".join(kept), len(raw), int((hi - lo).sum()), len(lo)


@tidied
def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        texts, spans = b.column("text"), b.column("spans")
        rows = []
        for i in range(b.num_rows):
            left, n, gone, runs = _cut(texts[i].as_py(), spans[i].values.to_numpy(zero_copy_only=False) if spans[i].is_valid else None)
            rows.append((n, gone, runs, hashlib.sha256(left).hexdigest()))
        n, gone, runs, sha = zip(*rows, strict=True) if rows else ((), (), (), ())
        yield pa.RecordBatch.from_arrays(
            [b.column("doc_id"), *(pa.array(c, type=pa.int64()) for c in (n, gone, runs)), pa.array(sha, type=pa.string())],
            names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"],
        )


def removal_digests(docs: DataFrame, depth: int = DEPTH, q: int = Q) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for each row of ``docs`` (doc_id, text).

    A null or empty text has no bytes. Strings are compared over all rows with an id; a row without an id neither loses
    bytes nor counts as earlier. A row that repeats another in full (same id, same text) is the same document: neither removes the other. Rows
    that share an id with another text get the removals found for that id. Extra columns of ``docs`` are not read.
    """
    spans = repeated_spans(docs, depth, q)
    joined = docs.select("doc_id", "text").join(spans.hint("shuffle_hash"), "doc_id", "left")
    return joined.mapInArrow(_digests, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def without_repeats(docs: DataFrame, depth: int = DEPTH, q: int = Q) -> DataFrame:
    """``docs`` with repeated strings removed from ``text`` and, if there, ``n_chars`` counted again; every column stays.

    A character of which only some bytes are repeated goes as a whole. A null text stays null.
    """
    spans = repeated_spans(docs, depth, q).withColumnRenamed("spans", "__spans")
    names, schema = docs.columns, docs.schema

    @tidied
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts, marks = b.column("text").to_pylist(), b.column("__spans")
            new = [
                t if t is None or not marks[i].is_valid
                else _cut(t, marks[i].values.to_numpy(zero_copy_only=False))[0].decode("utf-8", "ignore")
                for i, t in enumerate(texts)
            ]
            made = {"text": pa.array(new, type=b.schema.field("text").type)}
            if "n_chars" in names:
                kept = b.column("n_chars")
                made["n_chars"] = pa.array([len(t) if t is not None else k for t, k in zip(new, kept.to_pylist(), strict=True)], type=kept.type)
            yield pa.RecordBatch.from_arrays([made.get(c, b.column(c)) for c in names], names=names)

    joined = docs.join(spans.hint("shuffle_hash"), "doc_id", "left")
    return joined.mapInArrow(cut, schema)


def op8_suffix_array_dedup(spark, sf_dir: str) -> DataFrame:
    return removal_digests(table(spark, sf_dir, "documents"))
