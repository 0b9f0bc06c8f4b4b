"""Inner-product search over a vector table: exact by ball trees, approximate by an inverted file.

Candidates are dealt once into shards of about ``SHARD`` vectors and stay there; a query travels to each shard that it has to visit. A task reads
a shard's vectors, builds its index and then answers the shard's queries batch by batch, so neither side is multiplied by the other and memory is that of one shard.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, IntegerType, StructField, StructType

from .common import table, tidied, written

SHARD = 2048
#: Rounds in which an exact search sends queries on, each with the kth score found so far; how many times more shards than so far an approximate one visits in the next round.
WAVES, WIDER = 3, 4
#: Bounds of the sample that the inverted file is fitted on, of its queries, and of its lists.
FIT_ROWS, FIT_QUERIES, LISTS = 65_536, 256, 8192


def vectors(df: DataFrame, nonzero: bool) -> DataFrame:
    """vec_id and embedding of the rows that take part, each id once.

    Left out: null ids, null or empty vectors, those with a null, infinite or NaN component, zero vectors if
    ``nonzero``, and vectors whose length is not the most frequent one (the smaller, if two are). Of rows that share an id the
    smallest vector counts.
    """
    x = F.col("embedding")
    fine = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    ok = F.col("vec_id").isNotNull() & x.isNotNull() & (F.size(x) > 0) & fine
    if nonzero:
        ok &= F.exists(x, lambda v: v != 0)
    rows = df.select("vec_id", "embedding").where(ok)
    sizes = rows.groupBy(F.size("embedding").alias("n")).count().orderBy(F.desc("count"), "n").limit(1).collect()
    rows = rows.where(F.size("embedding") == (sizes[0]["n"] if sizes else 0))
    return written(rows.groupBy("vec_id").agg(F.min("embedding").alias("embedding")))


def matrix(column, kind=np.float64) -> np.ndarray:
    c = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not len(c):
        return np.zeros((0, 0), dtype=kind)
    return c.flatten().to_numpy(zero_copy_only=False).reshape(len(c), -1).astype(kind)


def _parts(rows: int, most: int) -> int:
    return max(1, -(-rows // most))


def _at_shards(held: DataFrame, asked: DataFrame, index: Callable[[pa.Table], Callable[[pa.Table], pa.Table]], schema: str, parts: int) -> DataFrame:
    """What ``index(a shard's rows)`` answers to the queries sent to it.

    ``held`` and ``asked`` have an integer ``shard``. Rows meet sorted by shard, vectors before queries; a shard without vectors or without queries gives nothing.
    """
    columns = list(dict.fromkeys([*held.columns, *asked.columns]))
    fill = lambda df, other, kind: df.select(
        F.lit(kind).alias("kind"), *[F.col(c) if c in df.columns else F.lit(None).cast(other.schema[c].dataType).alias(c) for c in columns]
    )
    rows = fill(held, asked, 0).unionByName(fill(asked, held, 1))

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, vectors, ask = None, [], None
        for b in batches:
            if not b.num_rows:
                continue
            s, k = b.column("shard").to_numpy(), b.column("kind").to_numpy()
            cut = np.flatnonzero((s[1:] != s[:-1]) | (k[1:] != k[:-1])) + 1
            for lo, hi in zip([0, *cut.tolist()], [*cut.tolist(), b.num_rows], strict=True):
                if s[lo] != shard:
                    shard, vectors, ask = s[lo], [], None
                if k[lo] == 0:
                    vectors.append(b.slice(lo, hi - lo))
                elif vectors:
                    ask = ask or index(pa.Table.from_batches(vectors))
                    yield from ask(pa.Table.from_batches([b.slice(lo, hi - lo)])).combine_chunks().to_batches()

    return rows.repartitionById(parts, F.col("shard")).sortWithinPartitions("shard", "kind").mapInArrow(run, schema)


def _best(found: DataFrame, k: int) -> DataFrame:
    """The k best of each query, ties to the smaller vec_id; Spark limits groups before the shuffle."""
    from pyspark.sql import Window

    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return (
        found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
    )


# ------------------------------------------------------------------ exact: ball trees


class BallTree:
    """Nested balls over integer-valued vectors; each leaf holds at most ``leaf`` of them, or equal ones."""

    def __init__(self, points: np.ndarray, leaf: int = 128):
        self.nodes: list[tuple[np.ndarray, float, int, int, np.ndarray | None]] = []  # centre, radius, left, right, rows
        self.points = points
        stack = [(np.arange(len(points)), -1, 0)]
        links: dict[int, list[int]] = {}
        while stack:
            rows, parent, _ = stack.pop()
            own = points[rows]
            centre = own.mean(axis=0)
            away = np.sqrt(((own - centre) ** 2).sum(axis=1))
            at = len(self.nodes)
            self.nodes.append((centre, float(away.max()) * (1 + 1e-9) + 1e-9, -1, -1, rows))
            if parent >= 0:
                links.setdefault(parent, []).append(at)
            if len(rows) > leaf and away.max() > 0:
                a = own[np.argmax(away)]
                b = own[np.argmax(((own - a) ** 2).sum(axis=1))]
                side = own @ (b - a)
                order = np.argsort(side, kind="stable")
                half = len(rows) // 2
                stack.append((rows[order[:half]], at, 0))
                stack.append((rows[order[half:]], at, 1))
        for parent, (left, right) in links.items():
            c, r, _, _, _ = self.nodes[parent]
            self.nodes[parent] = (c, r, left, right, None)
        self.centres = np.array([n[0] for n in self.nodes])
        self.radii = np.array([n[1] for n in self.nodes])

    def search(self, q: np.ndarray, own: int, ids: np.ndarray, k: int, floor: float) -> list[tuple[float, int]]:
        """Up to k (score, id) of largest inner product, none below ``floor``; nodes in order of their upper bound."""
        bound = self.centres @ q + np.sqrt(q @ q) * self.radii
        bound += np.abs(bound) * 1e-9 + 1e-6
        heap = [(-bound[0], 0)]
        best: list[tuple[float, int]] = []  # a heap of (score, -id): the worst first
        while heap:
            b, at = heapq.heappop(heap)
            if -b < floor:
                break
            _, _, left, right, rows = self.nodes[at]
            if rows is None:
                for child in (left, right):
                    if bound[child] >= floor:
                        heapq.heappush(heap, (-bound[child], child))
                continue
            score = self.points[rows] @ q
            for i in np.flatnonzero(score >= floor):
                if (v := int(ids[rows[i]])) != own:
                    item = (float(score[i]), -v)
                    if len(best) < k:
                        heapq.heappush(best, item)
                    elif item > best[0]:
                        heapq.heapreplace(best, item)
            if len(best) == k:
                floor = max(floor, best[0][0])
        return [(s, -v) for s, v in best]


def _integers(x: np.ndarray) -> np.ndarray:
    return np.floor(256.0 * x)


def _exact_index(k: int):
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])

    def index(rows: pa.Table):
        ids, points = rows.column("vec_id").to_numpy(), _integers(matrix(rows.column("embedding")))
        tree, most = BallTree(points), np.abs(points).max() * points.shape[1]

        def ask(asks: pa.Table) -> pa.Table:
            out: list[tuple[int, int, int]] = []
            queries = _integers(matrix(asks.column("q")))
            floors = asks.column("floor").to_numpy(zero_copy_only=False)
            if most * np.abs(queries).max() < 2**53:  # sums of doubles are then exact
                for own, q, floor in zip(asks.column("ask").to_pylist(), queries, floors, strict=True):
                    out += [(own, v, int(s)) for s, v in tree.search(q, own, ids, k, -np.inf if np.isnan(floor) else floor)]
            else:
                exact = [[int(x) for x in p] for p in points]
                for own, q in zip(asks.column("ask").to_pylist(), queries, strict=True):
                    qi = [int(x) for x in q]
                    scored = ((max(-(2**63), min(2**63 - 1, sum(a * b for a, b in zip(p, qi, strict=True)))), -int(v)) for p, v in zip(exact, ids, strict=True) if v != own)
                    out += [(own, -v, s) for s, v in heapq.nlargest(k, scored)]
            return pa.Table.from_arrays([pa.array(c, type=pa.int64()) for c in (zip(*out, strict=True) if out else ([], [], []))], schema=schema)

        return ask

    return index


def exact_top_k(df: DataFrame, k: int = 5, every: int = 50) -> DataFrame:
    """query_id, rank, vec_id, score of the k largest integer inner products for each vec_id divisible by ``every``.

    Each shard has a ball tree. Every query is first searched in its own shard; the other shards follow in WAVES rounds, and with each round a query carries the
    kth score that it has found so far, below which no node is opened. Scores beyond the range of a long are cut to its ends; products too large for
    exact sums of doubles are added up as whole numbers, without a tree. See ``vectors`` for rows that take no part.
    """
    rows = vectors(df, nonzero=False)
    asked = rows.where(F.col("vec_id") % every == 0)
    shards = _parts(rows.count(), SHARD)
    home = F.pmod(F.xxhash64("vec_id"), F.lit(shards)).cast("int")
    held = rows.select("vec_id", "embedding", home.alias("shard"))
    asks = asked.select(F.col("vec_id").alias("ask"), F.col("embedding").alias("q"), home.alias("home"), F.lit(float("nan")).alias("floor"))

    def search(questions: DataFrame, own: DataFrame) -> DataFrame:
        return written(_at_shards(own, questions, _exact_index(k), "query_id long, vec_id long, score long", shards))

    found = search(asks.withColumnRenamed("home", "shard"), held)
    waves = min(WAVES, shards - 1)
    for wave in range(waves):
        kth = _best(found, k).groupBy(F.col("query_id").alias("ask")).agg(F.when(F.count("*") >= k, F.min("score")).cast("double").alias("kth"))
        sent = (
            asks.join(kth, "ask", "left").withColumn("floor", F.coalesce("kth", "floor"))
            # the shards of this round, counted on from the query's own
            .withColumn("step", F.explode(F.sequence(F.lit(1 + wave * (shards - 1) // waves), F.lit((wave + 1) * (shards - 1) // waves))))
            .select("ask", "q", "floor", F.pmod(F.col("home") + F.col("step"), F.lit(shards)).cast("int").alias("shard"))
        )
        found = found.union(search(sent, held))
    return _best(found, k)


# ------------------------------------------------------------------ approximate: inverted file, product quantiser


def _kmeans(x: np.ndarray, k: int, rounds: int, seed: int) -> np.ndarray:
    rng = np.random.default_rng(seed)
    centres = x[rng.choice(len(x), size=k, replace=len(x) < k)].copy()
    for _ in range(rounds):
        near = _nearest(x, centres)
        total = np.zeros_like(centres)
        np.add.at(total, near, x)
        n = np.bincount(near, minlength=k)
        centres[n > 0] = total[n > 0] / n[n > 0, None]
    return centres


def _nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    half = 0.5 * (centres**2).sum(axis=1)
    return np.concatenate([np.argmax(x[i : i + 2048] @ centres.T - half, axis=1) for i in range(0, len(x), 2048)] or [np.zeros(0, int)])


class InvertedFile:
    """Coarse centroids, one codebook per slice of the residuals, and the number of lists a query has to visit.

    The number is the least for which the lists hold ``coverage`` of the true neighbours of sample queries within the sample. Neighbours
    in the whole table are nearer than those, so its coverage is no less.
    """

    def __init__(self, sample: np.ndarray, lists: int, k: int, coverage: float, width: int = 2, codes: int = 256):
        self.k, self.dim = k, sample.shape[1]
        self.width = width if self.dim % width == 0 else 1
        x = sample.astype(np.float32)
        self.coarse = _kmeans(x, min(lists, len(x)), 8, 1)
        home = _nearest(x, self.coarse)
        rest = x - self.coarse[home]
        self.books = np.stack([
            _kmeans(rest[:8192, j : j + self.width], min(codes, len(x)), 6, 2 + j) for j in range(0, self.dim, self.width)
        ])
        asked = np.random.default_rng(9).permutation(len(x))[:FIT_QUERIES]
        near = x[asked] @ x.T
        near[np.arange(len(asked)), asked] = -np.inf
        top = np.argsort(-near, axis=1)[:, : min(k, len(x) - 1)]
        rank = np.argsort(np.argsort(-(x[asked] @ self.coarse.T), axis=1), axis=1)
        need = np.sort(np.take_along_axis(rank, home[top], axis=1).ravel())
        self.visits = int(need[min(len(need) - 1, int(coverage * len(need)))]) + 1 if len(need) else len(self.coarse)

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        home = _nearest(x, self.coarse)
        rest = x - self.coarse[home]
        codes = [_nearest(rest[:, j * self.width : (j + 1) * self.width], b) for j, b in enumerate(self.books)]
        return home, np.stack(codes, axis=1).astype(np.uint8)

    def tables(self, q: np.ndarray) -> np.ndarray:
        """Inner product of each slice of each query with each code: (slices, queries, codes)."""
        cut = q.reshape(len(q), len(self.books), self.width)
        return np.einsum("qjw,jcw->jqc", cut, self.books, optimize=True)


def _assign(index: InvertedFile):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                home, codes = index.encode(matrix(b.column("embedding"), np.float32))
                yield pa.RecordBatch.from_arrays(
                    [b.column("vec_id"), b.column("embedding"), pa.array(home.astype(np.int32)), pa.array([c.tobytes() for c in codes], type=pa.binary())],
                    names=["vec_id", "embedding", "list", "code"],
                )

    return run


def _route(index: InvertedFile, shard_of: np.ndarray, counts: np.ndarray, least: int):
    """For each query and each shard that holds a list it visits: those lists, and the round in which it goes there, nearest lists first. It visits on until they hold ``least`` vectors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, shards, lists, waves = [], [], [], []
            q = matrix(b.column("embedding"), np.float32)
            for i in range(b.num_rows):
                order = np.argsort(-(index.coarse @ q[i]), kind="stable")
                enough = int(np.searchsorted(np.cumsum(counts[order]), least)) + 1
                visit = order[: max(index.visits, enough)]
                there, first = np.unique(shard_of[visit], return_index=True)
                at, wave, until = 0, 0, 1
                for s in there[np.argsort(first)]:
                    if at == until:
                        wave, until = wave + 1, until * (WIDER + 1)
                    rows.append(i)
                    shards.append(int(s))
                    waves.append(wave)
                    lists.append(visit[shard_of[visit] == s].astype(np.int32).tolist())
                    at += 1
            t = pa.Table.from_batches([b]).take(pa.array(rows, type=pa.int64()))
            for name, column, kind in (("first", shards, pa.int32()), ("wave", waves, pa.int32()), ("lists", lists, pa.list_(pa.int32()))):
                t = t.append_column(name, pa.array(column, type=kind))
            yield from t.combine_chunks().to_batches()

    return run


def _list_index(index: InvertedFile, k: int, depth: int):
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])

    def build(rows: pa.Table):
        lists = rows.column("list").to_numpy()
        order = np.lexsort((rows.column("vec_id").to_numpy(), lists))
        rows = rows.take(pa.array(order))
        ids, lists = rows.column("vec_id").to_numpy(), lists[order]
        points = matrix(rows.column("embedding"))
        codes = np.frombuffer(b"".join(rows.column("code").to_pylist()), dtype=np.uint8).reshape(len(ids), -1)
        present, first = np.unique(lists, return_index=True)
        bounds = dict(zip(present.tolist(), zip(first.tolist(), [*first[1:].tolist(), len(ids)], strict=True), strict=True))

        def ask(asks: pa.Table) -> pa.Table:
            out: tuple[list, list, list] = ([], [], [])
            owns, visits = asks.column("ask").to_numpy(), asks.column("lists").to_pylist()
            exact, floors = matrix(asks.column("q")), asks.column("floor").to_numpy()
            for at in range(0, len(owns), 128):
                q = exact[at : at + 128]
                tables = index.tables(q.astype(np.float32))
                toward = q.astype(np.float32) @ index.coarse.T
                near = np.full((len(q), len(ids)), -np.inf, dtype=np.float32)
                by_list: dict[int, list[int]] = {}
                for i, visited in enumerate(visits[at : at + 128]):
                    for v in visited:
                        by_list.setdefault(v, []).append(i)
                for v, who in by_list.items():
                    if v in bounds:
                        a, z = bounds[v]
                        part = np.repeat(toward[who, v][:, None], z - a, axis=1)
                        for j in range(len(tables)):
                            part += tables[j][who][:, codes[a:z, j]]
                        near[who, a:z] = part
                for i in range(len(q)):
                    got = np.flatnonzero(near[i] > -np.inf)
                    got = got[ids[got] != owns[at + i]]
                    if len(got) > depth:  # every vector at the last approximate score stays, so ties are seen whole
                        cut = np.partition(near[i][got], len(got) - depth)[len(got) - depth]
                        above, level = got[near[i][got] > cut], got[near[i][got] == cut]
                        got = np.concatenate((above, level[np.argsort(ids[level])][: depth]))
                    score = (points[got] * q[i]).sum(axis=1)
                    got, score = got[score >= floors[at + i]], score[score >= floors[at + i]]
                    best = np.lexsort((ids[got], -score))[:k]
                    out[0].extend([int(owns[at + i])] * len(best))
                    out[1].extend(ids[got][best].tolist())
                    out[2].extend(score[best].tolist())
            return pa.Table.from_arrays([pa.array(c, type=f.type) for c, f in zip(out, schema, strict=True)], schema=schema)

        return ask

    return build


def inverted_file_search(df: DataFrame, k: int = 20, every: int = 20, coverage: float = 0.97, depth: int = 160) -> DataFrame:
    """query_id, rank, vec_id, score of the k nearest found by inner product for each vec_id divisible by ``every``.

    Centroids (2 sqrt(n), at most LISTS) and codebooks are fitted on a sample of about FIT_ROWS vectors at most; every vector is indexed. Within a shard the ``depth`` best
    by table sums are ranked again by exact double products of the original vectors. A query visits the shards of its nearest lists first and then, in each round, WIDER times as many as so far,
    with the kth score that it has found: a shard gives back only what is no worse, so what meets at the end grows with the logarithm of the number of shards. Lists lie side by side in shards; a list longer than two shards is cut by a hash. See ``vectors`` for rows that take no part.
    """
    spark = df.sparkSession
    rows = vectors(df, nonzero=True)
    n = rows.count()
    schema = "query_id long, vec_id long, score double"
    if n == 0:
        return _best(spark.createDataFrame([], schema), k)
    lists = int(min(LISTS, max(1, 2 * n**0.5)))
    share = min(1.0, min(FIT_ROWS, max(20_000, 8 * lists)) / n)
    picked = rows.where(F.shiftrightunsigned(F.xxhash64("vec_id", F.lit(7)), 4) < max(1, int(share * (1 << 60)))).orderBy("vec_id").select("embedding")
    sample = matrix(picked.toArrow().column("embedding"))
    if not len(sample):
        sample = matrix(rows.orderBy("vec_id").limit(1).toArrow().column("embedding"))
    index = InvertedFile(sample, lists, k, coverage)
    kinds = StructType([*rows.schema.fields, StructField("list", IntegerType()), StructField("code", BinaryType())])
    placed = written(rows.mapInArrow(_assign(index), kinds))
    counts = np.zeros(len(index.coarse), dtype=np.int64)
    for r in placed.groupBy("list").count().collect():  # one row per list
        counts[r["list"]] = r["count"]
    group = (np.cumsum(counts) - counts) // SHARD
    group = np.unique(group, return_inverse=True)[1]
    size = np.bincount(group, weights=counts).astype(np.int64)
    cuts = np.maximum(1, -(-size // (2 * SHARD)))
    first = np.cumsum(cuts) - cuts  # the shards of a group stand side by side
    facts = spark.createDataFrame([(i, int(first[g]), int(cuts[g])) for i, g in enumerate(group)], "list int, first int, cuts int")
    asked = rows.where(F.col("vec_id") % every == 0)
    own_cut = F.pmod(F.xxhash64("vec_id", F.lit(3)), F.col("cuts")).cast("int")
    held = placed.join(F.broadcast(facts), "list").select("vec_id", "embedding", "list", "code", (F.col("first") + own_cut).alias("shard"))  # at most LISTS rows
    per_group = facts.select("first", "cuts").distinct()
    kinds = StructType([*rows.schema.fields, StructField("first", IntegerType()), StructField("wave", IntegerType()), StructField("lists", ArrayType(IntegerType()))])
    routed = (
        asked.mapInArrow(_route(index, first[group], counts, 4 * k + 1), kinds)
        .join(F.broadcast(per_group), "first")
        .withColumn("cut", F.explode(F.sequence(F.lit(0), F.col("cuts") - 1)))
        .select(F.col("vec_id").alias("ask"), F.col("embedding").alias("q"), "lists", "wave", (F.col("first") + F.col("cut")).alias("shard"))
    )
    routed = written(routed)
    found = None
    for wave in range((routed.agg(F.max("wave")).first()[0] or 0) + 1):
        sent = routed.where(F.col("wave") == wave).drop("wave")
        if found is None:
            sent = sent.withColumn("floor", F.lit(float("-inf")))
        else:
            kth = _best(found, k).groupBy(F.col("query_id").alias("ask")).agg(F.when(F.count("*") >= k, F.min("score")).alias("floor"))
            sent = sent.join(kth, "ask", "left").withColumn("floor", F.coalesce("floor", F.lit(float("-inf"))))
        got = written(_at_shards(held, sent, _list_index(index, k, depth), schema, int(cuts.sum())))
        found = got if found is None else found.union(got)
    return _best(found, k)


def op5_inverted_file_search(spark, sf_dir: str) -> DataFrame:
    return inverted_file_search(table(spark, sf_dir, "embeddings"))


def op9_exact_top_k(spark, sf_dir: str) -> DataFrame:
    return exact_top_k(table(spark, sf_dir, "embeddings"))


OP9_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.e, c.e)::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id)
SELECT query_id, rank::INTEGER AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s) WHERE rank <= 5
"""
