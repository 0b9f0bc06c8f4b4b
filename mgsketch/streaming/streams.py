"""Streaming forms. Bitmaps and minima ignore repeats, so their state stands replays; everything here is bounded by the sketch's size.

``run`` drives a stream over what is there into a Parquet sink and reads it back, for queries and tests; users start the same frames with their own sinks.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.hashing import hashes
from ..operators import degrees, merge, moments
from ..operators.counters import BitPattern, local_bits, local_size
from ..sources.edges import EVENTS


def events_stream(spark: SparkSession, sf_dir: str, glob: str = "events.parquet", files_per_batch: int = 1) -> DataFrame:
    """The events as a stream of edges user -> props.k, with event time as a timestamp."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", glob).option("maxFilesPerTrigger", files_per_batch).parquet(sf_dir)
    k = F.get_json_object("props", "$.k").cast("long")
    return raw.select(
        F.col("user_id").alias("src"), k.alias("dst"), F.col("event_id").alias("seq"), F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("site")
    ).where("src is not null and dst is not null")


def rate_edges(spark: SparkSession, records: int, sources: int = 97, destinations: int = 1009, partitions: int = 4) -> DataFrame:
    """Edges made from a rate source, ``records`` per micro-batch: for load tests without files. Sources follow 1/rank roughly, so some are heavy."""
    raw = (
        spark.readStream.format("rate-micro-batch").option("rowsPerBatch", records).option("numPartitions", partitions).option("startTimestamp", 0)
        .option("advanceMillisPerBatch", 1000).load()
    )
    n = F.col("value")
    src = (F.lit(sources) / (n % sources + 1)).cast("long")
    return raw.select(src.alias("src"), (n * 7919 % destinations).alias("dst"), n.alias("seq"), F.col("timestamp").alias("ts"), F.lit("rate").alias("site"))


def folder(spark: SparkSession) -> str:
    """A new folder below the session's shared one; on a single machine without such a setting, a private one."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        import tempfile

        base = "file://" + tempfile.mkdtemp(prefix="mgsketch_stream_")
    return f"{base.rstrip('/')}/stream-{uuid.uuid4().hex}"


def run(stream: DataFrame, mode: str = "append", place: str | None = None) -> DataFrame:
    """All rows that the stream gives on what is there, through Parquet in the shared folder; nothing passes through the driver.

    A batch that is replayed overwrites its own rows. ``complete`` keeps the last batch's rows only. The same ``place`` goes on where an earlier run stopped.
    """
    spark, place = stream.sparkSession, place or folder(stream.sparkSession)
    rows = f"{place}/rows"

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(rows if mode == "complete" else f"{rows}/batch={i}")

    q = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    target = spark._jvm.org.apache.hadoop.fs.Path(rows)
    if not target.getFileSystem(spark._jsc.hadoopConfiguration()).exists(target):
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(rows).select(*stream.columns)


def grid_stream(edges: DataFrame, rows: int, buckets: int, counter: BitPattern) -> DataFrame:
    """The grid of counters as a streaming aggregate (``update`` or ``complete``); its state has one row per cell."""
    cells = edges.select("src", "dst", degrees._cells(rows, buckets).alias("c")).select("c.*", "src", "dst")
    return counter.build(cells, ["row", "bucket"], ["dst"])


def sample_stream(edges: DataFrame, places: int, family: str = "md5") -> DataFrame:
    """(place, h, seq, src, dst): the min-wise sample as a streaming aggregate."""
    (h,) = hashes("b", 1, "src", "dst", family=family)
    rows = edges.select((h % places).cast("int").alias("place"), h.alias("h"), "seq", "src", "dst")
    return rows.groupBy("place").agg(F.min(F.struct("h", "seq", "src", "dst")).alias("p")).select("place", "p.*")


def tumbling(edges: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    return edges.withWatermark("ts", late).groupBy(F.window("ts", width)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sliding(edges: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    return edges.withWatermark("ts", late).groupBy(F.window("ts", width, step)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(edges: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    return edges.withWatermark("ts", late).groupBy("src", F.session_window("ts", gap)).agg(F.count("*").alias("n")).select("src", F.col("session_window.start").alias("start"), "n")


def deduplicated(edges: DataFrame, late: str = "1 day") -> DataFrame:
    """Each edge once per watermark span."""
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def with_static(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Stream-static join: edges with the attributes of their source."""
    return edges.join(nodes, "src", "left")


def moment_stream(edges: DataFrame, places: int, blocks: int = 4, cap: int = 1000, reps: int = 20) -> DataFrame:
    """(block, turn, place, src, d, pairs): sampled nodes and their degrees by explicit state, which ``moment_estimate`` makes into M_2.

    Every block of places gets all edges of a batch, for a sampled node's edges hash to any place. It keeps its minima and the neighbours that its nodes had
    since, in order of arrival within a batch (the suffix form): the first ``cap`` as a list, the others in a bitmap counter. ``pairs`` counts the edges
    whose places are the block's own. A block holds one batch in memory; ``maxFilesPerTrigger`` of the source bounds it.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        block = int(key[0])
        turn, pairs, kept = 0, [0] * reps, {}
        if state.exists:
            turn, pairs, *columns = state.get
            kept = {int(p): [int(h), int(v), set(s), list(c)] for p, h, v, s, c in zip(*columns, strict=True)}
        rows = pd.concat(list(frames)).sort_values("seq", kind="stable", ignore_index=True)
        own = rows[rows["place"] % blocks == block]
        pairs = [int(x) | int(np.bitwise_or.reduce(b)) for x, b in zip(pairs, np.stack(own["pairs"].to_list()).T, strict=True)] if len(own) else list(map(int, pairs))
        since = dict.fromkeys(kept, 0)
        least = own.sort_values("h", kind="stable").drop_duplicates("place")  # of equal hashes the first to arrive
        for at, place, h, src in zip(least.index, least["place"], least["h"], least["src"], strict=True):
            if place not in kept or h < kept[place][0]:
                kept[int(place)], since[int(place)] = [int(h), int(src), set(), [0] * reps], at
        met = rows[rows["src"].isin({e[1] for e in kept.values()})]
        of = {v: g["dst"] for v, g in met.groupby("src")}
        for place, (_, v, few, many) in kept.items():
            for dst in of[v].loc[since[place] :].unique().tolist() if v in of else ():
                if dst in few:
                    continue
                if len(few) < cap:
                    few.add(dst)
                else:
                    many[:] = [x | b for x, b in zip(many, local_bits(reps, dst), strict=True)]
        e = list(kept.values())
        state.update((turn + 1, pairs, list(kept), [x[0] for x in e], [x[1] for x in e], [sorted(x[2]) for x in e], [x[3] for x in e]))
        yield pd.DataFrame({
            "block": [block] * len(e), "turn": [turn + 1] * len(e), "place": list(kept), "src": [x[1] for x in e], "d": [len(x[2]) + local_size(x[3]) for x in e], "pairs": [pairs] * len(e),
        })

    (h,) = hashes("b", 1, "src", "dst")
    own = edges.select("seq", "src", "dst", h.alias("h"), (h % places).cast("int").alias("place"), F.array(*BitPattern(reps).bits(["src", "dst"])).alias("pairs"))
    all_ = own.select("*", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block")).withColumn("pairs", F.when(F.col("place") % blocks == F.col("block"), F.col("pairs")))
    return all_.groupBy("block").applyInPandasWithState(
        step, "block int, turn long, place int, src long, d double, pairs array<long>",
        "turn long, pairs array<long>, p array<long>, h array<long>, v array<long>, s array<array<long>>, c array<array<long>>", "update", GroupStateTimeout.NoTimeout,
    )


def moment_estimate(rows: DataFrame, reps: int = 20) -> DataFrame:
    """One row (estimate): M_2 from the last rows that each block of ``moment_stream`` gave."""
    c = BitPattern(reps)
    last = rows.withColumn("last", F.max("turn").over(Window.partitionBy("block"))).where("turn = last")
    m = c.merge(last.select(*[F.col("pairs")[r].alias(b) for r, b in enumerate(c.columns)]), []).select(c.size().alias("m"))
    return moments.median_of_means(last.crossJoin(m).select(F.lit(0).alias("grp"), (F.col("m") * moments.estimator("suffix", 2)).alias("x")))


def track_heavy(edges: DataFrame, phi: float, rows: int, buckets: int, counter: BitPattern, done: Callable[[DataFrame], None], point: str = "grid", places: int = 1024) -> None:
    """Heavy nodes over a stream by foreachBatch: each batch's summary is united with the one so far, and the batch's sources are scored again, by the grid
    or by their share of the edge sample (``point='sample'``, whose scores can also fall). ``done`` gets (src, d) after the last batch, no rows if there was none. Replayed batches change nothing."""
    held: dict = {"summary": None, "pairs": None, "names": None}
    pairs = BitPattern(20, family=counter.family)
    sampled = point == "sample"

    def small(df: DataFrame) -> DataFrame:
        """A summary, or the nodes at the threshold, cut off from the plans that made it."""
        return df.sparkSession.createDataFrame(df.collect(), df.schema)

    def fold(batch: DataFrame, _: int) -> None:
        part = batch.select("src", "dst").persist()
        p = pairs.build(part, [], ["src", "dst"])
        g = moments.sample(part, places, 1, "bins", counter.family) if sampled else degrees.grid_build(part, rows, buckets, counter)
        if held["summary"] is not None:
            g = merge.merge_minwise([g, held["summary"]]) if sampled else counter.merge(g.unionByName(held["summary"]), ["row", "bucket"])
            p = pairs.merge(p.unionByName(held["pairs"]), [])
        held["summary"], held["pairs"] = small(g), small(p)
        names = part.select("src").distinct()
        names = names if held["names"] is None else names.union(held["names"]).distinct()
        m = held["pairs"].select(pairs.size().alias("m"))
        if sampled:
            hits = held["summary"].groupBy("src").agg(F.count("*").alias("hits")).crossJoin(held["summary"].agg(F.count("*").alias("n")))
            scored = names.join(F.broadcast(hits), "src").crossJoin(m).select("src", (F.col("hits") * F.col("m") / F.col("n")).alias("d"))  # one row per place at most
        else:
            scored = degrees.grid_point(held["summary"], names, rows, buckets, counter)
        held["heavy"] = small(scored.crossJoin(m).where(F.col("d") >= phi * F.col("m")).select("src", "d"))
        held["names"] = held["heavy"].select("src")
        part.unpersist()

    q = edges.writeStream.foreachBatch(fold).option("checkpointLocation", folder(edges.sparkSession)).trigger(availableNow=True).start()
    q.awaitTermination()
    none = edges.sparkSession.createDataFrame([], StructType([edges.schema["src"], StructField("d", DoubleType())]))
    done(held.get("heavy", none))
