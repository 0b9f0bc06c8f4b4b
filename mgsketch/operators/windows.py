"""Sliding windows over the arrival order: panes, queues of later minima, and stamped bitmaps."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import h60, hashes, hashes_of
from .counters import BitPattern, Stamped
from .degrees import _cell_array, _cells
from .moments import edge_count, median_of_means


def pane_build(edges: DataFrame, width: str | int, rows: int, buckets: int, counter: BitPattern) -> DataFrame:
    """(pane, row, bucket, summary): one grid per span of time (``'1 day'``) or per number of positions."""
    pane = F.window("ts", width)["start"].cast("date") if isinstance(width, str) else F.floor(F.col("seq") / width).cast("long")
    return counter.spread(edges.select(pane.alias("pane"), "src", "dst"), _cell_array(rows, buckets), ["pane", "row", "bucket"], ["dst"])


def pane_query(panes: DataFrame, last: int, counter: BitPattern) -> DataFrame:
    """The grid of the most recent panes."""
    recent = panes.select("pane").distinct().orderBy(F.desc("pane")).limit(last)
    return counter.merge(panes.join(F.broadcast(recent), "pane"), ["row", "bucket"])  # ``last`` rows


def pane_sample(edges: DataFrame, width: int, last: int, places: int, family: str = "md5") -> DataFrame:
    """(place, h, src, dst) of the most recent panes' samples: across panes the lower minimum wins a place."""
    (h,) = hashes("b", 1, "src", "dst", family=family)
    rows = edges.select(F.floor(F.col("seq") / width).cast("long").alias("pane"), (h % places).cast("int").alias("place"), h.alias("h"), "src", "dst")
    panes = rows.groupBy("pane", "place").agg(F.min(F.struct("h", "src", "dst")).alias("p"))
    recent = panes.select("pane").distinct().orderBy(F.desc("pane")).limit(last)
    return panes.join(F.broadcast(recent), "pane").groupBy("place").agg(F.min("p").alias("p")).select("place", "p.*")


def queue_build(edges: DataFrame, hashes: int, most: int | None = None, family: str = "md5") -> DataFrame:
    """(place, seq, h, src, dst): for each hash the records that no later record undercuts or equals; about ln w of a window of w.

    Ranges of the arrival order are swept side by side from their ends, and each leaves about ln of its length per hash; only those few meet in
    one window per place. Of records that share a position the one of least hash stands for it.
    """
    rows = edges if most is None else edges.join(F.broadcast(edges.agg(F.max("seq").alias("now"))), F.col("seq") > F.col("now") - most)
    kinds = {c: rows.schema[c].dataType.simpleString() for c in ("seq", "src", "dst")}
    ordered = rows.select(h60("q", "src", "dst", family=family).alias("h"), "seq", "src", "dst").repartitionByRange("seq").sortWithinPartitions("seq")
    left = ordered.mapInArrow(_queue_sweep(hashes), f"place int, seq {kinds['seq']}, h long, src {kinds['src']}, dst {kinds['dst']}")
    later = Window.partitionBy("place").orderBy("seq").rangeBetween(1, Window.unboundedFollowing)
    same = Window.partitionBy("place", "seq").orderBy("h", "src", "dst")
    stand = left.withColumn("n", F.row_number().over(same)).where("n = 1").withColumn("low", F.min("h").over(later))
    return stand.where("low is null or h < low").select("place", "seq", "h", "src", "dst")


def _queue_sweep(n: int):
    """Of a range of records by position, for each hash those below the least of all later ones."""
    all_hashes = hashes_of("q", n)

    def swept(t):
        import numpy as np
        import pyarrow as pa

        h, seq = all_hashes(t.column("h").to_numpy(zero_copy_only=False)), t.column("seq").to_numpy(zero_copy_only=False)
        keep = []
        for j in range(n):
            low = np.minimum.accumulate(h[::-1, j])[::-1]
            last = np.searchsorted(seq, seq, side="right")  # behind all of the same position
            after = np.append(low, np.iinfo(np.int64).max)[last]
            keep.append(np.flatnonzero(h[:, j] < after))
        return keep, h, pa

    def run(batches):
        import numpy as np

        held = None
        for b in batches:
            pa_batch = b if held is None else _joined(held, b)
            keep, _, pa = swept(pa_batch)
            held = pa_batch.take(pa.array(np.unique(np.concatenate(keep))))
        if held is not None and held.num_rows:
            keep, h, pa = swept(held)
            for j, rows in enumerate(keep):
                t = held.take(pa.array(rows))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(rows), j, dtype=np.int32)), t.column("seq"), pa.array(h[rows, j]), t.column("src"), t.column("dst")], names=["place", "seq", "h", "src", "dst"]
                )

    return run


def _joined(a, b):
    import pyarrow as pa

    return pa.Table.from_batches([a, b]).combine_chunks().to_batches()[0] if a.num_rows + b.num_rows else b


def queue_sample(queue: DataFrame, now: int, w: int) -> DataFrame:
    """(place, seq, h, src, dst): the window's minimum is the earliest survivor that is young enough."""
    first = F.min(F.struct("seq", "h", "src", "dst")).alias("p")
    return queue.where(F.col("seq") > now - w).groupBy("place").agg(first).select("place", "p.*")


def queue_stats(queue: DataFrame) -> DataFrame:
    return queue.groupBy("place").agg(F.count("*").alias("n")).agg(F.avg("n").alias("mean_length"), F.max("n").alias("max_length"))


def window_moment(edges: DataFrame, now: int, w: int, hashes: int = 40, groups: int = 4, k: int = 2, family: str = "md5", reps: int = 20) -> DataFrame:
    """One row (estimate): the kth moment within the last w positions, the sampled nodes' degrees counted inside the window."""
    picks = queue_sample(queue_build(edges.where(F.col("seq") > now - w), hashes, family=family), now, w)
    inside = edges.where(F.col("seq") > now - w)
    d = inside.join(F.broadcast(picks.select("src").distinct()), "src").groupBy("src").agg(F.countDistinct("dst").cast("double").alias("d"))
    x = picks.join(d, "src").crossJoin(F.broadcast(edge_count(inside, BitPattern(reps, family=family))))
    return median_of_means(x.select((F.col("place") % groups).alias("grp"), (F.col("m") * F.pow("d", k - 1)).alias("x")))


def heavy_window(edges: DataFrame, now: int, w: int, phi: float, hashes: int = 64, family: str = "md5") -> DataFrame:
    """(src, hits): sources with at least the share phi of the window's sampled edges."""
    picks = queue_sample(queue_build(edges.where(F.col("seq") > now - w), hashes, family=family), now, w)
    return picks.groupBy("src").agg(F.count("*").alias("hits")).where(F.col("hits") >= phi * hashes)


def stamped_grid(edges: DataFrame, rows: int, buckets: int, reps: int = 10, family: str = "md5") -> DataFrame:
    """(row, bucket, rep, bit, last): one grid that answers for every window."""
    cells = edges.select("src", "dst", "seq", _cells(rows, buckets).alias("c")).select("c.*", "dst", "seq")
    return Stamped(reps, family).build(cells, ["row", "bucket"], ["dst"])


def stamped_point(grid: DataFrame, nodes: DataFrame, after: int, rows: int, buckets: int, reps: int = 10) -> DataFrame:
    """(src, d): degrees over positions later than ``after``."""
    size = Stamped(reps).sizes(grid, ["row", "bucket"], after)
    probes = nodes.select("src", _cells(rows, buckets).alias("c")).select("src", "c.*")
    met = probes.join(F.broadcast(size), ["row", "bucket"], "left")
    return met.groupBy("src").agg(F.min(F.coalesce("size", F.lit(0.0))).alias("d"))
