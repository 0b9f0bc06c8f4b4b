"""Streams against their batch forms."""

import duckdb
import pytest
from pyspark.sql import functions as F

from mgsketch import catalog
from mgsketch.operators import moments
from mgsketch.operators.counters import BitPattern
from mgsketch.streaming import streams


@pytest.mark.parametrize("cap", [1000, 3])
def test_stream_moment_is_the_batch_suffix_form(spark, tmp_path, cap):
    rows = [(i, i % 7 if i % 3 else 0, i * i % 50) for i in range(900)]
    for n in range(3):  # three batches in order of arrival
        spark.createDataFrame(rows[300 * n : 300 * n + 300], "seq long, src long, dst long").coalesce(1).write.mode("append").parquet(str(tmp_path))
    stream = spark.readStream.schema("seq long, src long, dst long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path))
    e = spark.createDataFrame(rows, "seq long, src long, dst long")
    got = streams.run(streams.moment_stream(stream, 8, cap=cap), "update")
    last = {r["place"]: (r["src"], r["d"]) for r in got.where("turn = 3").collect()}
    picks = moments.sample(e, 8, 1)
    want = {r["place"]: (r["src"], r["d"]) for r in moments.sampled_degrees(e, picks, "suffix", cap, BitPattern(20)).collect()}
    assert last == {p: (s, pytest.approx(d)) for p, (s, d) in want.items()}
    batch = moments.moment(e, places=8, groups=1, rank="suffix", cap=cap).first()["estimate"]
    assert streams.moment_estimate(got).first()["estimate"] == pytest.approx(batch)


def test_stream_moment_query_matches_its_oracle(spark, sf):
    con = duckdb.connect()
    con.sql(f"create view events as from '{sf}/events.parquet'")
    got = catalog.QUERIES["stream_moment"](spark, sf).select(F.col("estimate")).first()[0]
    assert got == pytest.approx(con.sql(catalog.ORACLES["stream_moment"]).fetchall()[0][0])


def test_heavy_stream_by_sample_and_without_a_batch(spark, tmp_path):
    rows = [(i, 1 if i % 2 else i % 50, i % 300) for i in range(1200)]
    folder = str(tmp_path / "in")
    for n in range(3):
        spark.createDataFrame(rows[400 * n : 400 * n + 400], "seq long, src long, dst long").coalesce(1).write.mode("append").parquet(folder)
    stream = lambda: spark.readStream.schema("seq long, src long, dst long").option("maxFilesPerTrigger", 1).parquet(folder)
    for point in ("grid", "sample"):
        out = []
        streams.track_heavy(stream(), 0.2, 3, 64, BitPattern(20), out.append, point, 256)
        assert {r["src"] for r in out[0].collect()} == {1}
    empty = str(tmp_path / "none")
    spark.createDataFrame([], "seq long, src long, dst long").write.parquet(empty)
    out = []
    streams.track_heavy(spark.readStream.schema("seq long, src long, dst long").parquet(empty), 0.2, 3, 64, BitPattern(4), out.append)
    assert out[0].columns == ["src", "d"] and out[0].count() == 0


def test_stream_goes_on_after_a_restart_and_drops_late_rows(spark, tmp_path):
    source, place = str(tmp_path / "in"), f"file://{tmp_path}/place"
    schema = "seq long, src long, ts timestamp"

    def arrive(rows):
        spark.createDataFrame(rows, "seq long, src long, t string").select("seq", "src", F.to_timestamp("t").alias("ts")).coalesce(1).write.mode("append").parquet(source)

    def windows():
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(source)
        return {str(r["start"])[:10]: r["n"] for r in streams.run(streams.tumbling(stream, late="1 day"), "append", place).collect()}

    arrive([(1, 1, "2024-01-01 01:00:00"), (2, 1, "2024-01-01 02:00:00"), (3, 1, "2024-01-04 00:00:00")])
    assert windows() == {"2024-01-01": 2}
    arrive([(4, 1, "2024-01-01 03:00:00"), (5, 1, "2024-01-04 05:00:00"), (6, 1, "2024-01-09 00:00:00")])  # the first is later than the watermark allows
    assert windows() == {"2024-01-01": 2, "2024-01-04": 2}
    assert windows() == {"2024-01-01": 2, "2024-01-04": 2}  # nothing new: nothing twice


def test_sample_stream_is_the_batch_sample(spark, tmp_path):
    rows = [(i, i % 11, i * 7 % 90) for i in range(600)]
    for n in range(2):
        spark.createDataFrame(rows[300 * n : 300 * n + 300], "seq long, src long, dst long").coalesce(1).write.mode("append").parquet(str(tmp_path))
    stream = spark.readStream.schema("seq long, src long, dst long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path))
    got = {tuple(r) for r in streams.run(streams.sample_stream(stream, 16), "complete").collect()}
    want = moments.sample(spark.createDataFrame(rows, "seq long, src long, dst long"), 16, 1).select("place", "h", "seq", "src", "dst")
    assert got == {tuple(r) for r in want.collect()}
