"""Streams give what batches give; sources and sinks round-trip."""

import shutil

import pytest
from pyspark.sql import functions as F

from veragg.queries import ERRORS
from veragg.sources import sensor_stream, tables
from veragg.operators import poll, sketch
from veragg.streaming import stateful, windows


@pytest.fixture()
def pieces(spark, tiny, tmp_path):
    """events in several files, the second delivered twice."""
    e = spark.read.parquet(f"{tiny}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for i in range(3):
        e.where(F.pmod("event_id", F.lit(3)) == i).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    e.where(F.pmod("event_id", F.lit(3)) == 1).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    return e, str(tmp_path / "in"), str(tmp_path)


def test_window_states_equal_the_batch(spark, pieces):
    e, path, tmp = pieces
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    maps = windows.stream_bitmaps(stream, ERRORS, "1 day", "60 days")
    stateful.upsert_bitmaps(maps, f"{tmp}/state", f"{tmp}/check", ERRORS).awaitTermination(120)
    import os

    last = max(int(x[2:]) for x in os.listdir(f"{tmp}/state") if x.startswith("v="))
    got = {tuple(r) for r in spark.read.parquet(f"{tmp}/state/v={last}").collect()}
    assert got == {tuple(r) for r in windows.window_bitmaps(e, ERRORS, "1 day").collect()}


def test_long_lived_states(spark, pieces):
    e, path, tmp = pieces
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    q = stateful.running_polls(stream, ERRORS, "event_type").writeStream.outputMode("update").format("memory").queryName("running").option("checkpointLocation", f"{tmp}/c2").trigger(availableNow=True).start()
    q.awaitTermination(180)
    last = {}
    for r in spark.table("running").collect():
        last[r["event_type"]] = max(last.get(r["event_type"], (0, 0)), (r["y_hat"], r["w_hat"]))
    want = {r["event_type"]: (r["y_hat"], r["w_hat"]) for r in poll.poll_by(e, ERRORS, ("event_type",)).collect()}
    assert {k: pytest.approx(v) for k, v in last.items()} == want


def test_duplicates_within_the_watermark(spark, pieces):
    e, path, tmp = pieces
    stream = windows.deduplicated(spark.readStream.schema(e.schema).parquet(path), ("event_id",), "60 days")
    q = stream.select("event_id").writeStream.format("memory").queryName("once").option("checkpointLocation", f"{tmp}/c3").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("once").count() == e.count()


def test_sensor_source(spark):
    sensor_stream.register(spark)
    df = spark.read.format("sensor_stream").option("sensors", 20).option("records", 3).load()
    assert df.count() == 60 and df.select("sensor_id").distinct().count() == 20
    q = spark.readStream.format("sensor_stream").option("sensors", 5).option("records", 2).load().writeStream.format("memory").queryName("read").start()
    q.processAllAvailable()
    q.stop()
    assert spark.table("read").count() == 10


def test_states_round_trip(spark, tiny, tmp_path):
    e = tables.table(spark, tiny, "events")
    state = sketch.bitmaps(sketch.cells(e, ERRORS))
    path = str(tmp_path / "psr")
    for epoch in (1, 2):
        tables.write_state(state, path, "q1", epoch)
    back = tables.read_state(spark, path, "q1", 2)
    assert {tuple(r) for r in back.select(*state.columns).collect()} == {tuple(r) for r in state.collect()}
    assert "PartitionFilters: [isnotnull(query_id" in back._jdf.queryExecution().executedPlan().toString()
    tables.views(spark, tiny)
    assert spark.sql("SELECT count(*) FROM region").first()[0] == 5
    e.limit(5).select("event_id", "event_type").write.option("header", "true").csv(str(tmp_path / "csv"))
    e.limit(5).select("event_id", "event_type").write.json(str(tmp_path / "json"))
    assert tables.read_csv(spark, str(tmp_path / "csv"), "event_id long, event_type string").count() == 5
    assert tables.read_json(spark, str(tmp_path / "json"), "event_id long, event_type string").count() == 5
    shutil.rmtree(path)
