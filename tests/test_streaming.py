"""Streams over the small tables equal their batch forms, open windows aside."""

import pytest
from pyspark.sql import functions as F

from reelgraph.operators import delivery as dl
from reelgraph.operators.observe import observe
from reelgraph.sources import clips as cl
from reelgraph.sources.datasource import register
from reelgraph.streaming import live


@pytest.fixture(scope="module")
def folder(spark, sf, tmp_path_factory):
    """Event files in order of arrival, as a live source leaves them."""
    path = str(tmp_path_factory.mktemp("live") / "events")
    spark.read.parquet(f"{sf}/events.parquet").coalesce(1).write.parquet(path)
    return path


def test_windows(spark, sf, folder):
    assert live.drained(live.tumbling(live.read_events(spark, folder)), "s_tumbling").count() == 29
    assert live.drained(live.sessions(live.read_events(spark, folder)), "s_sessions").count() == 578
    batch = live.sliding(spark.read.parquet(folder).withColumn("at", F.col("ts").cast("timestamp")))
    got = {(r.start, r.n) for r in live.drained(live.sliding(live.read_events(spark, folder)), "s_sliding").collect()}
    every = {(r.start, r.n) for r in batch.collect()}
    # all windows that the watermark has closed, each as in the batch form
    assert got <= every and len(every) - len(got) <= 2


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    """Files in order of arrival; a row older than the watermark that an earlier batch
    has put into effect changes nothing, and the query's progress says so."""
    events = spark.createDataFrame([(1, "2024-01-01 00:10:00"), (2, "2024-01-02 00:00:00"), (3, "2024-01-02 00:30:00"), (4, "2024-01-01 00:20:00"), (5, "2024-01-03 00:00:00")], "event_id long, ts string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    path = str(tmp_path / "late")
    for k, some in enumerate(("event_id <= 2", "event_id = 3", "event_id = 4", "event_id = 5")):
        events.filter(some).coalesce(1).write.mode("append").parquet(path)
    stream = live.tumbling(live.read_events(spark, path, 1), "1 hour")
    query = stream.writeStream.format("memory").queryName("s_late").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    dropped = sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])
    assert dropped == 1
    assert sorted((str(r.start)[:13], r.n) for r in spark.table("s_late").collect()) == [("2024-01-01 00", 1), ("2024-01-02 00", 2)]


def test_eager_batches_equal_the_barrier(spark, folder, tmp_path):
    """Many small batches, each as soon as its file is there, and one batch over all:
    the same output, the first of it earlier."""
    several = str(tmp_path / "several")
    spark.read.parquet(folder).repartition(4, "event_id").write.parquet(several)
    outs, counts = {}, {}
    for name, files in (("eager", 1), ("barrier", None)):
        got: list = []
        stream = live.read_events(spark, several, files).select("event_id", "user_id")
        live.each_batch(stream, lambda batch, n, got=got: got.append({r.event_id for r in batch.collect()}), str(tmp_path / name)).awaitTermination()
        outs[name], counts[name] = set().union(*got), [len(x) for x in got if x]
    assert outs["eager"] == outs["barrier"] and len(outs["eager"]) == 1000
    assert len(counts["eager"]) == 4 and len(counts["barrier"]) == 1 and counts["eager"][0] < 1000


def test_resent_commands_count_once(spark, folder):
    assert live.drained(live.without_resent(live.read_events(spark, folder)), "s_once").count() == 1000


def test_pairs(spark, folder):
    events = live.read_events(spark, folder)
    assert live.drained(live.paired(events, "click", "view"), "s_pairs").count() == 5


def test_runs_equal_batch(spark, sf, folder):
    got = live.drained(live.run_of(live.read_events(spark, folder), 24), "s_runs")
    events = cl.clip_events(spark, sf).select("video_id", "pts", F.col("pts").alias("ready_ms"))
    assert got.count() == dl.run_of(events, 24, flush=False).count() == 33


def test_lifecycle_equals_batch(spark, sf, folder):
    got = live.drained(live.lifecycle(live.read_events(spark, folder), 10_800_000), "s_life", "update")
    last = got.groupBy("user_id").agg(F.max_by("cold", "reports").alias("cold"))
    assert last.agg(F.sum("cold")).first()[0] == 753


def test_segments_and_batches(spark, folder, tmp_path):
    narrow = live.read_events(spark, folder).select("event_id", "user_id")
    live.to_segments(narrow, str(tmp_path / "out"), str(tmp_path / "c1")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 1000

    def write(batch, number):
        batch.write.mode("overwrite").parquet(str(tmp_path / f"batch-{number}"))

    live.each_batch(narrow, write, str(tmp_path / "c2")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "batch-0")).count() == 1000
    some = live.enriched(narrow, spark.createDataFrame([(0, "target")], "user_id long, what string"))
    assert live.drained(some, "s_rich").count() == 1000


def test_data_source_and_observation(spark):
    register(spark)
    clip = spark.read.format("clip").option("frames", "100").load()
    some = spark.read.format("clip").option("frames", "100").option("first", "50").option("count", "10").load()
    assert some.agg(F.min("pts"), F.count("*")).first() == (50, 10) and some.rdd.getNumPartitions() == 1
    assert clip.filter("pts >= 50 and pts < 60").count() == 10
    seen, watch = observe(clip, "frames")
    seen.collect()
    assert watch.get["rows"] == 100
