"""Live clips: the delivery functions and windows as Structured Streaming queries.

Arrival times in the tables have no zone; watermarks need one, so they are cast
where the stream is read (sessions are expected to run in UTC).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def read_events(spark: SparkSession, path: str, files_per_trigger: int | None = None, late: str = "1 hour") -> DataFrame:
    """Event files as a stream with a watermark on ``at``."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)


def tumbling(events: DataFrame, length: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("at", length)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sliding(events: DataFrame, length: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("at", length, step)).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("at", gap)).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def without_resent(events: DataFrame) -> DataFrame:
    """A command that is sent again counts once."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def paired(events: DataFrame, first: str, second: str, within: str = "1 hour", how: str = "inner") -> DataFrame:
    """Pairs of a user's events of two types, the second at most ``within`` later."""
    a = events.filter(F.col("event_type") == first).select(F.col("user_id").alias("a_user"), F.col("at").alias("a_at"), F.col("event_id").alias("a_id"))
    b = events.filter(F.col("event_type") == second).select(F.col("user_id").alias("b_user"), F.col("at").alias("b_at"), F.col("event_id").alias("b_id"))
    near = F.expr(f"a_user = b_user AND b_at >= a_at AND b_at <= a_at + INTERVAL {within}")
    return a.join(b, near, how)


class RunOf(StatefulProcessor):
    """Delivers runs of ``size`` frames of a key, in order of arrival in a batch."""

    def __init__(self, size: int):
        self.size = size

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.waiting = handle.getValueState("waiting", "first long, n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        first, n = self.waiting.get() if self.waiting.exists() else (None, 0)
        ids = [i for pdf in rows for i in pdf.sort_values(["ts", "event_id"])["event_id"].tolist()]
        out = []
        for i in ids:
            first, n = (i if n == 0 else first), n + 1
            if n == self.size:
                out.append((key[0], first, n))
                first, n = None, 0
        if n:
            self.waiting.update((first, n))
        else:
            self.waiting.clear()
        yield pd.DataFrame(out, columns=["user_id", "first_id", "n"])

    def close(self) -> None:
        pass


class Lifecycle(StatefulProcessor):
    """A worker's state machine: counts its reports and cold starts (idle > ttl)."""

    def __init__(self, ttl_ms: int):
        self.ttl_ms = ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.seen = handle.getValueState("seen", "last_ms long, reports long, cold long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        last, reports, cold = self.seen.get() if self.seen.exists() else (None, 0, 0)
        for pdf in rows:
            for t in sorted(pdf["at_ms"].tolist()):
                cold += last is None or t - last > self.ttl_ms
                last, reports = t, reports + 1
        self.seen.update((last, reports, cold))
        yield pd.DataFrame([(key[0], reports, cold)], columns=["user_id", "reports", "cold"])

    def close(self) -> None:
        pass


def stateful(spark: SparkSession) -> None:
    """Keyed state needs the RocksDB provider; it is a setting of the session."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", ROCKSDB)


def run_of(events: DataFrame, size: int) -> DataFrame:
    stateful(events.sparkSession)
    return events.select("user_id", "ts", "event_id").groupBy("user_id").transformWithStateInPandas(RunOf(size), "user_id long, first_id long, n long", "Append", "None")


def lifecycle(events: DataFrame, ttl_ms: int) -> DataFrame:
    """The newest row of a worker is its present state."""
    from ..sources.clips import millis

    stateful(events.sparkSession)
    return events.select("user_id", millis(F.col("ts")).alias("at_ms")).groupBy("user_id").transformWithStateInPandas(Lifecycle(ttl_ms), "user_id long, reports long, cold long", "Update", "None")


def enriched(events: DataFrame, targets: DataFrame) -> DataFrame:
    """Each event with its target's row; the static side is read by each batch."""
    return events.join(targets, "user_id", "left")


def drained(df: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there into a table in memory (for small results)."""
    writer = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    query = (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()
    query.awaitTermination()
    return df.sparkSession.table(name)


def to_segments(df: DataFrame, path: str, checkpoint: str, seconds: float | None = None) -> StreamingQuery:
    """Files under ``path``; one batch for what is there, or paced by time."""
    writer = df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint)
    return (writer.trigger(processingTime=f"{seconds} seconds") if seconds else writer.trigger(availableNow=True)).start()


def each_batch(df: DataFrame, write: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """``write`` gets the batch's number: writing under it makes reruns harmless."""
    return df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
