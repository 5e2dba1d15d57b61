"""Measured, not modelled: what a real Spark run took."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def observe(df: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """df with a row count that is filled in when an action has run it."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def task_times(spark: SparkSession, log: str) -> DataFrame:
    """stage, tasks and milliseconds by kind, from an event log in JSON lines."""
    fields = "Event string, `Stage ID` long, `Task Info` struct<`Launch Time`:long,`Finish Time`:long,Failed:boolean>, `Task Metrics` struct<`Executor Run Time`:long,`Executor Deserialize Time`:long,`Result Serialization Time`:long,`JVM GC Time`:long>"
    ended = spark.read.schema(fields).json(log).filter("Event = 'SparkListenerTaskEnd'")
    m = "Task Metrics"
    return ended.groupBy(F.col("Stage ID").alias("stage")).agg(
        F.count("*").alias("tasks"),
        F.sum(F.col("Task Info.Finish Time") - F.col("Task Info.Launch Time")).alias("held_ms"),
        *[F.sum(F.col(f"{m}.{c}")).alias(n) for c, n in (("Executor Run Time", "run_ms"), ("Executor Deserialize Time", "start_ms"), ("JVM GC Time", "gc_ms"))],
    )
