"""Delivery functions: which events a downstream task gets, and when it may start.

Events have edge, video_id, pts, ready_ms and where needed marker or scene_id.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.pixels import div

#: Delivery functions of programs: (a stage's inputs, its parameters) -> what the
#: stage gets. They are applied by the framework, between stages.
DELIVERIES: dict[str, Callable[[list[DataFrame], dict], list[DataFrame]]] = {}
_CUSTOM: dict[str, Callable[[DataFrame], DataFrame]] = {}


def one_to_one(events: DataFrame) -> DataFrame:
    return events.select("video_id", F.col("pts").alias("delivery"), F.col("ready_ms"))


def pair(a: DataFrame, b: DataFrame, keys: list[str], how: str = "inner") -> DataFrame:
    """Frame i of both inputs as one unit, ready when the later one is."""
    joined = a.withColumnRenamed("ready_ms", "a_ms").join(b.withColumnRenamed("ready_ms", "b_ms"), [*keys, "pts"], how)
    return joined.withColumn("ready_ms", F.greatest("a_ms", "b_ms"))


def pair_sets(a: DataFrame, b: DataFrame, keys: list[str], size: int) -> DataFrame:
    """Sets of ``size`` consecutive frames that are complete on both sides."""

    def complete(x: DataFrame, name: str) -> DataFrame:
        grouped = x.groupBy(*keys, div(F.col("pts"), size).alias("set_id")).agg(F.count_distinct("pts").alias("n"), F.max("ready_ms").alias(name))
        return grouped.filter(F.col("n") == size).drop("n")

    return complete(a, "a_ms").join(complete(b, "b_ms"), [*keys, "set_id"]).withColumn("ready_ms", F.greatest("a_ms", "b_ms")).drop("a_ms", "b_ms")


def run_of(events: DataFrame, size: int, flush: bool = True) -> DataFrame:
    """Runs of ``size`` consecutive frames in order; with ``flush`` the tails too.
    A gap in pts starts a new run."""
    frames = events.dropDuplicates(["video_id", "pts"])
    w = Window.partitionBy("video_id").orderBy("pts")
    island = frames.withColumn("island", F.col("pts") - F.row_number().over(w))
    k = F.row_number().over(Window.partitionBy("video_id", "island").orderBy("pts")) - 1
    runs = island.withColumn("run", div(k, size)).groupBy("video_id", "island", "run").agg(F.min("pts").alias("first_pts"), F.count("*").alias("n"), F.max("ready_ms").alias("ready_ms"))
    return runs.select("video_id", "first_pts", "n", "ready_ms") if flush else runs.filter(F.col("n") == size).select("video_id", "first_pts", "n", "ready_ms")


def split_at_markers(events: DataFrame, marker: Column, most: int) -> DataFrame:
    """Stretches between markers, each cut into units of at most ``most`` frames."""
    w = Window.partitionBy("video_id").orderBy("pts")
    part = events.withColumn("part", F.sum(marker.cast("long")).over(w))
    k = F.row_number().over(Window.partitionBy("video_id", "part").orderBy("pts")) - 1
    return part.withColumn("unit", div(k, most)).groupBy("video_id", "part", "unit").agg(F.min("pts").alias("first_pts"), F.count("*").alias("n"), F.max("ready_ms").alias("ready_ms"))


def by_scene(events: DataFrame) -> DataFrame:
    return events.groupBy("video_id", "scene_id").agg(F.min("pts").alias("first_pts"), F.count("*").alias("n"), F.max("ready_ms").alias("ready_ms"))


def multicast(events: DataFrame, consumers: list[str]) -> DataFrame:
    return events.select("*", F.explode(F.array(*map(F.lit, consumers))).alias("consumer"))


def barrier(events: DataFrame) -> DataFrame:
    """Baseline: nothing is handed over before all of the edge is there."""
    return events.withColumn("ready_ms", F.max("ready_ms").over(Window.partitionBy("edge")))


def barrier_time(events: DataFrame) -> DataFrame:
    return events.groupBy("edge").agg(F.max("ready_ms").alias("barrier_ms"))


def delivery(name: str):
    def register(f: Callable[[DataFrame], DataFrame]):
        _CUSTOM[name] = f
        return f

    return register


def deliver(name: str, events: DataFrame) -> DataFrame:
    return _CUSTOM[name](events)


@delivery("every_other")
def every_other(events: DataFrame) -> DataFrame:
    """An example of a user's own dependency: frame i waits for frame i - 2 too."""
    w = Window.partitionBy("video_id").orderBy("pts")
    return events.select("video_id", F.col("pts").alias("delivery"), F.greatest("ready_ms", F.coalesce(F.lag("ready_ms", 2).over(w), "ready_ms")).alias("ready_ms"))


# ---- between the stages of a program -----------------------------------------


def between(name: str):
    """Registers a delivery function that programs may name."""

    def register(f: Callable[[list[DataFrame], dict], list[DataFrame]]):
        DELIVERIES[name] = f
        return f

    return register


@between("one_to_one")
def _as_they_come(inputs: list[DataFrame], params: dict) -> list[DataFrame]:
    return inputs


@between("pair")
def _pairs(inputs: list[DataFrame], params: dict) -> list[DataFrame]:
    """One frame of pairs by pts in place of the first two inputs: px_0 and px_1.
    Unmatched tails wait and are never handed over."""
    a, b, *rest = inputs
    left = a.select("pts", F.col("px").alias("px_0"))
    return [left.join(b.select("pts", F.col("px").alias("px_1")), "pts"), *rest]


@between("pair_outer")
def _pairs_outer(inputs: list[DataFrame], params: dict) -> list[DataFrame]:
    """As pair, but a frame without its partner is handed over alone."""
    a, b, *rest = inputs
    both = a.select("pts", F.col("px").alias("px_0")).join(b.select("pts", F.col("px").alias("px_1")), "pts", "full")
    return [both.select("pts", F.coalesce("px_0", "px_1").alias("px_0"), F.coalesce("px_1", "px_0").alias("px_1")), *rest]


@between("run_of")
def _runs(inputs: list[DataFrame], params: dict) -> list[DataFrame]:
    """Frames with the number of their run of ``n``, counted from the clip's start;
    with ``whole`` only runs that are complete."""
    n = int(params.get("n", 24))
    out = [x.withColumn("unit", div(F.col("pts"), n)) if "pts" in x.columns else x for x in inputs]
    if str(params.get("whole", "false")).lower() != "true":
        return out
    full = out[0].groupBy("video_id", "unit").agg(F.count_distinct("pts").alias("k")).filter(F.col("k") == n).drop("k")
    return [out[0].join(full, ["video_id", "unit"], "left_semi"), *out[1:]]


@between("split")
def _split(inputs: list[DataFrame], params: dict) -> list[DataFrame]:
    """Units between cut-off markers, each of at most ``n`` frames. Without a column
    ``marker`` the only markers are the units' own ends."""
    first, n = inputs[0], int(params.get("n", 24))
    if "marker" not in first.columns:
        return [first.withColumn("unit", div(F.col("pts"), n)), *inputs[1:]]
    chunks = first.groupBy("video_id", div(F.col("pts"), n).alias("__c")).agg(F.sum(F.col("marker").cast("long")).alias("__k"))
    before = Window.partitionBy("video_id").orderBy("__c").rowsBetween(Window.unboundedPreceding, -1)
    base = chunks.select("video_id", "__c", F.coalesce(F.sum("__k").over(before), F.lit(0)).alias("__base"))
    inside = Window.partitionBy("video_id", "__c").orderBy("pts")
    marked = first.withColumn("__c", div(F.col("pts"), n)).join(base, ["video_id", "__c"])
    return [marked.withColumn("unit", F.xxhash64("__c", F.col("__base") + F.sum(F.col("marker").cast("long")).over(inside))).drop("__c", "__base"), *inputs[1:]]


@between("by_scene")
def _scenes(inputs: list[DataFrame], params: dict) -> list[DataFrame]:
    """A unit is a scene; frames without one are not handed over."""
    if "scene_id" not in inputs[0].columns:
        raise ValueError("by_scene needs frames with scene_id: no stage before it finds scenes")
    return [inputs[0].filter("scene_id is not null").withColumn("unit", F.col("scene_id")), *inputs[1:]]
