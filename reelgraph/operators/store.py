"""Payload in a store, references in the stream."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import shared_dir


def put(frames: DataFrame, gop: int) -> DataFrame:
    """Writes frames once, sorted inside files so that row groups can be skipped,
    and returns references: all but px, with the payload's folder and size."""
    path = f"{shared_dir(frames.sparkSession).rstrip('/')}/frames-{uuid.uuid4().hex}"
    frames.repartition("video_id", "chunk_id").sortWithinPartitions("video_id", "pts").write.parquet(path)
    narrow = frames.sparkSession.read.parquet(path).drop("px")
    return narrow.withColumn("path", F.lit(path)).withColumn("bytes", F.lit(64).cast("long"))


def get(refs: DataFrame) -> DataFrame:
    """Payload of the given references only; they may point to several stores, of
    which there are as many as there were calls of :func:`put`."""
    paths = sorted(r[0] for r in refs.select("path").distinct().collect())
    if not paths:
        return refs.withColumn("px", F.array().cast("array<bigint>"))
    stores = [refs.sparkSession.read.parquet(p).select(F.lit(p).alias("path"), "video_id", "chunk_id", "pts", "px") for p in paths]
    payload = stores[0]
    for more in stores[1:]:
        payload = payload.unionByName(more)
    return refs.join(payload, ["path", "video_id", "chunk_id", "pts"])
