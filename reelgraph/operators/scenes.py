"""Cuts, scenes, target search and recognition."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.pixels import abs_difference, cosine
from ..sources.clips import chunked


def detect_cuts(frames: DataFrame, threshold: int = 8, scope: str = "video", chunk: int = 24) -> DataFrame:
    """video_id, chunk_id, pts, sum_abs, is_cut. A frame is a cut if its mean
    difference from the frame before it in the scope exceeds the threshold.

    ``chunk`` sees each chunk alone, so it can't see a cut at a chunk's edge.
    ``video`` adds to each chunk the last frame of the one before, so that only
    edge frames travel; chunks are never put together."""
    own = chunked(frames.select("video_id", "pts", "px"), chunk).withColumn("halo", F.lit(False))
    if scope == "video":
        edge = own.filter(F.pmod(F.col("pts") + 1, F.lit(chunk)) == 0).withColumn("chunk_id", F.col("chunk_id") + 1).withColumn("halo", F.lit(True))
        own = own.unionByName(edge)
    before = F.lag("px").over(Window.partitionBy("video_id", "chunk_id").orderBy("pts"))
    scored = own.withColumn("before", before).filter(~F.col("halo"))
    apart = F.coalesce(abs_difference(F.col("px"), F.col("before")), F.lit(0).cast("long"))
    return scored.select("video_id", "chunk_id", "pts", apart.alias("sum_abs"), (apart > threshold * F.size("px")).alias("is_cut"))


def assign_scenes(cuts: DataFrame) -> DataFrame:
    """Adds scene_id by a prefix sum in two steps: cuts are counted by chunk, the
    counts (one row for each chunk) are summed up, and inside chunks it is local."""
    counts = cuts.groupBy("video_id", "chunk_id").agg(F.sum(F.col("is_cut").cast("long")).alias("k"))
    over = Window.partitionBy("video_id").orderBy("chunk_id").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("video_id", "chunk_id", F.coalesce(F.sum("k").over(over), F.lit(0)).alias("base"))
    inside = F.sum(F.col("is_cut").cast("long")).over(Window.partitionBy("video_id", "chunk_id").orderBy("pts"))
    return cuts.join(offsets, ["video_id", "chunk_id"]).withColumn("scene_id", F.col("base") + inside).drop("base")


def search_candidates(refs: DataFrame, name: str, k: int) -> DataFrame:
    """First k candidate images of each name, by rank."""
    rank = F.row_number().over(Window.partitionBy(name).orderBy("vec_id"))
    return refs.withColumn("rank", rank).filter(F.col("rank") <= k)


def resolve_target(candidates: DataFrame, name: str, passes: Column) -> DataFrame:
    """The first candidate that the detector passes, and how many it was asked."""
    hit = F.min_by(F.struct("vec_id", "feat"), F.when(passes, F.col("rank")))
    first = F.min(F.when(passes, F.col("rank")))
    return candidates.groupBy(name).agg(hit.alias("hit"), first.alias("first"), F.count("*").alias("n")).select(name, F.when(F.col("first").isNotNull(), F.col("hit.vec_id")).alias("vec_id"), F.when(F.col("first").isNotNull(), F.col("hit.feat")).alias("face"), F.coalesce("first", "n").cast("long").alias("calls"), F.when(F.col("first").isNull(), "none").otherwise("found").alias("status"))


def in_scene(scenes: DataFrame) -> DataFrame:
    """Adds k, the frame's place in its scene."""
    return scenes.withColumn("k", F.row_number().over(Window.partitionBy("video_id", "scene_id").orderBy("pts")) - 1)


def recognise(frames: DataFrame, target: DataFrame, every_n: int, threshold: float = 0.25) -> DataFrame:
    """Sampled frames (each n-th of a scene) with detected (first call) and hit
    (second call, made only where a face was detected). target: one row, face."""
    sampled = frames.filter(F.pmod(F.col("k"), F.lit(every_n)) == 0).crossJoin(F.broadcast(target.select("face").limit(1)))
    found = F.col("feat")[0] > 0
    return sampled.select("video_id", "scene_id", "pts", "k", "px", found.alias("detected"), (found & (cosine(F.col("feat"), F.col("face")) >= threshold)).alias("hit"))


def box_of(px: Column, width: int = 8) -> Column:
    """A box of up to 3 x 3 cells around the brightest one."""
    at = F.array_position(px, F.array_max(px)).cast("long") - 1
    row, col = F.call_function("div", at, F.lit(width)), F.pmod(at, F.lit(width))
    top, left = F.greatest(F.lit(0), row - 1).cast("int"), F.greatest(F.lit(0), col - 1).cast("int")
    return F.struct(top.alias("top"), left.alias("left"), (F.least(F.lit(width - 1), row + 1) - top + 1).cast("int").alias("height"), (F.least(F.lit(width - 1), col + 1) - left + 1).cast("int").alias("width"))


def scene_hits(samples: DataFrame) -> DataFrame:
    """video_id, scene_id, hit, box (of the first hit frame, null without a hit),
    hit_pts. One row for each scene with a sample."""
    first = F.min(F.when(F.col("hit"), F.struct("pts", box_of(F.col("px")).alias("box"))))
    return samples.groupBy("video_id", "scene_id").agg(F.max("hit").alias("hit"), first.alias("first"), F.count("*").alias("calls"), F.sum(F.col("detected").cast("long")).alias("second_calls")).select("video_id", "scene_id", "hit", F.col("first.box").alias("box"), F.col("first.pts").alias("hit_pts"), "calls", "second_calls")


def mark_scenes(scenes: DataFrame, hits: DataFrame) -> DataFrame:
    """One hit marks every frame of its scene."""
    return scenes.join(hits.select("video_id", "scene_id", "hit", "box"), ["video_id", "scene_id"], "left")
