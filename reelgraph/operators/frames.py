"""Filters, codec, drawing and blending: what stages do to frames."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.pixels import clamp, div, encoded_bits
from ..sources.clips import chunked

# ---- filters: same rows, no shuffle ------------------------------------------


def remap(px: Column, lut: list[int]) -> Column:
    """Colour by table."""
    return F.transform(px, lambda v: F.element_at(F.array(*map(F.lit, lut)), (v + 1).cast("int")).cast("long"))


def adjust(px: Column, gain_pct: int, offset: int) -> Column:
    return F.transform(px, lambda v: clamp(div(v * gain_pct, 100) + offset))


def watermark(px: Column, mask: list[int]) -> Column:
    """Half of the frame and half of the mark where the mask is not zero."""
    return F.zip_with(px, F.array(*[F.lit(m).cast("long") for m in mask]), lambda v, m: F.when(m == 0, v).otherwise(div(v + m, 2)))


def downscale(px: Column, height: int, width: int) -> Column:
    """Mean of each 2 x 2 cells."""
    cells = F.sequence(F.lit(0), F.lit((height // 2) * (width // 2) - 1))

    def mean(i: Column) -> Column:
        at = (2 * F.call_function("div", i, F.lit(width // 2)) * width + 2 * F.pmod(i, F.lit(width // 2))).cast("int")
        return div(px[at] + px[at + 1] + px[at + width] + px[at + width + 1], 4)

    return F.transform(cells, mean)


def nearest(px: Column, height: int, width: int) -> Column:
    cells = F.sequence(F.lit(0), F.lit((height // 2) * (width // 2) - 1))
    return F.transform(cells, lambda i: px[(2 * F.call_function("div", i, F.lit(width // 2)) * width + 2 * F.pmod(i, F.lit(width // 2))).cast("int")])


def retime(frames: DataFrame, fps_in: int, fps_out: int) -> DataFrame:
    """Frames dropped or doubled; output frame j shows input frame j*in/out."""
    first = F.ceil(F.col("pts") * fps_out / fps_in)
    last = F.ceil((F.col("pts") + 1) * fps_out / fps_in) - 1
    return frames.withColumn("pts", F.explode(F.when(last >= first, F.sequence(first, last)).otherwise(F.array().cast("array<bigint>"))))


# ---- codec -------------------------------------------------------------------


def with_before(frames: DataFrame, gop: int) -> DataFrame:
    """Adds chunk_id and the frame before in the same group (null: keyframe)."""
    return chunked(frames, gop).withColumn("before", F.lag("px").over(Window.partitionBy("video_id", "chunk_id").orderBy("pts")))


def frame_bits(frames: DataFrame, gop: int) -> DataFrame:
    """video_id, chunk_id, pts, bits; no payload goes further than its chunk."""
    return with_before(frames.select("video_id", "pts", "px"), gop).select("video_id", "chunk_id", "pts", encoded_bits(F.col("px"), F.col("before")).alias("bits"))


def encode_segments(frames: DataFrame, gop: int) -> DataFrame:
    """video_id, chunk_id, first_pts, n, blob (keyframe, then differences), bits.

    Groups are chunks, so what a task collects is bounded by the chunk length."""
    grouped = chunked(frames.select("video_id", "pts", "px"), gop).groupBy("video_id", "chunk_id").agg(F.sort_array(F.collect_list(F.struct("pts", "px"))).alias("f"))
    px = F.transform("f", lambda x: x["px"])
    blob = F.transform(F.col("f"), lambda x, i: F.when(i == 0, x["px"]).otherwise(F.zip_with(x["px"], px[i - 1], lambda a, b: a - b)))
    bits = F.aggregate(F.transform(F.col("f"), lambda x, i: encoded_bits(x["px"], F.when(i > 0, px[i - 1]))), F.lit(0).cast("long"), lambda a, v: a + v)
    return grouped.select("video_id", "chunk_id", F.col("f")[0]["pts"].alias("first_pts"), F.size("f").cast("long").alias("n"), F.transform("f", lambda x: x["pts"]).alias("at"), blob.alias("blob"), bits.alias("bits"))


def decode_segments(segments: DataFrame) -> DataFrame:
    """Frames again: running sums of the differences inside each group."""
    empty = F.array().cast("array<array<bigint>>")

    def step(acc: Column, d: Column) -> Column:
        return F.concat(acc, F.array(F.when(F.size(acc) == 0, d).otherwise(F.zip_with(d, F.element_at(acc, -1), lambda a, b: a + b))))

    grids = F.aggregate("blob", empty, step)
    return segments.select("video_id", "chunk_id", F.explode(F.arrays_zip(F.col("at").alias("at"), grids.alias("px"))).alias("f")).select("video_id", "chunk_id", F.col("f")["at"].alias("pts"), F.col("f")["px"].alias("px"))


def decode_range(segments: DataFrame, start: int, count: int, gop: int) -> DataFrame:
    """Only some frames: whole groups outside are left out by their chunk_id
    before anything is decoded; inside, decoding starts at the keyframe."""
    inside = segments.filter(F.col("chunk_id").between(start // gop, (start + count - 1) // gop))
    return decode_segments(inside).filter(F.col("pts").between(start, start + count - 1))


def checked_decode(segments: DataFrame, gop: int) -> DataFrame:
    """video_id, chunk_id, n, status: chunks that are short or lack a frame are
    reported, not failed."""
    gap = F.element_at("at", -1) - F.col("first_pts") + 1 != F.col("n")
    return segments.select("video_id", "chunk_id", "n", F.when(gap, "gap").when(F.col("n") < gop, "short").otherwise("ok").alias("status"))


def manifest(segments: DataFrame, fps: int) -> DataFrame:
    """Playing order of independently playable segments."""
    w = Window.partitionBy("video_id").orderBy("chunk_id")
    return segments.select("video_id", (F.row_number().over(w) - 1).cast("long").alias("ordinal"), div(F.col("first_pts") * 1000, fps).alias("start_ms"), div(F.col("n") * 1000, fps).alias("dur_ms"), "bits")


def stitched(segments: DataFrame) -> DataFrame:
    """One output: each segment's place in the whole, by running sums."""
    w = Window.partitionBy("video_id").orderBy("chunk_id").rowsBetween(Window.unboundedPreceding, -1)
    return segments.select("video_id", "chunk_id", "n", "bits", F.coalesce(F.sum("n").over(w), F.lit(0)).alias("frame_offset"), F.coalesce(F.sum("bits").over(w), F.lit(0)).alias("bit_offset"))


def transcode(frames: DataFrame, gop: int, most_bits: int, steps: tuple[int, ...] = (1, 2, 4, 8, 16)) -> DataFrame:
    """For each chunk the finest quantiser step whose code fits ``most_bits``."""
    sized = []
    for step in steps:
        coarse = frames.select("video_id", "pts", F.transform("px", lambda v: div(v, step)).alias("px"))
        sized.append(frame_bits(coarse, gop).groupBy("video_id", "chunk_id").agg(F.sum("bits").alias("bits")).withColumn("step", F.lit(step).cast("long")))
    every = sized[0]
    for x in sized[1:]:
        every = every.unionByName(x)
    fits = F.when(F.col("bits") <= most_bits, F.struct("step", "bits"))
    chosen = every.groupBy("video_id", "chunk_id").agg(F.coalesce(F.min(fits), F.max(F.struct("step", "bits"))).alias("c"))
    return chosen.select("video_id", "chunk_id", "c.step", "c.bits")


def transcoded(frames: DataFrame, gop: int, most_bits: int, steps: tuple[int, ...] = (1, 2, 4, 8, 16)) -> DataFrame:
    """The frames in the step that :func:`transcode` chooses for their chunk."""
    chosen = transcode(frames, gop, most_bits, steps).select("video_id", "chunk_id", "step")
    joined = chunked(frames, gop).join(chosen, ["video_id", "chunk_id"])
    return joined.withColumn("px", F.transform("px", lambda v: div(v, F.col("step")))).drop("chunk_id")


def single_output(segments: DataFrame) -> DataFrame:
    """Segments as one output: each with its place, and its keyframe coded as a
    difference from the last frame of the segment before, where there is one."""
    w = Window.partitionBy("video_id").orderBy("chunk_id")
    last = F.aggregate("blob", F.array().cast("array<bigint>"), lambda a, d: F.when(F.size(a) == 0, d).otherwise(F.zip_with(a, d, lambda x, y: x + y)))
    ends = segments.select("video_id", F.col("chunk_id").alias("before_id"), last.alias("last"))
    order = segments.select("video_id", "chunk_id", F.lag("chunk_id").over(w).alias("before_id"))
    placed = stitched(segments).select("video_id", "chunk_id", "frame_offset")
    joined = segments.join(order, ["video_id", "chunk_id"]).join(ends, ["video_id", "before_id"], "left").join(placed, ["video_id", "chunk_id"])
    first = F.when(F.col("last").isNull(), F.col("blob")[0]).otherwise(F.zip_with(F.col("blob")[0], "last", lambda a, b: a - b))
    blob = F.transform("blob", lambda x, i: F.when(i == 0, first).otherwise(x))
    return joined.select("video_id", "chunk_id", "frame_offset", "first_pts", "n", "at", blob.alias("blob"), F.col("last").isNull().alias("keyframe"))


# ---- drawing and blending ----------------------------------------------------


def on_border(i: Column, box: Column, width: int = 8) -> Column:
    row, col = F.call_function("div", i, F.lit(width)), F.pmod(i, F.lit(width))
    top, left, bottom, right = box["top"], box["left"], box["top"] + box["height"] - 1, box["left"] + box["width"] - 1
    inside = row.between(top, bottom) & col.between(left, right)
    return inside & ((row == top) | (row == bottom) | (col == left) | (col == right))


def draw_box(px: Column, box: Column, value: int = 255) -> Column:
    """The frame itself where there is no box."""
    drawn = F.transform(px, lambda v, i: F.when(on_border(i, box), F.lit(value).cast("long")).otherwise(v))
    return F.when(box.isNull(), px).otherwise(drawn)


def blend(a: Column, b: Column, alpha_pct: int) -> Column:
    return F.zip_with(a, b, lambda x, y: div(x * alpha_pct + y * (100 - alpha_pct), 100))


def chroma_key(fg: Column, bg: Column, key: int, tolerance: int) -> Column:
    return F.zip_with(fg, bg, lambda f, b: F.when(F.abs(f - key) <= tolerance, b).otherwise(f))


def grayscale_batches(batches):
    """An opaque filter: sees Arrow batches of r, g, b and adds luma."""
    import pyarrow.compute as pc

    for x in batches:
        total = pc.add(pc.add(pc.multiply(x["r"], 299), pc.multiply(x["g"], 587)), pc.multiply(x["b"], 114))
        yield pa.RecordBatch.from_arrays([x["pts"], pc.divide(total, 1000)], ["pts", "luma"])
