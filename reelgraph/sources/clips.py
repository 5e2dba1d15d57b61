"""The given tables as video: each view has video_id, pts (from 0) and a payload."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.pixels import div
from ..runtime import table


def number_rows(df: DataFrame, lead: str, order: list[str], name: str = "pts", step: int = 1 << 14) -> DataFrame:
    """Numbers all rows from 0 in the order of ``lead``, then ``order``, whose first
    column is a whole number.

    No task orders more than one cell: the rows of one value of lead whose first order
    column lies in one stretch of ``step`` values. Cells are counted, their counts
    summed up inside each value of lead, and those of lead over its values, of which
    only one row each is put in order."""
    cell = F.floor(F.col(order[0]) / step)
    counts = df.groupBy(F.col(lead).alias("__lead"), cell.alias("__cell")).agg(F.count("*").alias("__n"))
    totals = counts.groupBy(F.col("__lead").alias("__of")).agg(F.sum("__n").alias("__all"))
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    bases = totals.select("__of", F.coalesce(F.sum("__all").over(before(Window.orderBy("__of"))), F.lit(0)).alias("__base"))
    inner = F.coalesce(F.sum("__n").over(before(Window.partitionBy("__lead").orderBy("__cell"))), F.lit(0))
    offsets = counts.select("__lead", "__cell", inner.alias("__inner")).join(bases, F.col("__lead").eqNullSafe(F.col("__of"))).drop("__of")
    offsets = offsets.withColumnRenamed("__cell", "__its")
    celled = df.withColumn("__cell", cell)
    inside = F.row_number().over(Window.partitionBy(lead, "__cell").orderBy(*order)) - 1
    joined = celled.join(offsets, celled[lead].eqNullSafe(F.col("__lead")) & celled["__cell"].eqNullSafe(F.col("__its")))
    return joined.withColumn(name, (F.col("__base") + F.col("__inner") + inside).cast("long")).drop("__lead", "__its", "__cell", "__base", "__inner")


def millis(ts: Column) -> Column:
    """Milliseconds since 1970 of a timestamp without zone, whatever the session's zone."""
    days = F.date_diff(F.to_date(ts), F.lit("1970-01-01").cast("date")).cast("long")
    second = F.call_function("date_part", F.lit("SECOND"), ts)
    return days * 86_400_000 + F.hour(ts) * 3_600_000 + F.minute(ts) * 60_000 + F.floor(second * 1000).cast("long")


def clip_faces(spark: SparkSession, d: str, in_order: bool = True) -> DataFrame:
    """8 x 8 grids whose base level follows the label: scenes in label order."""
    raw = table(spark, d, "embeddings")
    px = F.transform("embedding", lambda e: F.floor(F.col("label") * 24 + 12 * (e.cast("double") + 1)).cast("long"))
    slim = raw.select("vec_id", "label", F.col("embedding").alias("feat"), F.col("label").cast("long").alias("identity"), px.alias("px"))
    numbered = number_rows(slim, "label", ["vec_id"]) if in_order else slim.withColumn("pts", F.col("vec_id").cast("long"))
    return numbered.select(F.lit(0).cast("long").alias("video_id"), "pts", "vec_id", "identity", "feat", "px")


def clip_long(spark: SparkSession, d: str) -> DataFrame:
    """One very long clip of single-pixel colour frames."""
    raw = table(spark, d, "lineitem")
    order = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]
    return number_rows(raw, "l_shipdate", order).select(
        F.lit(0).cast("long").alias("video_id"), "pts",
        (F.col("l_quantity") * 5).cast("long").alias("r"), (F.round(F.col("l_discount") * 100) * 20).cast("long").alias("g"), (F.round(F.col("l_tax") * 100) * 25).cast("long").alias("b"),
        F.round("l_extendedprice").cast("long").alias("bytes"), (F.col("l_quantity") * 40).cast("long").alias("work_ms"), F.col("l_orderkey"),
    )


def long_colours(spark: SparkSession, d: str) -> DataFrame:
    """Frames of the long clip without their place, for what needs no order: the
    scan reads three columns and nothing is shuffled."""
    return table(spark, d, "lineitem").select((F.col("l_quantity") * 5).cast("long").alias("r"), (F.round(F.col("l_discount") * 100) * 20).cast("long").alias("g"), (F.round(F.col("l_tax") * 100) * 25).cast("long").alias("b"))


def clip_events(spark: SparkSession, d: str) -> DataFrame:
    """A clip for each user: frames are events in order of time."""
    raw = table(spark, d, "events")
    pts = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")) - 1
    return raw.select(F.col("user_id").alias("video_id"), pts.cast("long").alias("pts"), "event_id", "ts", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"), F.round(F.col("value") * 100).cast("long").alias("work_ms"))


def clip_lines(spark: SparkSession, d: str) -> DataFrame:
    """A clip for each document: frames are its lines."""
    return table(spark, d, "documents").select(F.col("doc_id").alias("video_id"), F.posexplode(F.split("text", "\n", -1)).alias("pts", "line")).withColumn("pts", F.col("pts").cast("long"))


def clip_turns(spark: SparkSession, d: str) -> DataFrame:
    pts = F.row_number().over(Window.partitionBy("conv_id", "role").orderBy("turn")) - 1
    return table(spark, d, "conversations").filter("role <> 'system'").select(F.col("conv_id").alias("video_id"), "role", pts.cast("long").alias("pts"), "text")


def jobs(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select(F.col("o_orderkey").alias("job_id"), F.col("o_custkey").alias("account"), F.col("o_orderdate").alias("submitted"))


def job_tasks(spark: SparkSession, d: str, *more: str) -> DataFrame:
    """Tasks of each job in order, with work of one second for each unit."""
    order = ["l_shipdate", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]
    task = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*order)) - 1
    return table(spark, d, "lineitem").select(F.col("l_orderkey").alias("job_id"), task.cast("long").alias("task_id"), (F.col("l_quantity") * 1000).cast("long").alias("work_ms"), *more)


def job_programs(spark: SparkSession, d: str, broken: bool = False) -> DataFrame:
    """job_id, text: each job's program, with a stage for each of its tasks.

    A task follows the one before it or, for odd parts, the one before that; each
    third supplier's tasks also take what task 0 makes. The last one's frames go out.
    With ``broken``, the tasks of each tenth part expect chunks, and those of each
    tenth supplier send frames to a stage that is missing."""
    k, part, supplier = F.col("task_id"), F.col("l_partkey"), F.col("l_suppkey")
    every = lambda key, n: F.coalesce(key % n == 0, F.lit(False))
    own = F.concat(F.lit("t"), k.cast("string"))
    param = F.concat(F.lit(', "params": {"n": "'), F.coalesce(F.col("work_ms"), F.lit(0)).cast("string"), F.lit('"'), F.when(every(part, 3), F.concat(F.lit(', "part": "'), part.cast("string"), F.lit('"'))).otherwise(""), F.lit("}"))
    stage = F.concat(F.lit('{"name": "'), own, F.lit('", "kind": "'), F.when(every(part, 2), "filter").otherwise("grayscale"), F.lit('"'), F.when(every(part, 4), "").otherwise(param), F.lit("}"))
    before = F.when(k == 0, "input").otherwise(F.concat(F.lit("t"), (k - F.when((k > 1) & ~every(part, 2), 2).otherwise(1)).cast("string")))
    link = lambda a, b: F.concat(F.lit('{"src": "'), a, F.lit('", "dst": "'), b, F.lit('"}'))
    taken = F.when(every(part, 10), ":chunks_0").otherwise(":frames_0") if broken else F.lit(":frames_0")
    streams = [link(F.concat(before, F.lit(":frames_0")), F.concat(own, taken)), F.when((k > 1) & every(supplier, 3), link(F.lit("t0:frames_0"), F.concat(own, F.lit(":frames_1"))))]
    if broken:
        streams.append(F.when(every(supplier, 10), link(F.concat(own, F.lit(":frames_0")), F.lit("lost:frames_0"))))
    tasks = job_tasks(spark, d, "l_partkey", "l_suppkey").select("job_id", F.struct("task_id", stage.alias("stage"), F.concat_ws(", ", *streams).alias("streams")).alias("t"))
    jobs = tasks.groupBy("job_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))
    last = F.concat(F.lit("t"), F.element_at("ts", -1)["task_id"].cast("string"), F.lit(":frames_0"))
    text = F.concat(F.lit('{"stages": ['), F.array_join("ts.stage", ", "), F.lit('], "streams": ['), F.array_join("ts.streams", ", "), F.lit(", "), link(last, F.lit("output:frames_0")), F.lit("]}"))
    return jobs.select("job_id", text.alias("text"))


def chunked(frames: DataFrame, n: int) -> DataFrame:
    return frames.withColumn("chunk_id", div(F.col("pts"), n))


def long_chunks(spark: SparkSession, d: str, n: int = 25) -> DataFrame:
    """chunk_id, frames, bytes, work_ms of the long clip's chunks."""
    return chunked(clip_long(spark, d).select("pts", "bytes", "work_ms"), n).groupBy("chunk_id").agg(F.count("*").alias("frames"), F.sum("bytes").alias("bytes"), F.sum("work_ms").alias("work_ms"))


def event_chunks(spark: SparkSession, d: str, n: int = 24) -> DataFrame:
    return chunked(clip_events(spark, d).select("video_id", "pts", "work_ms"), n).groupBy("video_id", "chunk_id").agg(F.count("*").alias("frames"), F.sum("work_ms").alias("work_ms"))


def classify_input(url: Column) -> Column:
    """Kind of an input: already in a store, a link to a video site, or an upload."""
    return F.when(url.rlike("^(s3|gs|hdfs|abfss)://"), "store").when(url.rlike("^https?://"), "link").otherwise("upload")


def plan_splits(videos: DataFrame, seconds: int = 1) -> DataFrame:
    """A row for each worker: first frame and number of frames. videos: video_id,
    n_frames, fps."""
    size = F.col("fps") * seconds
    return videos.withColumn("size", size).select("video_id", "n_frames", "size", F.explode(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("n_frames") / F.col("size")) - 1)).alias("chunk_id")).select(
        "video_id", "chunk_id", (F.col("chunk_id") * F.col("size")).alias("first_pts"), F.least(F.col("size"), F.col("n_frames") - F.col("chunk_id") * F.col("size")).cast("long").alias("frames")
    )
