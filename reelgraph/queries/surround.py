"""Scans, joins, aggregates, windows, sets and scalars around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.pixels import div
from ..functions.udfs import bits_of_groups
from ..operators import frames as fr
from ..operators import scenes as sc
from ..runtime import prepare, table
from ..sources import clips as cl
from .media import _BITS, _hits, _placed, _refs, _scenes, faces, query
from .sql import CUTS, EVENT_CHUNKS, EVENTS, TARGET, cosine


@query("SELECT count(*) AS n, sum((5 * l_quantity)::BIGINT)::BIGINT AS r FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-04-01'")
def q_scan_pruned(spark, d):
    """Two columns of a few months: the filter reaches the scan."""
    raw = table(spark, d, "lineitem").filter((F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit("1996-04-01").cast("timestamp_ntz")))
    return raw.agg(F.count("*").alias("n"), F.coalesce(F.sum((F.col("l_quantity") * 5).cast("long")), F.lit(0)).alias("r"))


@query(f"WITH {EVENTS} SELECT video_id, pts, event_type, k FROM ev WHERE pts BETWEEN 10 AND 19")
def q_frames_range(spark, d):
    return cl.clip_events(spark, d).filter(F.col("pts").between(10, 19)).select("video_id", "pts", "event_type", "k")


@query(f"WITH {CUTS} SELECT scene_id, pts FROM scenes WHERE pts % 3 = 0", whole=f"WITH {CUTS} SELECT scene_id, pts FROM scenes")
def q_scene_range_join(spark, d, whole=False):
    """Frames inside scene intervals: both sides are dealt into cells of 24 pts."""
    scenes = _scenes(spark, d).groupBy("video_id", "scene_id").agg(F.min("pts").alias("first"), F.max("pts").alias("last"))
    cells = scenes.withColumn("cell", F.explode(F.sequence(div(F.col("first"), 24), div(F.col("last"), 24))))
    frames = faces(spark, d).select("video_id", "pts", div(F.col("pts"), 24).alias("cell"))
    if not whole:
        frames = frames.filter(F.pmod("pts", F.lit(3)) == 0)
    return frames.join(cells, ["video_id", "cell"]).filter(F.col("pts").between(F.col("first"), F.col("last"))).select("scene_id", "pts")


@query(f"""WITH {EVENTS}, a AS (SELECT video_id, event_id, ts FROM ev WHERE event_type = 'purchase'), b AS (SELECT video_id, event_id, ts FROM ev WHERE event_type = 'click')
SELECT a.video_id, a.event_id, coalesce((SELECT arg_max(b.event_id, (b.ts, b.event_id)) FROM b WHERE b.video_id = a.video_id AND (b.ts, b.event_id) < (a.ts, a.event_id)), -1)::BIGINT AS before FROM a""")
def q_asof_frames(spark, d):
    """The nearest click of each purchase that was not later, in one pass over both."""
    events = cl.clip_events(spark, d).filter("event_type in ('purchase', 'click')")
    w = Window.partitionBy("video_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return events.withColumn("before", F.coalesce(seen, F.lit(-1).cast("long"))).filter("event_type = 'purchase'").select("video_id", "event_id", "before")


_FIRSTS = "firsts AS (SELECT label::BIGINT AS target, arg_min(embedding, vec_id) AS face FROM embeddings WHERE embedding[1] > 0 GROUP BY 1)"


@query(f"WITH {CUTS}, {_FIRSTS} SELECT target, count(*) AS frames, sum(({cosine('feat', 'face')} >= 0.25)::BIGINT)::BIGINT AS hits FROM scenes, firsts GROUP BY 1")
def q_multi_target(spark, d):
    """A few targets against all frames: the targets (one for each name) are broadcast."""
    some = sc.resolve_target(sc.search_candidates(_refs(spark, d), "identity", 1 << 30), "identity", F.col("feat")[0] > 0)
    targets = some.filter("status = 'found'").select(F.col("identity").alias("target"), "face")
    from ..functions.pixels import cosine as near

    return faces(spark, d).select("feat").crossJoin(F.broadcast(targets)).groupBy("target").agg(F.count("*").alias("frames"), F.sum((near(F.col("feat"), F.col("face")) >= 0.25).cast("long")).alias("hits"))


@query("SELECT o_orderkey AS job_id, o_custkey AS account FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def q_jobs_without_tasks(spark, d):
    tasks = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("job_id"))
    return cl.jobs(spark, d).select("job_id", "account").join(tasks, "job_id", "left_anti")


@query(f"WITH {EVENT_CHUNKS} SELECT coalesce(video_id, -1)::BIGINT AS video_id, coalesce(chunk_id, -1)::BIGINT AS chunk_id, sum(frames)::BIGINT AS frames, sum(work_ms)::BIGINT AS work_ms FROM ec GROUP BY ROLLUP (video_id, chunk_id)")
def q_rollup_usage(spark, d):
    usage = cl.event_chunks(spark, d).rollup("video_id", "chunk_id").agg(F.sum("frames").alias("frames"), F.sum("work_ms").alias("work_ms"))
    return usage.select(F.coalesce("video_id", F.lit(-1)).alias("video_id"), F.coalesce("chunk_id", F.lit(-1)).alias("chunk_id"), "frames", "work_ms")


@query(f"WITH {EVENTS} SELECT coalesce(event_type, 'all') AS event_type, coalesce(k % 2, -1)::BIGINT AS odd, count(*) AS n, sum(work_ms)::BIGINT AS work_ms FROM ev GROUP BY CUBE (event_type, k % 2)")
def q_cube_strategy(spark, d):
    cube = cl.clip_events(spark, d).withColumn("odd", F.pmod("k", F.lit(2))).cube("event_type", "odd").agg(F.count("*").alias("n"), F.sum("work_ms").alias("work_ms"))
    return cube.select(F.coalesce("event_type", F.lit("all")).alias("event_type"), F.coalesce("odd", F.lit(-1)).alias("odd"), "n", "work_ms")


_KINDS = ("click", "error", "purchase", "view")


@query(f"WITH {EVENTS} SELECT video_id, " + ", ".join(f"count(*) FILTER (event_type = '{k}') AS \"{k}\"" for k in _KINDS) + " FROM ev GROUP BY 1")
def q_pivot_breakdown(spark, d):
    return cl.clip_events(spark, d).groupBy("video_id").pivot("event_type", list(_KINDS)).agg(F.count("event_id")).fillna(0)


@query(f"WITH {CUTS} SELECT pts, (sum(sum_abs) OVER (ORDER BY pts ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) // count(*) OVER (ORDER BY pts ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING))::BIGINT AS smooth FROM cuts")
def q_window_smooth(spark, d):
    w = Window.partitionBy("video_id").orderBy("pts").rowsBetween(-2, 2)
    return sc.detect_cuts(faces(spark, d)).select("pts", div(F.sum("sum_abs").over(w), F.count("*").over(w)).alias("smooth"))


@query(f"WITH {EVENTS} SELECT video_id, event_id, rank() OVER (PARTITION BY video_id ORDER BY k) AS rank, dense_rank() OVER (PARTITION BY video_id ORDER BY k) AS dense, ntile(4) OVER (PARTITION BY video_id ORDER BY k, event_id)::BIGINT AS quarter FROM ev")
def q_window_rank(spark, d):
    w = Window.partitionBy("video_id").orderBy("k")
    long = lambda c, name: c.cast("long").alias(name)
    return cl.clip_events(spark, d).select("video_id", "event_id", long(F.rank().over(w), "rank"), long(F.dense_rank().over(w), "dense"), long(F.ntile(4).over(Window.partitionBy("video_id").orderBy("k", "event_id")), "quarter"))


@query(f"WITH {EVENT_CHUNKS}, r AS (SELECT *, row_number() OVER (PARTITION BY video_id ORDER BY work_ms DESC, chunk_id) AS k FROM ec) SELECT video_id, chunk_id, work_ms, k AS rank FROM r WHERE k <= 3")
def q_topk_stragglers(spark, d):
    rank = F.row_number().over(Window.partitionBy("video_id").orderBy(F.desc("work_ms"), "chunk_id")).cast("long")
    return cl.event_chunks(spark, d).withColumn("rank", rank).filter("rank <= 3").select("video_id", "chunk_id", "work_ms", "rank")


def _hit_frames(n: int) -> str:
    return f"SELECT scene_id, pts FROM placed WHERE scene_id IN (SELECT scene_id FROM placed, target WHERE k % {n} = 0 AND feat[1] > 0 AND {cosine('feat', 'face')} >= 0.25)"


@query(f"WITH {TARGET} SELECT 'both' AS part, scene_id, pts FROM ({_hit_frames(1)} INTERSECT {_hit_frames(5)}) UNION ALL SELECT 'lost', scene_id, pts FROM ({_hit_frames(1)} EXCEPT {_hit_frames(5)})")
def q_setops_hits(spark, d):
    def frames(n: int):
        hits = _hits(spark, d, n).filter("hit").select("video_id", "scene_id")
        return _placed(spark, d).select("video_id", "scene_id", "pts").join(hits, ["video_id", "scene_id"], "left_semi").drop("video_id")

    every, some = frames(1), frames(5)
    return every.intersect(some).select(F.lit("both").alias("part"), "scene_id", "pts").unionByName(every.exceptAll(some).select(F.lit("lost").alias("part"), "scene_id", "pts"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def q_arrival_days(spark, d):
    return table(spark, d, "events").groupBy(F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


@query("SELECT json_extract_string(props, '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1")
def q_props_json(spark, d):
    return table(spark, d, "events").groupBy(F.from_json("props", "k bigint")["k"].alias("k")).agg(F.count("*").alias("n"))


@query(f"WITH {_BITS} SELECT chunk_id, sum(bits)::BIGINT AS bits FROM fb GROUP BY 1")
def q_udaf_bits(spark, d):
    return fr.frame_bits(faces(prepare(spark), d), 24).groupBy("chunk_id").agg(bits_of_groups("bits").alias("bits"))
