"""Programs, decoding, filters, codec, scenes, recognition, drawing, delivery."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.pixels import div, grid_sum, luma
from ..functions.udfs import splits_udtf
from ..operators import delivery as dl
from ..operators import frames as fr
from ..operators import scenes as sc
from ..plans import spec as sp
from ..plans import stages as st
from ..runtime import prepare, table
from ..sources import clips as cl
from . import ORACLE_SQL, QUERIES, WHOLE, WHOLE_SQL
from .sql import CUTS, EVENTS, FACES, LONG, LUMA, TARGET, TURNS, apart, bits, cosine, programs


def query(sql: str | None, whole: str | None = None):
    def register(f):
        if whole:
            WHOLE[f"{f.__name__}_whole"] = partial(f, whole=True)
            WHOLE_SQL[f"{f.__name__}_whole"] = whole
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return register


def _text(px) -> F.Column:
    return F.array_join(F.transform(px, lambda v: v.cast("string")), ",")


def faces(spark: SparkSession, d: str) -> DataFrame:
    return cl.clip_faces(spark, d)


# ---- 2.1 programs ------------------------------------------------------------

def _edges(broken: bool = False) -> str:
    return programs(broken) + ", e AS (SELECT job_id, ordinal, x->>'src' AS src, x->>'dst' AS dst FROM (SELECT job_id, unnest(s) AS x, generate_subscripts(s, 1) - 1 AS ordinal FROM (SELECT job_id, json_extract(text, '$.streams[*]') AS s FROM programs)))"


def _programs(spark: SparkSession, d: str, broken: bool = False) -> DataFrame:
    return sp.parsed(cl.job_programs(spark, d, broken))


@query(f"WITH {_edges()} SELECT job_id, ordinal::BIGINT AS ordinal, src, dst FROM e")
def q_spec_edges(spark, d):
    return sp.edges(_programs(spark, d))


_ENDS = ", ends AS (SELECT job_id, ordinal, 'src' AS \"end\", src AS t FROM e UNION ALL SELECT job_id, ordinal, 'dst', dst FROM e), parts AS (SELECT job_id, ordinal::BIGINT AS ordinal, \"end\", split_part(t, ':', 1) AS stage, split_part(t, ':', 2) AS edge FROM ends)"


@query(f"WITH {_edges()}{_ENDS} SELECT *, regexp_extract(edge, '^([a-z]+)(_[0-9]+)?$', 1) AS type FROM parts")
def q_spec_endpoints(spark, d):
    return sp.endpoints(_programs(spark, d))


@query(f"""WITH {_edges(True)}{_ENDS}, typed AS (SELECT *, regexp_extract(edge, '^([a-z]+)(_[0-9]+)?$', 1) AS type FROM parts),
names AS (SELECT job_id, unnest(json_extract_string(text, '$.stages[*].name')) AS stage FROM programs)
SELECT a.job_id, a.ordinal, 'type ' || a.type || ' meets ' || b.type AS problem FROM typed a JOIN typed b USING (job_id, ordinal) WHERE a."end" = 'src' AND b."end" = 'dst' AND a.type <> b.type
UNION ALL SELECT job_id, ordinal, 'unknown stage ' || stage FROM typed ANTI JOIN names USING (job_id, stage) WHERE NOT regexp_matches(stage, '^(input|output)')""")
def q_spec_violations(spark, d):
    return sp.violations(_programs(spark, d, True))


@query(f"""WITH RECURSIVE {_edges()}, links AS (SELECT job_id, split_part(src, ':', 1) AS a, split_part(dst, ':', 1) AS b FROM e),
walk AS (SELECT job_id, b AS stage, 1 AS level FROM links WHERE starts_with(a, 'input') UNION SELECT l.job_id, l.b, w.level + 1 FROM walk w JOIN links l ON l.job_id = w.job_id AND l.a = w.stage WHERE NOT starts_with(l.b, 'output'))
SELECT job_id, stage, max(level)::BIGINT AS level FROM walk GROUP BY job_id, stage""")
def q_spec_levels(spark, d):
    return sp.program_levels(cl.job_programs(prepare(spark), d))


@query(f"""WITH {programs()}, s AS (SELECT job_id, unnest(json_extract(text, '$.stages[*]')) AS x FROM programs)
SELECT job_id, x->>'name' AS stage, key, json_extract_string(x, '$.params.' || key) AS value FROM (SELECT job_id, x, unnest(json_keys(x, '$.params')) AS key FROM s WHERE json_exists(x, '$.params'))""")
def q_spec_params(spark, d):
    return _programs(spark, d).select("job_id", F.explode("stages").alias("s")).select("job_id", F.col("s.name").alias("stage"), F.explode("s.params"))


@query(f"WITH {EVENTS} SELECT consumer, count(*)::BIGINT AS n, sum(work_ms)::BIGINT AS work_ms FROM ev, (VALUES ('encode'), ('preview')) AS c(consumer) GROUP BY consumer")
def q_multicast(spark, d):
    return dl.multicast(cl.clip_events(spark, d).select("work_ms"), ["encode", "preview"]).groupBy("consumer").agg(F.count("*").alias("n"), F.sum("work_ms").alias("work_ms"))


_ROUNDTRIP = f"WITH {FACES} SELECT pts // 24 AS chunk_id, count(*) AS n, sum(list_sum(px))::BIGINT AS total FROM faces %sGROUP BY 1"


@query(_ROUNDTRIP.replace("%s", "WHERE identity % 2 = 0 "), whole=_ROUNDTRIP.replace("%s", ""))
def q_ref_roundtrip(spark, d, whole=False):
    from ..operators.store import get, put

    refs = put(cl.chunked(faces(spark, d), 24).select("video_id", "chunk_id", "pts", "identity", "px"), 24)
    some = get(refs if whole else refs.filter(F.pmod("identity", F.lit(2)) == 0))
    return some.groupBy("chunk_id").agg(F.count("*").alias("n"), F.sum(grid_sum(F.col("px"))).alias("total"))


@query(f"WITH {LONG} SELECT pts // 25 AS chunk_id, count(*) AS n, sum({LUMA})::BIGINT AS total FROM long GROUP BY 1")
def q_filter_udf(spark, d):
    prepare(spark)
    gray = cl.clip_long(spark, d).select("pts", "r", "g", "b").mapInArrow(fr.grayscale_batches, "pts long, luma long")
    return cl.chunked(gray, 25).groupBy("chunk_id").agg(F.count("*").alias("n"), F.sum("luma").alias("total"))


_GRAY = LONG + f", gray AS (SELECT video_id, pts, pts // 25 AS chunk_id, [{LUMA}] AS px FROM long), lg AS (SELECT *, lag(px) OVER (PARTITION BY chunk_id ORDER BY pts) AS before FROM gray)"


@query(f"WITH {_GRAY} SELECT chunk_id, min(pts)::BIGINT AS first_pts, count(*) AS n, sum({bits('px', 'before')})::BIGINT AS bits FROM lg GROUP BY 1")
def q_app_filter(spark, d):
    out = sp.run(sp.PipelineSpec.from_json(st.FILTER), {"input": cl.clip_long(spark, d).select("video_id", "pts", "r", "g", "b")})["output"]
    return out.select("chunk_id", "first_pts", "n", "bits")


def _app(spark, d, last: str) -> DataFrame:
    clip = faces(spark, d)
    refs = table(spark, d, "embeddings").select("vec_id", F.col("label").cast("long").alias("identity"), F.col("embedding").alias("feat"))
    out = sp.run(sp.PipelineSpec.from_json(st.RECOGNISE % last), {"input_clip": clip, "input_refs": refs})["output"]
    return out.select("chunk_id", "n", "bits")


_HIT5 = TARGET + f""", sampled AS (SELECT scene_id, pts, k, px, feat[1] > 0 AS detected, feat[1] > 0 AND {cosine('feat', 'face')} >= 0.25 AS hit FROM placed, target WHERE k % 5 = 0),
hits AS (SELECT scene_id, bool_or(hit) AS hit, count(*) AS calls, sum(detected::BIGINT)::BIGINT AS second_calls, min(pts) FILTER (hit) AS hit_pts FROM sampled GROUP BY 1),
boxed AS (SELECT hits.*, list_position(px, list_max(px)) - 1 AS cell FROM hits LEFT JOIN faces ON faces.pts = hits.hit_pts),
boxes AS (SELECT scene_id, hit, calls, second_calls, hit_pts, greatest(0, cell // 8 - 1) AS top, greatest(0, cell % 8 - 1) AS "left",
  least(7, cell // 8 + 1) AS bottom, least(7, cell % 8 + 1) AS "right" FROM boxed)"""
_DRAWN = _HIT5 + """, drawn AS (SELECT video_id, pts, hit, CASE WHEN hit THEN list_transform(range(1, 65), lambda i: CASE WHEN (i - 1) // 8 BETWEEN top AND bottom AND (i - 1) % 8 BETWEEN "left" AND "right"
  AND ((i - 1) // 8 IN (top, bottom) OR (i - 1) % 8 IN ("left", "right")) THEN 255 ELSE px[i] END) ELSE px END AS px FROM placed JOIN boxes USING (scene_id))"""


def _coded(source: str) -> str:
    return f"cd AS (SELECT pts // 24 AS chunk_id, px, lag(px) OVER (PARTITION BY pts // 24 ORDER BY pts) AS before FROM {source}) SELECT chunk_id, count(*) AS n, sum({bits('px', 'before')})::BIGINT AS bits FROM cd GROUP BY 1"


@query(f"WITH {_DRAWN}, {_coded('drawn')}")
def q_app_recognise(spark, d):
    return _app(spark, d, "draw")


@query(f"WITH {_HIT5}, kept AS (SELECT row_number() OVER (ORDER BY pts) - 1 AS pts, px FROM placed JOIN hits USING (scene_id) WHERE hit), {_coded('kept')}")
def q_app_keep(spark, d):
    return _app(spark, d, "keep")


@query(f"WITH {FACES}, turned AS (SELECT pts, list_transform(px, lambda v: 255 - v) AS px FROM faces), {_coded('turned')}")
def q_app_remap(spark, d):
    """A filter by name, over an edge that is written and read back."""
    return sp.run(sp.PipelineSpec.from_json(st.REMAP), {"input": faces(spark, d).select("video_id", "pts", "px")})["output"].select("chunk_id", "n", "bits")


_SIDES = FACES + ", a AS (SELECT row_number() OVER (ORDER BY pts) - 1 AS pts, px FROM faces WHERE identity = 0), b AS (SELECT row_number() OVER (ORDER BY pts) - 1 AS pts, px FROM faces WHERE identity = 1)"
_MIX = _SIDES + ", mixed AS (SELECT pts, list_transform(range(1, 65), lambda i: (a.px[i] * 50 + b.px[i] * 50) // 100) AS px FROM a JOIN b USING (pts))"


def _side(spark, d, label: int) -> DataFrame:
    """One label's frames as a clip of its own."""
    w = Window.partitionBy("identity").orderBy("vec_id")
    return faces(spark, d).filter(F.col("identity") == label).select("video_id", (F.row_number().over(w) - 1).cast("long").alias("pts"), "px")


@query(f"WITH {_MIX}, {_coded('mixed')}")
def q_app_blend(spark, d):
    bound = {"input_a": _side(spark, d, 0), "input_b": _side(spark, d, 1)}
    return sp.run(sp.PipelineSpec.from_json(st.BLEND), bound)["output"].select("chunk_id", "n", "bits")


@query(f"WITH {EVENTS}, v AS (SELECT video_id, count(*) AS n FROM ev GROUP BY 1) SELECT video_id, chunk_id, chunk_id * 24 AS first_pts, least(24, n - chunk_id * 24) AS frames FROM v, unnest(range(0, (n + 23) // 24)) AS t(chunk_id)")
def q_udtf_splits(spark, d):
    splits_udtf(prepare(spark))
    cl.clip_events(spark, d).groupBy("video_id").agg(F.count("*").alias("n")).createOrReplaceTempView("reelgraph_clips")
    return spark.sql("SELECT c.video_id, s.chunk_id, s.first_pts, s.frames FROM reelgraph_clips c, LATERAL split_plan(c.n, 24, 1) s")


# ---- 2.2 input and decode ----------------------------------------------------


@query("""SELECT CASE WHEN regexp_matches(url, '^(s3|gs|hdfs|abfss)://') THEN 'store' WHEN regexp_matches(url, '^https?://') THEN 'link' ELSE 'upload' END AS kind,
regexp_extract(url, '^([a-z0-9]+)://', 1) AS scheme, count(*) AS n, sum(length(html))::BIGINT AS chars FROM pages GROUP BY 1, 2""")
def q_input_kinds(spark, d):
    pages = table(spark, d, "pages")
    return pages.groupBy(cl.classify_input(F.col("url")).alias("kind"), F.regexp_extract("url", "^([a-z0-9]+)://", 1).alias("scheme")).agg(F.count("*").alias("n"), F.sum(F.char_length("html").cast("long")).alias("chars"))


@query(ORACLE_SQL["q_udtf_splits"])
def q_split_plan(spark, d):
    videos = cl.clip_events(spark, d).groupBy("video_id").agg(F.count("*").alias("n_frames")).withColumn("fps", F.lit(24).cast("long"))
    return cl.plan_splits(videos)


@query(f"WITH {FACES} SELECT pts, array_to_string(px, ',') AS px FROM faces")
def q_decode_frames(spark, d):
    return fr.decode_segments(fr.encode_segments(faces(spark, d), 24)).select("pts", _text(F.col("px")).alias("px"))


@query(f"WITH {FACES} SELECT pts, array_to_string(px, ',') AS px FROM faces WHERE pts BETWEEN 100 AND 139")
def q_decode_range(spark, d):
    return fr.decode_range(fr.encode_segments(faces(spark, d), 24), 100, 40, 24).select("pts", _text(F.col("px")).alias("px"))


@query(f"""WITH {FACES}, left_in AS (SELECT * FROM faces WHERE pts % 97 <> 50), c AS (SELECT pts // 24 AS chunk_id, min(pts) AS lo, max(pts) AS hi, count(*) AS n FROM left_in GROUP BY 1)
SELECT chunk_id, n, CASE WHEN hi - lo + 1 <> n THEN 'gap' WHEN n < 24 THEN 'short' ELSE 'ok' END AS status FROM c""")
def q_decode_errors(spark, d):
    damaged = faces(spark, d).filter(F.pmod("pts", F.lit(97)) != 50)
    return fr.checked_decode(fr.encode_segments(damaged, 24), 24).select("chunk_id", "n", "status")


_BITS = FACES + f", lf AS (SELECT *, pts // 24 AS chunk_id, lag(px) OVER (PARTITION BY pts // 24 ORDER BY pts) AS before FROM faces), fb AS (SELECT pts, chunk_id, pts % 24 AS place, {bits('px', 'before')} AS bits FROM lf)"


@query(f"WITH {_BITS} SELECT place, count(*) AS n, min(bits)::BIGINT AS least, max(bits)::BIGINT AS most, sum(bits)::BIGINT AS total FROM fb GROUP BY 1")
def q_gop_profile(spark, d):
    return fr.frame_bits(faces(spark, d), 24).groupBy(F.pmod("pts", F.lit(24)).alias("place")).agg(F.count("*").alias("n"), F.min("bits").alias("least"), F.max("bits").alias("most"), F.sum("bits").alias("total"))


# ---- 2.3 filters -------------------------------------------------------------


@query(f"WITH {LONG} SELECT count(*) AS n, sum({LUMA})::BIGINT AS total, min({LUMA})::BIGINT AS least, max({LUMA})::BIGINT AS most FROM long")
def q_filter_grayscale(spark, d):
    gray = luma(F.col("r"), F.col("g"), F.col("b"))
    return cl.long_colours(spark, d).select(gray.alias("y")).agg(F.count("*").alias("n"), F.sum("y").alias("total"), F.min("y").alias("least"), F.max("y").alias("most"))


def _framewise(expression: str) -> str:
    return f"WITH {FACES} SELECT pts, array_to_string({expression}, ',') AS px FROM faces"


@query(_framewise("list_transform(px, lambda v: 255 - v)"))
def q_filter_remap(spark, d):
    return faces(spark, d).select("pts", _text(fr.remap(F.col("px"), [255 - v for v in range(256)])).alias("px"))


@query(_framewise("list_transform(px, lambda v: greatest(0, least(255, v * 120 // 100 + 10)))"))
def q_filter_adjust(spark, d):
    return faces(spark, d).select("pts", _text(fr.adjust(F.col("px"), 120, 10)).alias("px"))


_MARK = [255 if r in (0, 7) or c in (0, 7) else 0 for r in range(8) for c in range(8)]


@query(_framewise("list_transform(range(1, 65), lambda i: CASE WHEN (i - 1) // 8 IN (0, 7) OR (i - 1) % 8 IN (0, 7) THEN (px[i] + 255) // 2 ELSE px[i] END)"))
def q_filter_watermark(spark, d):
    return faces(spark, d).select("pts", _text(fr.watermark(F.col("px"), _MARK)).alias("px"))


@query(f"""WITH {FACES} SELECT pts, array_to_string(list_transform(range(0, 16), lambda i: (px[(i // 4) * 16 + (i % 4) * 2 + 1] + px[(i // 4) * 16 + (i % 4) * 2 + 2] + px[(i // 4) * 16 + (i % 4) * 2 + 9] + px[(i // 4) * 16 + (i % 4) * 2 + 10]) // 4), ',') AS mean,
array_to_string(list_transform(range(0, 16), lambda i: px[(i // 4) * 16 + (i % 4) * 2 + 1]), ',') AS nearest FROM faces""")
def q_filter_downscale(spark, d):
    return faces(spark, d).select("pts", _text(fr.downscale(F.col("px"), 8, 8)).alias("mean"), _text(fr.nearest(F.col("px"), 8, 8)).alias("nearest"))


@query(f"""WITH {FACES}, r AS (SELECT identity, px, unnest(range((pts * 30 + 23) // 24, ((pts + 1) * 30 + 23) // 24)) AS pts, 'up' AS way FROM faces
UNION ALL SELECT identity, px, unnest(range((pts * 10 + 23) // 24, ((pts + 1) * 10 + 23) // 24)), 'down' FROM faces)
SELECT way, count(*) AS n, max(pts)::BIGINT AS last, sum(pts * identity)::BIGINT AS shown FROM r GROUP BY way""")
def q_filter_retime(spark, d):
    f = faces(spark, d).select("pts", "identity")
    both = fr.retime(f, 24, 30).withColumn("way", F.lit("up")).unionByName(fr.retime(f, 24, 10).withColumn("way", F.lit("down")))
    return both.groupBy("way").agg(F.count("*").alias("n"), F.max("pts").alias("last"), F.sum(F.col("pts") * F.col("identity")).alias("shown"))


_STEPS = " UNION ALL ".join(f"SELECT {s}::BIGINT AS step, pts, list_transform(px, lambda v: v // {s}) AS px FROM faces" for s in (1, 2, 4, 8, 16))


@query(f"""WITH {FACES}, q AS ({_STEPS}), l AS (SELECT *, pts // 24 AS chunk_id, lag(px) OVER (PARTITION BY step, pts // 24 ORDER BY pts) AS before FROM q),
s AS (SELECT chunk_id, step, sum({bits('px', 'before')})::BIGINT AS bits FROM l GROUP BY 1, 2),
p AS (SELECT chunk_id, coalesce(min(step) FILTER (bits <= 4000), max(step)) AS step FROM s GROUP BY 1) SELECT chunk_id, step, bits FROM s JOIN p USING (chunk_id, step)""")
def q_transcode_bits(spark, d):
    return fr.transcode(faces(spark, d), 24, 4000).select("chunk_id", "step", "bits")


@query(f"WITH {FACES} SELECT identity, sum(list_sum(list_transform(px, lambda v: 255 - greatest(0, least(255, v * 120 // 100 + 10)))))::BIGINT AS total FROM faces GROUP BY 1")
def q_filter_chain(spark, d):
    px = fr.remap(fr.adjust(F.col("px"), 120, 10), [255 - v for v in range(256)])
    return faces(spark, d).select("identity", grid_sum(px).alias("s")).groupBy("identity").agg(F.sum("s").alias("total"))


# ---- 2.4 encode --------------------------------------------------------------


@query(f"WITH {_BITS} SELECT chunk_id, min(pts)::BIGINT AS first_pts, count(*) AS n, sum(bits)::BIGINT AS bits FROM fb GROUP BY 1")
def q_encode_segments(spark, d):
    return fr.encode_segments(faces(spark, d), 24).select("chunk_id", "first_pts", "n", "bits")


@query(f"WITH {_BITS} SELECT chunk_id AS ordinal, min(pts) * 1000 // 24 AS start_ms, count(*) * 1000 // 24 AS dur_ms, sum(bits)::BIGINT AS bits FROM fb GROUP BY 1")
def q_manifest(spark, d):
    return fr.manifest(fr.encode_segments(faces(spark, d), 24), 24).select("ordinal", "start_ms", "dur_ms", "bits")


@query(f"""WITH {_BITS}, s AS (SELECT chunk_id, count(*) AS n, sum(bits)::BIGINT AS bits FROM fb GROUP BY 1)
SELECT chunk_id, n, bits, (sum(n) OVER (ORDER BY chunk_id) - n)::BIGINT AS frame_offset, (sum(bits) OVER (ORDER BY chunk_id) - bits)::BIGINT AS bit_offset FROM s""")
def q_encode_single(spark, d):
    return fr.stitched(fr.encode_segments(faces(spark, d), 24)).drop("video_id")


def _events(spark, d) -> DataFrame:
    """Frames of the event clips; a frame is ready when its worker's work so far is done."""
    w = Window.partitionBy("video_id").orderBy("pts")
    return cl.clip_events(spark, d).select(F.lit("frames_0").alias("edge"), "video_id", "pts", "event_type", F.sum("work_ms").over(w).alias("ready_ms"))


_READY = EVENTS + ", rd AS (SELECT video_id, pts, event_type, (sum(work_ms) OVER (PARTITION BY video_id ORDER BY pts))::BIGINT AS ready_ms FROM ev)"


@query(f"WITH {_READY} SELECT video_id, min(pts)::BIGINT AS first_pts, count(*) AS n, max(ready_ms)::BIGINT AS ready_ms FROM rd GROUP BY video_id, pts // 24")
def q_deliver_runs(spark, d):
    return dl.run_of(_events(spark, d), 24)


@query(f"WITH {FACES} SELECT count(*) AS frames, 0::BIGINT AS lost, 0::BIGINT AS made FROM faces")
def q_codec_roundtrip(spark, d):
    source = faces(spark, d).select("pts", "px")
    back = fr.decode_segments(fr.encode_segments(faces(spark, d), 24)).select("pts", "px")
    lost, made = source.exceptAll(back), back.exceptAll(source)
    one = source.select(F.lit(1).alias("f"), F.lit(0).alias("l"), F.lit(0).alias("m")).unionByName(lost.select(F.lit(0).alias("f"), F.lit(1).alias("l"), F.lit(0).alias("m"))).unionByName(made.select(F.lit(0).alias("f"), F.lit(0).alias("l"), F.lit(1).alias("m")))
    return one.agg(F.sum("f").alias("frames"), F.sum("l").alias("lost"), F.sum("m").alias("made"))


@query(f"WITH {_BITS} SELECT pts, chunk_id, bits FROM fb")
def q_encoded_bits(spark, d):
    return fr.frame_bits(faces(spark, d), 24).select("pts", "chunk_id", "bits")


# ---- 2.5 target --------------------------------------------------------------

_CANDS = "c AS (SELECT label::BIGINT AS identity, vec_id, embedding[1] > 0 AS passes, row_number() OVER (PARTITION BY label ORDER BY vec_id) AS rank FROM embeddings)"


def _refs(spark, d) -> DataFrame:
    return table(spark, d, "embeddings").select("vec_id", F.col("label").cast("long").alias("identity"), F.col("embedding").alias("feat"))


@query(f"WITH {_CANDS} SELECT identity, rank::BIGINT AS rank, vec_id FROM c WHERE rank <= 5")
def q_target_topk(spark, d):
    return sc.search_candidates(_refs(spark, d), "identity", 5).select("identity", F.col("rank").cast("long").alias("rank"), "vec_id")


@query(f"WITH {_CANDS} SELECT identity, min(vec_id) FILTER (passes) AS vec_id, min(rank) FILTER (passes)::BIGINT AS calls FROM c GROUP BY 1 HAVING bool_or(passes)")
def q_target_first(spark, d):
    some = sc.search_candidates(_refs(spark, d), "identity", 1 << 30)
    return sc.resolve_target(some, "identity", F.col("feat")[0] > 0).filter("status = 'found'").select("identity", "vec_id", "calls")


@query(f"WITH {_CANDS.replace('embedding[1] > 0', 'embedding[1] > 0.15')} SELECT identity, coalesce(min(vec_id) FILTER (passes), -1) AS vec_id, coalesce(min(rank) FILTER (passes), count(*))::BIGINT AS calls, CASE WHEN bool_or(passes) THEN 'found' ELSE 'none' END AS status FROM c WHERE rank <= 5 GROUP BY 1")
def q_target_missing(spark, d):
    return sc.resolve_target(sc.search_candidates(_refs(spark, d), "identity", 5), "identity", F.col("feat")[0].cast("double") > 0.15).select("identity", F.coalesce("vec_id", F.lit(-1).cast("long")).alias("vec_id"), "calls", "status")


# ---- 2.6 cuts ----------------------------------------------------------------


@query(f"""WITH {FACES}, l AS (SELECT *, pts // 25 AS chunk_id, lag(px) OVER (PARTITION BY pts // 25 ORDER BY pts) AS before FROM faces)
SELECT chunk_id, pts, coalesce({apart('px', 'before')}, 0)::BIGINT AS sum_abs, coalesce({apart('px', 'before')}, 0) > 512 AS is_cut FROM l""")
def q_cuts_chunk(spark, d):
    return sc.detect_cuts(faces(spark, d), scope="chunk", chunk=25).select("chunk_id", "pts", "sum_abs", "is_cut")


@query(f"WITH {CUTS} SELECT pts, sum_abs, is_cut FROM cuts")
def q_cuts_video(spark, d):
    return sc.detect_cuts(faces(spark, d)).select("pts", "sum_abs", "is_cut")


@query(f"WITH {CUTS} SELECT pts // 24 AS chunk_id, count(*) AS n, sum(is_cut::BIGINT)::BIGINT AS cuts, string_agg(pts || ':' || CASE WHEN is_cut THEN 1 ELSE 0 END, ',' ORDER BY pts) AS refs FROM cuts GROUP BY 1")
def q_cut_events(spark, d):
    refs = F.sort_array(F.collect_list(F.struct("pts", "is_cut")))
    listed = sc.detect_cuts(faces(spark, d)).groupBy("chunk_id").agg(F.count("*").alias("n"), F.sum(F.col("is_cut").cast("long")).alias("cuts"), refs.alias("r"))
    return listed.select("chunk_id", "n", "cuts", F.array_join(F.transform("r", lambda x: F.concat(x["pts"].cast("string"), F.lit(":"), x["is_cut"].cast("int").cast("string"))), ",").alias("refs"))


@query(f"WITH {CUTS} SELECT scene_id, min(pts)::BIGINT AS first_pts, max(pts)::BIGINT AS last_pts, count(*) AS n FROM scenes GROUP BY 1")
def q_scenes(spark, d):
    return _scenes(spark, d).groupBy("scene_id").agg(F.min("pts").alias("first_pts"), F.max("pts").alias("last_pts"), F.count("*").alias("n"))


def _scenes(spark, d) -> DataFrame:
    return sc.assign_scenes(sc.detect_cuts(faces(spark, d)))


@query(f"""WITH {EVENTS}, g AS (SELECT *, (lag(ts) OVER (PARTITION BY video_id ORDER BY pts) IS NULL OR ts - lag(ts) OVER (PARTITION BY video_id ORDER BY pts) >= INTERVAL 6 HOUR)::BIGINT AS new FROM ev),
s AS (SELECT *, sum(new) OVER (PARTITION BY video_id ORDER BY pts) AS scene FROM g) SELECT video_id, min(pts)::BIGINT AS first_pts, count(*) AS n FROM s GROUP BY video_id, scene""")
def q_scene_sessions(spark, d):
    events = cl.clip_events(spark, d).withColumn("at", F.col("ts").cast("timestamp"))
    return events.groupBy("video_id", F.session_window("at", "6 hours")).agg(F.min("pts").alias("first_pts"), F.count("*").alias("n")).select("video_id", "first_pts", "n")


@query(f"""WITH {EVENTS}, g AS (SELECT *, (event_type IS DISTINCT FROM lag(event_type) OVER (PARTITION BY video_id ORDER BY pts))::BIGINT AS new FROM ev),
s AS (SELECT *, sum(new) OVER (PARTITION BY video_id ORDER BY pts) AS scene FROM g) SELECT video_id, min(pts)::BIGINT AS first_pts, min(event_type) AS event_type, count(*) AS n FROM s GROUP BY video_id, scene""")
def q_scene_type_runs(spark, d):
    w = Window.partitionBy("video_id").orderBy("pts")
    new = (~F.col("event_type").eqNullSafe(F.lag("event_type").over(w))).cast("long")
    runs = cl.clip_events(spark, d).withColumn("new", new).withColumn("scene", F.sum("new").over(w))
    return runs.groupBy("video_id", "scene").agg(F.min("pts").alias("first_pts"), F.min("event_type").alias("event_type"), F.count("*").alias("n")).drop("scene")


# ---- 2.7 recognition ---------------------------------------------------------


def _placed(spark, d) -> DataFrame:
    scenes = _scenes(spark, d).select("video_id", "pts", "scene_id")
    return sc.in_scene(scenes.join(faces(spark, d).select("video_id", "pts", "px", "feat"), ["video_id", "pts"]))


def _target(spark, d) -> DataFrame:
    some = sc.search_candidates(_refs(spark, d).filter("identity = 3"), "identity", 1 << 30)
    return sc.resolve_target(some, "identity", F.col("feat")[0] > 0)


def _hits(spark, d, n: int) -> DataFrame:
    return sc.scene_hits(sc.recognise(_placed(spark, d), _target(spark, d), n))


def _sampled(n: int) -> str:
    return TARGET + f", sampled AS (SELECT scene_id, pts, k, feat[1] > 0 AS detected, feat[1] > 0 AND {cosine('feat', 'face')} >= 0.25 AS hit FROM placed, target WHERE k % {n} = 0)"


@query(f"WITH {_sampled(10)} SELECT scene_id, pts, detected, hit FROM sampled")
def q_recognise_samples(spark, d):
    return sc.recognise(_placed(spark, d), _target(spark, d), 10).select("scene_id", "pts", "detected", "hit")


@query(f"WITH {_sampled(5)}, h AS (SELECT scene_id, bool_or(hit) AS hit FROM sampled GROUP BY 1) SELECT pts, scene_id, hit FROM placed JOIN h USING (scene_id)")
def q_mark_scenes(spark, d):
    return sc.mark_scenes(_placed(spark, d).drop("px", "feat"), _hits(spark, d, 5)).select("pts", "scene_id", "hit")


@query(f"""WITH {_HIT5} SELECT scene_id, hit, coalesce(hit_pts, -1) AS hit_pts, CASE WHEN hit THEN top ELSE -1 END::BIGINT AS top, CASE WHEN hit THEN "left" ELSE -1 END::BIGINT AS "left",
CASE WHEN hit THEN bottom - top + 1 ELSE -1 END::BIGINT AS height, CASE WHEN hit THEN "right" - "left" + 1 ELSE -1 END::BIGINT AS width FROM boxes""")
def q_scene_boxes(spark, d):
    """The empty box is null in the operator and -1 here."""
    none = F.lit(-1).cast("long")
    return _hits(spark, d, 5).select("scene_id", "hit", F.coalesce("hit_pts", none).alias("hit_pts"), *[F.coalesce(F.col(f"box.{c}").cast("long"), none).alias(c) for c in ("top", "left", "height", "width")])


@query(f"WITH {_sampled(1)} SELECT scene_id, count(*) AS calls, sum(detected::BIGINT)::BIGINT AS second_calls, bool_or(hit) AS hit FROM sampled GROUP BY 1")
def q_recognise_exhaustive(spark, d):
    return _hits(spark, d, 1).select("scene_id", "calls", "second_calls", "hit")


_SWEEP = (1, 5, 10, 25)
_CALLS = TARGET + ", calls AS (" + " UNION ALL ".join(f"SELECT {n}::BIGINT AS every_n, scene_id, pts, feat[1] > 0 AS detected, feat[1] > 0 AND {cosine('feat', 'face')} >= 0.25 AS hit FROM placed, target WHERE k % {n} = 0" for n in _SWEEP) + "), per AS (SELECT every_n, scene_id, count(*) AS calls, sum(detected::BIGINT) AS second_calls, bool_or(hit) AS hit FROM calls GROUP BY 1, 2), sizes AS (SELECT scene_id, count(*) AS frames FROM scenes GROUP BY 1)"


def _sweep(spark, d) -> DataFrame:
    """Scene results for each sampling distance; the frames are scored once."""
    scored = sc.recognise(_placed(spark, d), _target(spark, d), 1)
    swept = scored.select("*", F.explode(F.array(*[F.lit(n).cast("long") for n in _SWEEP])).alias("every_n")).filter(F.pmod("k", "every_n") == 0)
    return swept.groupBy("every_n", "scene_id").agg(F.count("*").alias("calls"), F.sum(F.col("detected").cast("long")).alias("second_calls"), F.max("hit").alias("hit"))


@query(f"WITH {_CALLS} SELECT every_n, sum(calls)::BIGINT AS first_calls, sum(second_calls)::BIGINT AS second_calls, sum(hit::BIGINT)::BIGINT AS scenes_hit FROM per GROUP BY 1")
def q_api_calls(spark, d):
    return _sweep(spark, d).groupBy("every_n").agg(F.sum("calls").alias("first_calls"), F.sum("second_calls").alias("second_calls"), F.sum(F.col("hit").cast("long")).alias("scenes_hit"))


@query(f"WITH {_CALLS}, t AS (SELECT every_n, sum(calls + second_calls)::BIGINT AS calls FROM per GROUP BY 1), o AS (SELECT calls AS all_calls FROM t WHERE every_n = 1) SELECT every_n, calls, all_calls - calls AS saved, (all_calls - calls) * 10000 // all_calls AS saved_bp FROM t, o")
def q_api_savings(spark, d):
    total = _sweep(spark, d).groupBy("every_n").agg(F.sum(F.col("calls") + F.col("second_calls")).alias("calls"))
    every = total.filter("every_n = 1").select(F.col("calls").alias("all_calls"))
    return total.crossJoin(F.broadcast(every)).select("every_n", "calls", (F.col("all_calls") - F.col("calls")).alias("saved"), div((F.col("all_calls") - F.col("calls")) * 10000, F.col("all_calls")).alias("saved_bp"))


_LATENCY = "(1500 + (id * 2654435761) % 2147483648 % 2501 + CASE WHEN quality = 1 THEN 1500 + (id * 2654435761 + 40503) % 2147483648 % 2001 ELSE 0 END)::BIGINT"


@query(f"SELECT quality::BIGINT AS face, {_LATENCY} // 500 AS bin, count(*) AS n FROM (SELECT doc_id AS id, quality FROM labels) GROUP BY 1, 2")
def q_bimodal_hist(spark, d):
    from ..operators.control import stage_latency

    calls = table(spark, d, "labels").select(F.col("doc_id").alias("id"), F.col("quality").cast("long").alias("face"))
    return stage_latency(calls).groupBy("face", div(F.col("latency_ms"), 500).alias("bin")).agg(F.count("*").alias("n"))


@query(f"WITH {_CALLS}, x AS (SELECT p.every_n, p.hit, o.hit AS truth, frames FROM per p JOIN per o ON o.scene_id = p.scene_id AND o.every_n = 1 JOIN sizes s ON s.scene_id = p.scene_id) SELECT every_n, sum((hit AND truth)::BIGINT)::BIGINT AS found, sum(truth::BIGINT)::BIGINT AS scenes, coalesce(sum(frames) FILTER (truth AND NOT hit), 0)::BIGINT AS frames_missed FROM x GROUP BY 1")
def q_sampling_recall(spark, d):
    swept = _sweep(spark, d)
    truth = swept.filter("every_n = 1").select("scene_id", F.col("hit").alias("truth"))
    sizes = _scenes(spark, d).groupBy("scene_id").agg(F.count("*").alias("frames"))
    both = swept.join(truth, "scene_id").join(sizes, "scene_id")
    missed = F.when(F.col("truth") & ~F.col("hit"), F.col("frames")).otherwise(0)
    return both.groupBy("every_n").agg(F.sum((F.col("hit") & F.col("truth")).cast("long")).alias("found"), F.sum(F.col("truth").cast("long")).alias("scenes"), F.sum(missed).alias("frames_missed"))


# ---- 2.8 draw, keep, blend ---------------------------------------------------


def _marked(spark, d) -> DataFrame:
    return sc.mark_scenes(_placed(spark, d), _hits(spark, d, 5))


@query(f"WITH {_DRAWN} SELECT pts, array_to_string(px, ',') AS px FROM drawn")
def q_draw_box(spark, d):
    return _marked(spark, d).select("pts", _text(fr.draw_box(F.col("px"), F.col("box"))).alias("px"))


@query(f"WITH {_DRAWN} SELECT pts, hit AS drawn, CASE WHEN hit THEN list_sum(px)::BIGINT ELSE -1 END AS total FROM drawn")
def q_draw_skip(spark, d):
    """Hit scenes' payload is fetched and drawn; all else stays a reference."""
    refs = sc.mark_scenes(_placed(spark, d).select("video_id", "scene_id", "pts"), _hits(spark, d, 5))
    hit = refs.filter("hit").join(faces(spark, d).select("video_id", "pts", "px"), ["video_id", "pts"])
    drawn = hit.select("pts", F.lit(True).alias("drawn"), grid_sum(fr.draw_box(F.col("px"), F.col("box"))).alias("total"))
    return drawn.unionByName(refs.filter("not hit").select("pts", F.lit(False).alias("drawn"), F.lit(-1).cast("long").alias("total")))


_BOXES1 = TARGET + f""", b AS (SELECT scene_id, pts, feat[1] > 0 AND {cosine('feat', 'face')} >= 0.25 AS hit, (list_position(px, list_max(px)) - 1) // 8 AS cell FROM placed, target),
w AS (SELECT scene_id, pts, last_value(CASE WHEN hit THEN pts END IGNORE NULLS) OVER p AS p0, last_value(CASE WHEN hit THEN cell END IGNORE NULLS) OVER p AS y0,
 first_value(CASE WHEN hit THEN pts END IGNORE NULLS) OVER n AS p1, first_value(CASE WHEN hit THEN cell END IGNORE NULLS) OVER n AS y1 FROM b
 WINDOW p AS (PARTITION BY scene_id ORDER BY pts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), n AS (PARTITION BY scene_id ORDER BY pts ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))"""


@query(f"WITH {_BOXES1} SELECT scene_id, pts, coalesce(CASE WHEN p0 IS NULL THEN y1 WHEN p1 IS NULL OR p1 = p0 THEN y0 ELSE (y0 * (p1 - pts) + y1 * (pts - p0)) // (p1 - p0) END, -1)::BIGINT AS row FROM w")
def q_draw_interpolated(spark, d):
    """The box's row between detections: linear in time, held at the ends."""
    scored = sc.recognise(_placed(spark, d), _target(spark, d), 1)
    at = F.when(F.col("hit"), F.call_function("div", F.array_position("px", F.array_max("px")).cast("long") - 1, F.lit(8)))
    back = Window.partitionBy("scene_id").orderBy("pts").rowsBetween(Window.unboundedPreceding, 0)
    ahead = Window.partitionBy("scene_id").orderBy("pts").rowsBetween(0, Window.unboundedFollowing)
    seen = F.when(F.col("hit"), F.col("pts"))
    w = scored.select("scene_id", "pts", F.last(seen, True).over(back).alias("p0"), F.last(at, True).over(back).alias("y0"), F.first(seen, True).over(ahead).alias("p1"), F.first(at, True).over(ahead).alias("y1"))
    between = div(F.col("y0") * (F.col("p1") - F.col("pts")) + F.col("y1") * (F.col("pts") - F.col("p0")), F.when(F.col("p1") > F.col("p0"), F.col("p1") - F.col("p0")))
    return w.select("scene_id", "pts", F.when(F.col("p0").isNull(), F.col("y1")).otherwise(F.coalesce(between, "y0")).alias("row")).fillna(-1, ["row"])


@query(f"WITH {CUTS}, m AS (SELECT scene_id, pts, row_number() OVER (PARTITION BY scene_id ORDER BY pts) - 1 AS k FROM scenes) SELECT min(pts)::BIGINT AS first_pts, count(*) AS n, max(pts)::BIGINT * 40 AS ready_ms FROM m GROUP BY scene_id, k // 8")
def q_deliver_split(spark, d):
    events = sc.detect_cuts(faces(spark, d)).select("video_id", "pts", "is_cut", (F.col("pts") * 40).alias("ready_ms"))
    return dl.split_at_markers(events, F.col("is_cut"), 8).select("first_pts", "n", "ready_ms")


def _parted(hit: bool) -> str:
    return f"WITH {_sampled(5)}, h AS (SELECT scene_id FROM sampled GROUP BY 1 HAVING bool_or(hit)) SELECT row_number() OVER (ORDER BY pts) - 1 AS pts, pts AS old_pts, scene_id FROM placed WHERE scene_id {'' if hit else 'NOT '}IN (SELECT scene_id FROM h)"


def _renumbered(frames: DataFrame) -> DataFrame:
    w = Window.partitionBy("video_id").orderBy("pts")
    return frames.select((F.row_number().over(w) - 1).cast("long").alias("new"), F.col("pts").alias("old_pts"), "scene_id").withColumnRenamed("new", "pts")


@query(_parted(True))
def q_keep_scenes(spark, d):
    hits = _hits(spark, d, 5).filter("hit").select("video_id", "scene_id")
    return _renumbered(_placed(spark, d).drop("px", "feat").join(hits, ["video_id", "scene_id"], "left_semi"))


@query(_parted(False))
def q_drop_scenes(spark, d):
    hits = _hits(spark, d, 5).filter("hit").select("video_id", "scene_id")
    return _renumbered(_placed(spark, d).drop("px", "feat").join(hits, ["video_id", "scene_id"], "left_anti"))


def _both_sides(spark, d, how: str = "inner") -> DataFrame:
    a, b = _side(spark, d, 0).select("pts", F.col("px").alias("a")), _side(spark, d, 1).select("pts", F.col("px").alias("b"))
    return a.join(b, "pts", how)


@query(f"WITH {_MIX} SELECT pts, array_to_string(px, ',') AS px FROM mixed")
def q_blend(spark, d):
    return _both_sides(spark, d).select("pts", _text(fr.blend(F.col("a"), F.col("b"), 50)).alias("px"))


@query(f"WITH {_SIDES} SELECT pts, array_to_string(list_transform(range(1, 65), lambda i: CASE WHEN abs(a.px[i] - 12) <= 2 THEN b.px[i] ELSE a.px[i] END), ',') AS px FROM a JOIN b USING (pts)")
def q_chroma_key(spark, d):
    return _both_sides(spark, d).select("pts", _text(fr.chroma_key(F.col("a"), F.col("b"), 12, 2)).alias("px"))


@query(f"WITH {_SIDES} SELECT pts, CASE WHEN a.px IS NULL THEN list_sum(b.px) WHEN b.px IS NULL THEN list_sum(a.px) ELSE list_sum(list_transform(range(1, 65), lambda i: (a.px[i] * 50 + b.px[i] * 50) // 100)) END::BIGINT AS total FROM a FULL JOIN b USING (pts)")
def q_blend_outer(spark, d):
    return _both_sides(spark, d, "full").select("pts", grid_sum(F.coalesce(fr.blend(F.col("a"), F.col("b"), 50), "a", "b")).alias("total"))


# ---- 2.9 delivery ------------------------------------------------------------


@query(f"WITH {_READY} SELECT video_id, pts AS delivery, ready_ms FROM rd")
def q_deliver_one(spark, d):
    return dl.one_to_one(_events(spark, d))


_TALK = TURNS + ", u AS (SELECT video_id, pts, length(text) AS ms FROM turns WHERE role = 'user'), s AS (SELECT video_id, pts, length(text) AS ms FROM turns WHERE role = 'assistant')"


def _talk(spark, d) -> tuple[DataFrame, DataFrame]:
    t = cl.clip_turns(spark, d).select("video_id", "pts", "role", F.char_length("text").cast("long").alias("ready_ms"))
    return t.filter("role = 'user'").drop("role"), t.filter("role = 'assistant'").drop("role")


@query(f"WITH {_TALK} SELECT video_id, pts, greatest(u.ms, s.ms)::BIGINT AS ready_ms FROM u JOIN s USING (video_id, pts)")
def q_deliver_pair(spark, d):
    return dl.pair(*_talk(spark, d), ["video_id"]).select("video_id", "pts", "ready_ms")


@query(f"""WITH {_TALK}, us AS (SELECT video_id, pts // 2 AS set_id, max(ms) AS ms FROM u GROUP BY 1, 2 HAVING count(DISTINCT pts) = 2), ss AS (SELECT video_id, pts // 2 AS set_id, max(ms) AS ms FROM s GROUP BY 1, 2 HAVING count(DISTINCT pts) = 2)
SELECT video_id, set_id, greatest(us.ms, ss.ms)::BIGINT AS ready_ms FROM us JOIN ss USING (video_id, set_id)""")
def q_deliver_pair_sets(spark, d):
    return dl.pair_sets(*_talk(spark, d), ["video_id"], 2).select("video_id", "set_id", "ready_ms")


@query(f"WITH {CUTS} SELECT scene_id, min(pts)::BIGINT AS first_pts, count(*) AS n, max(pts)::BIGINT * 40 AS ready_ms FROM scenes GROUP BY 1")
def q_deliver_scene(spark, d):
    return dl.by_scene(_scenes(spark, d).withColumn("ready_ms", F.col("pts") * 40)).drop("video_id")


@query(f"WITH {_READY} SELECT video_id, pts AS delivery, greatest(ready_ms, coalesce(lag(ready_ms, 2) OVER (PARTITION BY video_id ORDER BY pts), ready_ms)) AS ready_ms FROM rd")
def q_deliver_custom(spark, d):
    return dl.deliver("every_other", _events(spark, d))


@query(f"WITH {_READY}, u AS (SELECT video_id, pts // 24 AS unit, max(ready_ms)::BIGINT AS eager_ms FROM rd GROUP BY 1, 2) SELECT video_id, unit, eager_ms, (SELECT max(ready_ms) FROM rd)::BIGINT AS barrier_ms FROM u")
def q_barrier_vs_eager(spark, d):
    events = _events(spark, d)
    eager = events.groupBy("edge", "video_id", div(F.col("pts"), 24).alias("unit")).agg(F.max("ready_ms").alias("eager_ms"))
    return eager.join(F.broadcast(dl.barrier_time(events)), "edge").drop("edge")
