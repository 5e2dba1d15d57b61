"""Handmade cases, properties and the behaviour that the methods are meant to show."""

import json

import pytest
from pyspark.sql import functions as F

from reelgraph import queries as q
from reelgraph.operators import control as ct
from reelgraph.operators import delivery as dl
from reelgraph.operators import frames as fr
from reelgraph.operators import scenes as sc
from reelgraph.plans import spec as sp
from reelgraph.plans import stages as st
from reelgraph.sources import clips as cl


def clip(spark, grids, video=0):
    return spark.createDataFrame([(video, p, g) for p, g in grids], "video_id long, pts long, px array<bigint>")


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def test_spec_problems():
    bad = sp.PipelineSpec((), ()).stage("a", "decode").stage("a", "decode").stage("b", "encode").connect("input:chunks_0", "a:frames_0").connect("b:frames_0", "b:frames_1").connect("a:frames_0", "c:frames_0")
    found = {what for _, what in bad.problems()}
    assert {"duplicate stage", "type chunks meets frames", "unknown stage c", "in a cycle"} <= found
    assert ("input", "unbound input") in sp.PipelineSpec.from_json(st.FILTER).problems({"other"})
    assert sp.PipelineSpec.from_json(st.FILTER).problems({"input"}) == []
    with pytest.raises(ValueError):
        sp.run(bad, {})


def test_programs_name_what_exists():
    one = sp.PipelineSpec((), ()).stage("a", "no_such_kind", "no_such_delivery").connect("input:frames_0", "a:frames_0", speed="1").connect("a:frames_0", "output:frames_0")
    assert {"unknown kind no_such_kind", "unknown delivery no_such_delivery", "unknown parameter speed"} <= {what for _, what in one.problems({"input"})}
    assert ("output", "unbound output") in sp.PipelineSpec.from_json(st.FILTER).problems({"input"}, set())
    with pytest.raises(ValueError, match="no_such_delivery"):
        sp.run(one, {"input": None})


def test_programs_enforce_their_delivery(spark):
    """A stage gets what its delivery function hands over, whatever the stage does."""

    @dl.between("odd_only")
    def odd(inputs, params):
        return [inputs[0].filter(F.pmod("pts", F.lit(2)) == 1), *inputs[1:]]

    frames = clip(spark, [(p, [p, p]) for p in range(7)])
    program = sp.PipelineSpec((), ()).stage("f", "filter", "odd_only", by="adjust", offset="1").connect("input:frames_0", "f:frames_0", materialize="true").connect("f:frames_0", "output:frames_0")
    assert rows(sp.run(program, {"input": frames})["output"], "pts", "px") == [(1, [2, 2]), (3, [4, 4]), (5, [6, 6])]
    whole = sp.PipelineSpec((), ()).stage("e", "encode", "run_of", n="3", whole="true").connect("input:frames_0", "e:frames_0").connect("e:chunks_0", "output:chunks_0")
    assert rows(sp.run(whole, {"input": frames})["output"], "chunk_id", "n") == [(0, 3), (1, 3)]
    scenes = sp.PipelineSpec((), ()).stage("e", "encode", "by_scene").connect("input:frames_0", "e:frames_0").connect("e:chunks_0", "output:chunks_0")
    with pytest.raises(ValueError, match="scene_id"):
        sp.run(scenes, {"input": frames})
    mix = sp.PipelineSpec((), ()).stage("m", "chroma_key", "pair", key="3", tolerance="0").connect("input_a:frames_0", "m:frames_0").connect("input_b:frames_0", "m:frames_1").connect("m:frames_0", "output:frames_0")
    assert rows(sp.run(mix, {"input_a": frames, "input_b": clip(spark, [(3, [9, 8]), (4, [0, 0])])})["output"], "pts", "px") == [(3, [9, 8]), (4, [4, 4])]
    outer = sp.PipelineSpec((), ()).stage("m", "blend", "pair_outer").connect("input_a:frames_0", "m:frames_0").connect("input_b:frames_0", "m:frames_1").connect("m:frames_0", "output:frames_0")
    assert len(rows(sp.run(outer, {"input_a": frames, "input_b": clip(spark, [(9, [9, 8])])})["output"], "pts")) == 8


def test_every_filter_is_a_stage(spark):
    frames = clip(spark, [(p, list(range(p, p + 64))) for p in range(4)])
    mask = ",".join(["100"] + ["0"] * 63)
    for name, params, n, size in (("remap", {}, 4, 64), ("watermark", {"mask": mask}, 4, 64), ("downscale", {}, 4, 16), ("downscale", {"how": "nearest"}, 4, 16), ("retime", {}, 2, 64), ("transcode", {"n": "2", "most_bits": "900"}, 4, 64)):
        program = sp.PipelineSpec((), ()).stage("f", "filter", by=name, **params).connect("input:frames_0", "f:frames_0").connect("f:frames_0", "output:frames_0")
        found = sp.run(program, {"input": frames})["output"].collect()
        assert (len(found), {len(r.px) for r in found}) == (n, {size}), name
    coarse = fr.transcoded(frames, 2, 900)
    limit = fr.transcode(frames, 2, 900)
    assert rows(fr.frame_bits(coarse, 2).groupBy("video_id", "chunk_id").agg(F.sum("bits").alias("bits")), "chunk_id", "bits") == rows(limit, "chunk_id", "bits")


def test_one_output_and_several_stores(spark):
    from reelgraph.operators.store import get, put

    frames = clip(spark, [(p, [p * 3, 200 - p]) for p in range(8)])
    one = sorted(fr.single_output(fr.encode_segments(frames, 3)).collect(), key=lambda r: r.chunk_id)
    assert [r.frame_offset for r in one] == [0, 3, 6] and [r.keyframe for r in one] == [True, False, False]
    at, out = [0, 0], []
    for d in (x for r in one for x in r.blob):
        at = [a + b for a, b in zip(at, d, strict=True)]
        out.append(at)
    assert out == [[p * 3, 200 - p] for p in range(8)]
    both = [put(cl.chunked(x, 3), 3) for x in (frames, clip(spark, [(0, [7]), (1, [8])]))]
    assert get(both[0].unionByName(both[1])).count() == 10 and get(both[0].limit(0)).count() == 0


def test_codec_edges(spark):
    frames = clip(spark, [(0, [5, 5]), (1, [9, 0]), (2, [9, 0]), (3, [255, 1]), (5, [0, 0])])
    coded = fr.encode_segments(frames, 3)
    assert rows(fr.decode_segments(coded), "pts", "px") == rows(frames, "pts", "px")
    assert rows(fr.decode_range(coded, 1, 3, 3), "pts") == [(1,), (2,), (3,)]
    assert rows(fr.checked_decode(coded, 3), "chunk_id", "status") == [(0, "ok"), (1, "gap")]
    assert fr.encode_segments(frames.limit(0), 3).count() == 0


def test_cut_on_a_chunk_edge_needs_the_halo(spark):
    frames = clip(spark, [(p, [0 if p < 4 else 100] * 4) for p in range(9)])
    by = {s: rows(sc.detect_cuts(frames, scope=s, chunk=4).filter("is_cut"), "pts") for s in ("chunk", "video")}
    assert by == {"chunk": [], "video": [(4,)]}
    scenes = sc.assign_scenes(sc.detect_cuts(frames, chunk=2))
    assert rows(scenes.groupBy("scene_id").count(), "scene_id", "count") == [(0, 4), (1, 5)]


def test_runs_with_gaps_and_repeats(spark):
    events = spark.createDataFrame([(0, p, 10 * p) for p in (0, 1, 2, 2, 4, 5, 6, 7)], "video_id long, pts long, ready_ms long")
    assert rows(dl.run_of(events, 2), "first_pts", "n") == [(0, 2), (2, 1), (4, 2), (6, 2)]
    assert rows(dl.run_of(events, 2, flush=False), "first_pts") == [(0,), (4,), (6,)]
    parts = dl.split_at_markers(events.dropDuplicates(), F.col("pts") == 4, 3)
    assert rows(parts, "first_pts", "n") == [(0, 3), (4, 3), (7, 1)]


def test_pairs_of_unequal_length(spark):
    a = spark.createDataFrame([(p, p) for p in range(5)], "pts long, ready_ms long")
    b = spark.createDataFrame([(p, 9 - p) for p in range(3)], "pts long, ready_ms long")
    assert rows(dl.pair(a, b, []), "pts", "ready_ms") == [(0, 9), (1, 8), (2, 7)]
    assert rows(dl.pair_sets(a, b, [], 2), "set_id") == [(0,)]


def test_eager_is_never_later_than_the_barrier(spark, sf):
    assert q.QUERIES["q_barrier_vs_eager"](spark, sf).filter("eager_ms > barrier_ms").count() == 0


def test_list_schedule_bound(spark, sf):
    tasks = ct.ordered(cl.job_tasks(spark, sf), "job_id", ["task_id"])
    done = ct.list_schedule(tasks, "job_id", 4).groupBy("job_id").agg(F.max("finish_ms").alias("end"), F.sum(F.col("finish_ms") - F.col("start_ms")).alias("work"), F.max(F.col("finish_ms") - F.col("start_ms")).alias("longest"))
    assert done.filter("end < longest or end < work / 4 or end > work / 4 + 0.75 * longest").count() == 0


def test_tasks_wait_for_what_they_need(spark):
    tasks = spark.createDataFrame([(0, k, k, w, a, r) for k, (w, a, r) in enumerate([(10, -1, 0), (5, 0, 0), (7, -1, 30), (1, 2, 0)])], "job long, task_id long, i long, work_ms long, after_i long, arrive_ms long")
    assert rows(ct.list_schedule(tasks, "job", 2), "task_id", "worker", "start_ms", "finish_ms") == [(0, 0, 0, 10), (1, 1, 10, 15), (2, 0, 30, 37), (3, 1, 37, 38)]
    assert ct.list_schedule(tasks.limit(0), "job", 2).count() == 0


def test_policies(spark, sf):
    """No task starts before the one it waits for has ended; the first-frame policy
    has its first frame earlier, the other one ends earlier over all jobs."""
    chunks = cl.job_tasks(spark, sf).withColumnRenamed("task_id", "chunk_id")
    tasks = ct.stage_tasks(chunks, "job_id", {"decode": 40, "filter": 100, "encode": 60})
    for policy in ("overall", "first_frame"):
        done = ct.policy_schedule(tasks, "job_id", 4, policy)
        ended = done.select("job_id", F.col("task_id").alias("after"), F.col("finish_ms").alias("ready"))
        assert done.join(tasks.select("job_id", "task_id", "after"), ["job_id", "task_id"]).join(ended, ["job_id", "after"]).filter("start_ms < ready").count() == 0
    both = q.QUERIES["q_policy_overall"](spark, sf).join(q.QUERIES["q_policy_first_frame"](spark, sf).toDF("job_id", "c", "f"), "job_id")
    assert both.filter("f > first_frame_ms").count() == 0 and both.filter("f < first_frame_ms").count() > 0


def test_workers_follow_the_work(spark):
    work = [1000] * 20 + [5000] * 40 + [1000] * 40
    waves = spark.createDataFrame([(0, i, w) for i, w in enumerate(work)], "video_id long, i long, work_ms long")
    found = sorted(ct.adaptive_pace(waves, 1000).collect(), key=lambda r: r.wave)
    assert sum(r.workers for r in found) == 100 and [r.first for r in found] == [sum(x.workers for x in found[:k]) for k in range(len(found))]
    assert {r.workers for r in found} == {1, 5}
    assert all(a.end_ms <= b.start_ms for a, b in zip(found, found[1:]))
    even = ct.adaptive_pace(waves.filter("i < 20"), 1000).agg(F.max("workers"), F.max("late_ms")).first()
    assert tuple(even) == (1, 0)


def test_pacing_without_sleep_is_the_wave_schedule(spark):
    waves = spark.createDataFrame([(0, w, 10 + w, 10) for w in range(4)], "video_id long, wave long, longest long, first_work long")
    assert rows(ct.pace(waves, 2, 100, 0), "start_ms") == [(0,), (10,), (21,), (33,)]
    assert all(s > 0 for (s,) in rows(ct.pace(waves, 2, 100, 90), "sleep_ms"))


def test_helper_takes_the_stragglers_half(spark):
    tasks = spark.createDataFrame([(0, 0, 100, 30000, 10), (0, 1, 80, 0, 10), (0, 2, 50, 0, 10)], "video_id long, chunk_id long, d long, x long, w long")
    assert rows(ct.mitigate(tasks, "pair"), "chunk_id", "finish_ms", "billed_ms") == [(0, 190, 180), (1, 90, 200), (2, 60, 60)]
    late = rows(ct.delivery_times(ct.mitigate(tasks, "none")), "chunk_id", "delivered_ms")
    assert late == [(0, 30110), (1, 30110), (2, 30110)]
    with pytest.raises(ValueError):
        ct.mitigate(tasks, "prayer")


def test_strategies_rank_as_reported(spark, sf):
    billed = {(r.strategy, r.straggler): r.billed_ms for r in q.QUERIES["q_straggler_table"](spark, sf).collect()}
    assert billed["clone", "no"] > billed["pair", "no"] >= billed["none", "no"]
    first = cl.event_chunks(spark, sf)
    none, pair = (ct.mitigate(ct.injected(first), s).select("video_id", "chunk_id", F.col("finish_ms").alias(s)) for s in ("none", "pair"))
    assert none.join(pair, ["video_id", "chunk_id"]).filter("pair > none").count() == 0


def test_burst_is_flat_for_uniform_work_only(spark, sf):
    done = q.QUERIES["q_run_summary"](spark, sf).collect()
    span = {p: [r.mean_ms for r in done if r.profile == p] for p in ("uniform", "skewed")}
    assert max(span["uniform"]) <= 1.12 * min(span["uniform"])
    assert max(span["skewed"]) > 0


def test_deadline_and_platforms(spark, sf):
    plans = {r.plan: r for r in q.QUERIES["q_streaming_deadline"](spark, sf).collect()}
    assert plans["all"].worst_ms >= plans["few"].worst_ms
    runs = {(r.platform, r.length): r.completion_ms for r in q.QUERIES["q_platforms"](spark, sf).collect()}
    longest = max(n for _, n in runs)
    assert runs["workers_warm", longest] < runs["server", longest]
    assert runs["cluster", longest] - runs["cluster_ready", longest] == 120_000


def test_latency_has_two_modes(spark, sf):
    hist = q.QUERIES["q_bimodal_hist"](spark, sf).collect()
    assert max(r.bin for r in hist if r.face == 0) <= 8 and min(r.bin for r in hist if r.face == 1) >= 6


def test_sampling_is_nested_along_divisors(spark, sf):
    hit = {r.every_n: r.scenes_hit for r in q.QUERIES["q_api_calls"](spark, sf).collect()}
    assert hit[25] <= hit[5] <= hit[1] and hit[10] <= hit[5]


def test_sharing_costs_under_a_quarter_if_keyframes_are_large(spark):
    still = clip(spark, [(p, [200] * 64) for p in range(4)])
    one, two = (fr.frame_bits(still, n).agg(F.sum("bits")).first()[0] for n in (2, 4))
    key, rest = 512, 64
    assert (one, two) == (2 * (key + rest), key + 3 * rest)
    assert key > 3 * rest and 4 * (2 * two - one) < one


def test_plans(spark, sf):
    def plan(df):
        return df._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))

    pruned = plan(q.QUERIES["q_scan_pruned"](spark, sf))
    assert "PushedFilters: [IsNotNull(l_shipdate)" in pruned and "ReadSchema: struct<l_quantity:double,l_shipdate:timestamp_ntz>" in pruned
    gray = plan(q.QUERIES["q_filter_grayscale"](spark, sf))
    assert gray.count("Exchange") <= 4 and "l_extendedprice" not in gray


def test_spec_from_json_roundtrip():
    spec = sp.PipelineSpec.from_json(st.BLEND)
    assert spec.levels() == {"left": 1, "right": 1, "mix": 2, "write": 3}
    assert json.loads(st.BLEND)["stages"][2]["delivery"] == "pair"


def test_the_hash_holds_for_any_id(spark):
    from reelgraph.functions.pixels import jitter

    ids = [0, 34_734 * 100_000, 94_999 * 100_000 + 7, 2**62, 2**63 - 1, -5]
    got = spark.createDataFrame([(k, i) for k, i in enumerate(ids)], "k long, i long").select("k", jitter(F.lit(2), F.col("i")).alias("h"))
    assert rows(got, "k", "h") == [(k, (i * 2654435761 + 2 * 40503) % 2**31) for k, i in enumerate(ids)]


@pytest.mark.parametrize("name", ["q_straggler_clone", "q_straggler_ratio", "q_straggler_table", "q_delivery_times"])
def test_stragglers_of_users_with_large_ids(spark, sf, tmp_path, name):
    from oracle import same

    events = spark.read.parquet(f"{sf}/events.parquet")
    events.withColumn("user_id", F.col("user_id") + 1_180_000).coalesce(1).write.parquet(f"{tmp_path}/events.parquet")
    same(q.QUERIES[name](spark, str(tmp_path)), q.ORACLE_SQL[name].replace("* 2654435761", "* 2654435761::HUGEINT").replace("AS t FROM", "::BIGINT AS t FROM"), str(tmp_path))


@pytest.mark.parametrize("name", ["q_policy_overall", "q_policy_first_frame"])
def test_no_table_of_all_tasks_is_broadcast(spark, sf, name):
    plan = q.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "BroadcastExchange" not in plan


@pytest.mark.parametrize("name", ["q_spec_edges", "q_spec_endpoints", "q_spec_levels", "q_spec_params", "q_spec_violations"])
def test_programs_are_read_from_a_table(spark, sf, name):
    df = q.QUERIES[name](spark, sf)
    assert [f.rsplit("/", 1)[1] for f in df.inputFiles()] == ["lineitem.parquet"]
    of = df.select("job_id").distinct().count()
    jobs = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey").distinct().count()
    assert 0 < of <= jobs if name in ("q_spec_params", "q_spec_violations") else of == jobs
