"""Schedules, limits, stragglers, baselines and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.pixels import div, jitter
from ..operators import control as ct
from ..operators import frames as fr
from ..operators import scenes as sc
from ..runtime import prepare, table
from ..sources import clips as cl
from .media import _hits, _placed, _sampled, faces, query
from .sql import EVENT_CHUNKS, EVENTS, FACES, LONG, LONG_CHUNKS, TASKS, bits

CHUNK_MS, PACED, HOUR = 1000, 40, 3600


def _long(spark, d, n: int = 25, most: int | None = None) -> DataFrame:
    chunks = cl.long_chunks(prepare(spark), d, n).withColumn("i", F.col("chunk_id")).withColumn("video_id", F.lit(0).cast("long"))
    return chunks.filter(F.col("i") < most) if most else chunks


def _events(spark, d) -> DataFrame:
    return cl.event_chunks(spark, d)


# ---- 2.10 --------------------------------------------------------------------

_COST = LONG_CHUNKS + ", cost AS (SELECT chunk_id, bytes // 800 AS decode, frames * 116 AS filter, bytes // 800 AS encode, bytes // 503 AS io, 698 AS wait FROM lc)"


@query(f"""WITH {_COST}, t AS (SELECT chunk_id, 0 AS level, 'decode' AS stage, decode AS work_ms FROM cost UNION ALL SELECT chunk_id, 1, 'filter', filter FROM cost UNION ALL SELECT chunk_id, 2, 'encode', encode FROM cost)
SELECT (chunk_id * 3 + level)::BIGINT AS task_id, chunk_id, stage, work_ms::BIGINT AS work_ms, CASE WHEN level > 0 THEN chunk_id * 3 + level - 1 ELSE -1 END::BIGINT AS after FROM t""")
def q_task_table(spark, d):
    return ct.expand_tasks(_long(spark, d), ["decode", "filter", "encode"])


@query(f"WITH {EVENTS} SELECT before, after, count(*) AS n FROM (SELECT coalesce(lag(event_type) OVER (PARTITION BY video_id ORDER BY pts), 'start') AS before, event_type AS after FROM ev) GROUP BY 1, 2")
def q_state_transitions(spark, d):
    return ct.transitions(cl.clip_events(spark, d), "video_id", "event_type", "pts")


@query(f"WITH {LONG_CHUNKS} SELECT chunk_id, chunk_id % 20 AS worker, (sum(work_ms) OVER w - work_ms)::BIGINT AS start_ms, (sum(work_ms) OVER w)::BIGINT AS finish_ms FROM lc WINDOW w AS (PARTITION BY chunk_id % 20 ORDER BY chunk_id)")
def q_prebound_schedule(spark, d):
    return ct.prebound_schedule(_long(spark, d), 20).select("chunk_id", "worker", "start_ms", "finish_ms")


@query(f"""WITH {EVENTS}, b AS (SELECT *, (event_type = 'error')::BIGINT AS bad FROM ev), i AS (SELECT *, sum(1 - bad) OVER (PARTITION BY video_id ORDER BY pts) AS island FROM b)
SELECT video_id, min(pts)::BIGINT AS first, count(*) AS errors, count(*) - count(*) // 3 AS resends, count(*) // 3 AS respawns FROM i WHERE bad = 1 GROUP BY video_id, island""")
def q_retry_plan(spark, d):
    return ct.retries(cl.clip_events(spark, d), "video_id", "pts", F.col("event_type") == "error")


@query(f"""WITH {EVENTS}, g AS (SELECT video_id, coalesce(epoch_us(ts) // 1000 - lag(epoch_us(ts) // 1000) OVER (PARTITION BY video_id ORDER BY ts, event_id) > 10800000, true) AS cold FROM ev)
SELECT video_id, sum(cold::BIGINT)::BIGINT AS cold, sum((NOT cold)::BIGINT)::BIGINT AS warm, sum(CASE WHEN cold THEN 6000 ELSE 600 END)::BIGINT AS launch_us FROM g GROUP BY 1""")
def q_cold_warm(spark, d):
    calls = ct.launches(cl.clip_events(spark, d).withColumn("at_ms", cl.millis(F.col("ts"))), "video_id", 10_800_000)
    return calls.groupBy("video_id").agg(F.sum(F.col("cold").cast("long")).alias("cold"), F.sum((~F.col("cold")).cast("long")).alias("warm"), F.sum(F.when(F.col("cold"), ct.COLD_US).otherwise(ct.WARM_US)).alias("launch_us"))


def _greedy(source: str, key: str, workers: int = 4) -> str:
    """List scheduling as a recursion over each group's tasks."""
    zero = "[" + ", ".join(["0::BIGINT"] * workers) + "]"
    return f"""step AS (SELECT {key}, -1::BIGINT AS i, {zero} AS free, 0::BIGINT AS task_id, 0::BIGINT AS worker, 0::BIGINT AS start_ms, 0::BIGINT AS finish_ms FROM (SELECT DISTINCT {key} FROM {source})
UNION ALL SELECT s.{key}, t.i, list_transform(range(1, {workers + 1}), lambda j: CASE WHEN j = list_position(s.free, list_min(s.free)) THEN list_min(s.free) + t.work_ms ELSE s.free[j] END),
 t.task_id, list_position(s.free, list_min(s.free)) - 1, list_min(s.free), list_min(s.free) + t.work_ms FROM step s JOIN {source} t ON t.{key} = s.{key} AND t.i = s.i + 1),
listed AS (SELECT * FROM step WHERE i >= 0)"""


@query(f"WITH RECURSIVE {TASKS}, o AS (SELECT *, task_id AS i FROM tasks), {_greedy('o', 'job_id')} SELECT job_id, task_id, worker, start_ms, finish_ms FROM listed")
def q_list_schedule(spark, d):
    return ct.list_schedule(ct.ordered(cl.job_tasks(prepare(spark), d), "job_id", ["task_id"]), "job_id", 4)


#: Percent of a chunk's work that each stage of the policies' program takes.
SHARES = {"decode": 40, "filter": 100, "encode": 60}
_JOB = TASKS + ", jt AS (SELECT job_id, task_id * 3 + level AS task_id, task_id AS chunk_id, level, work_ms * share // 100 AS work_ms FROM tasks, (VALUES (0, 40), (1, 100), (2, 60)) AS s(level, share))"


def _policy(order: str, workers: int = 4) -> str:
    zero = "[" + ", ".join(["0::BIGINT"] * workers) + "]"
    return f"""WITH RECURSIVE {_JOB}, p AS (SELECT *, row_number() OVER (PARTITION BY job_id ORDER BY {order}) - 1 AS i FROM jt),
o AS (SELECT p.*, coalesce(q.i, -1) AS after_i FROM p LEFT JOIN p q ON q.job_id = p.job_id AND q.task_id = p.task_id - 1 AND p.level > 0),
step AS (SELECT job_id, -1::BIGINT AS i, {zero} AS free, []::BIGINT[] AS ended, 0::BIGINT AS task_id, 0::BIGINT AS finish_ms FROM (SELECT DISTINCT job_id FROM o)
UNION ALL SELECT s.job_id, t.i, list_transform(range(1, {workers + 1}), lambda j: CASE WHEN j = list_position(s.free, list_min(s.free)) THEN t.work_ms + greatest(list_min(s.free), CASE WHEN t.after_i >= 0 THEN s.ended[t.after_i + 1] ELSE 0 END) ELSE s.free[j] END),
 list_append(s.ended, t.work_ms + greatest(list_min(s.free), CASE WHEN t.after_i >= 0 THEN s.ended[t.after_i + 1] ELSE 0 END)), t.task_id,
 t.work_ms + greatest(list_min(s.free), CASE WHEN t.after_i >= 0 THEN s.ended[t.after_i + 1] ELSE 0 END) FROM step s JOIN o t ON t.job_id = s.job_id AND t.i = s.i + 1)
SELECT job_id, max(finish_ms)::BIGINT AS completion_ms, max(finish_ms) FILTER (task_id < 3)::BIGINT AS first_frame_ms FROM step WHERE i >= 0 GROUP BY 1"""


def _by_policy(spark, d, policy: str) -> DataFrame:
    chunks = cl.job_tasks(prepare(spark), d).withColumnRenamed("task_id", "chunk_id")
    done = ct.policy_schedule(ct.stage_tasks(chunks, "job_id", SHARES), "job_id", 4, policy)
    return done.groupBy("job_id").agg(F.max("finish_ms").alias("completion_ms"), F.max(F.when(F.col("task_id") < 3, F.col("finish_ms"))).alias("first_frame_ms"))


@query(_policy("level, work_ms DESC, task_id"))
def q_policy_overall(spark, d):
    return _by_policy(spark, d, "overall")


@query(_policy("chunk_id, level, task_id"))
def q_policy_first_frame(spark, d):
    return _by_policy(spark, d, "first_frame")


def _waves(source: str, workers: str | int, by: str = "", name: str = "ws") -> str:
    b = f"{by}, " if by else ""
    part = f"PARTITION BY {by}" if by else ""
    join = f"({b}wave)"
    return f"""{name}_w AS (SELECT *, i // {workers} AS wave FROM {source}), {name}_l AS (SELECT {b}wave, max(work_ms) AS longest FROM {name}_w GROUP BY ALL),
{name}_s AS (SELECT {b}wave, longest, (sum(longest) OVER ({part} ORDER BY wave) - longest)::BIGINT AS start_ms FROM {name}_l),
{name} AS (SELECT *, start_ms + work_ms AS finish_ms FROM {name}_w JOIN {name}_s USING {join})"""


_LCI = LONG_CHUNKS + ", lci AS (SELECT *, chunk_id AS i FROM lc)"


@query(f"WITH {_LCI}, {_waves('lci', 20)} SELECT chunk_id, wave::BIGINT AS wave, start_ms, finish_ms FROM ws")
def q_wave_schedule(spark, d):
    return ct.wave_schedule(_long(spark, d), 20).select("chunk_id", "wave", "start_ms", "finish_ms")


@query(f"""WITH {EVENTS}, a AS (SELECT video_id, event_id, epoch_us(ts) // 1000 AS arrive_ms, row_number() OVER (PARTITION BY video_id ORDER BY ts, event_id) - 1 AS j FROM ev)
SELECT video_id, event_id, j * 3600000 + max(arrive_ms - j * 3600000) OVER (PARTITION BY video_id ORDER BY j) AS admit_ms FROM a""")
def q_spawn_rate(spark, d):
    arrivals = cl.clip_events(spark, d).select("video_id", "event_id", "ts", cl.millis(F.col("ts")).alias("arrive_ms"))
    return ct.admitted(arrivals, "video_id", ["ts", "event_id"], 3_600_000).select("video_id", "event_id", "admit_ms")


@query(f"""WITH {FACES}, a AS (SELECT pts, pts * 40 AS arrive_ms, pts AS j FROM faces WHERE true), t AS (SELECT pts, arrive_ms, j * 100 + max(arrive_ms - j * 100) OVER (ORDER BY j) AS admit_ms FROM a)
SELECT pts, admit_ms, admit_ms - arrive_ms AS wait_ms FROM t""")
def q_api_throttle(spark, d):
    calls = faces(spark, d).select("video_id", "pts", (F.col("pts") * 40).alias("arrive_ms"))
    return ct.admitted(calls, "video_id", ["pts"], 100).select("pts", "admit_ms", (F.col("admit_ms") - F.col("arrive_ms")).alias("wait_ms"))


_HOURS = LONG_CHUNKS + f", hc AS (SELECT *, chunk_id AS i FROM lc WHERE chunk_id < {HOUR})"
_PACE = _HOURS + f""", pw AS (SELECT i // {PACED} AS wave, max(work_ms) AS longest FROM hc GROUP BY 1), f0 AS (SELECT work_ms AS first_work FROM hc WHERE i = 0),
paced AS (SELECT wave, longest, 0::BIGINT AS start_ms, longest AS end_ms, (90 * greatest(0, first_work + {PACED * CHUNK_MS} - 2 * longest) // 100)::BIGINT AS sleep_ms FROM pw, f0 WHERE wave = 0
UNION ALL SELECT n.wave, n.longest, p.end_ms + p.sleep_ms, p.end_ms + p.sleep_ms + n.longest,
 (90 * greatest(0, first_work + (n.wave + 1) * {PACED * CHUNK_MS} - (p.end_ms + p.sleep_ms + 2 * n.longest)) // 100)::BIGINT FROM paced p JOIN pw n ON n.wave = p.wave + 1, f0)"""


def _all(sql: str) -> str:
    """The SQL of a query over the first HOUR chunks, over all of them."""
    assert f" WHERE chunk_id < {HOUR}" in sql
    return sql.replace(f" WHERE chunk_id < {HOUR}", "")


def _paced(spark, d, most: int | None = HOUR) -> DataFrame:
    chunks = _long(spark, d, most=most)
    waves = chunks.groupBy("video_id", div(F.col("i"), PACED).alias("wave")).agg(F.max("work_ms").alias("longest"))
    first = chunks.filter("i = 0").select("video_id", F.col("work_ms").alias("first_work"))
    return ct.pace(waves.join(F.broadcast(first), "video_id"), PACED, CHUNK_MS)


_PACING = f"WITH RECURSIVE {_PACE} SELECT wave, start_ms, end_ms, sleep_ms FROM paced"


@query(_PACING, whole=_all(_PACING))
def q_streaming_pace(spark, d, whole=False):
    return _paced(spark, d, None if whole else HOUR).select("wave", "start_ms", "end_ms", "sleep_ms")


_TRY = (20, 25, 30, 40, 60, 100)


_FEWEST = f"""WITH {_HOURS}, tried AS (SELECT w, i, work_ms FROM hc, (VALUES {', '.join(f'({w}::BIGINT)' for w in _TRY)}) AS c(w)), {_waves('tried', 'w', 'w')},
s AS (SELECT w, (SELECT work_ms FROM hc WHERE i = 0) + i * {CHUNK_MS} - finish_ms AS slack FROM ws) SELECT w AS workers, min(slack)::BIGINT AS worst_ms, min(slack) >= 0 AS feasible FROM s GROUP BY 1"""


@query(_FEWEST, whole=_all(_FEWEST))
def q_min_workers(spark, d, whole=False):
    tried = _long(spark, d, most=None if whole else HOUR).withColumn("w", F.explode(F.array(*[F.lit(w).cast("long") for w in _TRY])))
    slack = ct.deadline(ct.wave_schedule(tried, F.col("w"), ["w"]), ["w"], CHUNK_MS)
    return slack.groupBy(F.col("w").alias("workers")).agg(F.min("slack_ms").alias("worst_ms")).withColumn("feasible", F.col("worst_ms") >= 0)


_GAPS = f"""WITH RECURSIVE {_PACE}, gaps AS (SELECT wave, end_ms AS a, end_ms + sleep_ms AS z FROM paced WHERE sleep_ms > 0), other AS (SELECT wave AS o, start_ms AS s, end_ms AS e FROM paced WHERE false UNION ALL SELECT i, i * 5000, i * 5000 + 2000 FROM range(0, 720) AS r(i))
SELECT wave, count(*) AS waves, sum(least(z, e) - greatest(a, s))::BIGINT AS used_ms FROM gaps JOIN other ON s < z AND e > a GROUP BY 1"""


@query(_GAPS, whole=_all(_GAPS).replace("range(0, 720)", "range(0, (SELECT coalesce(max(z), 0) // 5000 + 1 FROM gaps))"))
def q_coschedule(spark, d, whole=False):
    """A second pipeline with a wave of 2 s each 5 s, laid over the sleep gaps."""
    gaps = _paced(spark, d, None if whole else HOUR).filter("sleep_ms > 0").select("wave", F.col("end_ms").alias("a"), (F.col("end_ms") + F.col("sleep_ms")).alias("z"))
    if whole:  # as long as the gaps: each has its waves by arithmetic
        k = F.explode(F.sequence(F.greatest(div(F.col("a") - 2000, 5000) + 1, F.lit(0)), div(F.col("z") - 1, 5000)))
        some = gaps.filter(F.greatest(div(F.col("a") - 2000, 5000) + 1, F.lit(0)) <= div(F.col("z") - 1, 5000)).select("*", k.alias("k"))
        used = F.least(F.col("z"), F.col("k") * 5000 + 2000) - F.greatest(F.col("a"), F.col("k") * 5000)
        return some.groupBy("wave").agg(F.count("*").alias("waves"), F.sum(used).alias("used_ms"))
    other = spark.range(720).select((F.col("id") * 5000).alias("s"), (F.col("id") * 5000 + 2000).alias("e"))
    cell = 60_000  # both sides are dealt into minutes, so that the join is by equality
    cells = lambda lo, hi: F.explode(F.sequence(div(lo, cell), div(hi - 1, cell)))
    joined = gaps.withColumn("cell", cells(F.col("a"), F.col("z"))).join(other.withColumn("cell", cells(F.col("s"), F.col("e"))), "cell").filter((F.col("s") < F.col("z")) & (F.col("e") > F.col("a"))).dropDuplicates(["wave", "s"])
    return joined.groupBy("wave").agg(F.count("*").alias("waves"), F.sum(F.least("z", "e") - F.greatest("a", "s")).alias("used_ms"))


@query(f"""WITH RECURSIVE {TASKS}, atk AS (SELECT o_custkey AS account, job_id, task_id AS t, work_ms FROM tasks JOIN orders ON o_orderkey = job_id),
o AS (SELECT account, work_ms, row_number() OVER (PARTITION BY account ORDER BY job_id, t) - 1 AS i, row_number() OVER (PARTITION BY account ORDER BY job_id, t) - 1 AS task_id FROM atk), {_greedy('o', 'account')}
SELECT account, count(*) AS tasks, max(finish_ms)::BIGINT AS completion_ms, sum(finish_ms - start_ms)::BIGINT AS work_ms FROM listed GROUP BY 1""")
def q_account_quota(spark, d):
    tasks = cl.job_tasks(prepare(spark), d).join(cl.jobs(spark, d).select("job_id", "account"), "job_id")
    numbered = ct.ordered(tasks, "account", ["job_id", "task_id"]).drop("task_id").withColumn("task_id", F.col("i"))
    done = ct.list_schedule(numbered, "account", 4)
    return done.groupBy("account").agg(F.count("*").alias("tasks"), F.max("finish_ms").alias("completion_ms"), F.sum(F.col("finish_ms") - F.col("start_ms")).alias("work_ms"))


@query(f"WITH {_LCI}, {_waves('lci', 20)} SELECT 20 * max(finish_ms)::BIGINT AS static_ms, sum(work_ms)::BIGINT AS dynamic_ms, max(finish_ms)::BIGINT AS completion_ms FROM ws")
def q_static_alloc(spark, d):
    return ct.wave_schedule(_long(spark, d), 20).agg((20 * F.max("finish_ms")).alias("static_ms"), F.sum("work_ms").alias("dynamic_ms"), F.max("finish_ms").alias("completion_ms"))


# ---- 2.11 --------------------------------------------------------------------

_INJ = EVENT_CHUNKS + ", inj AS (SELECT video_id, chunk_id, work_ms AS d, CASE WHEN chunk_id = 0 AND video_id = (SELECT min(video_id) FROM ec) THEN 30000 ELSE 0 END::BIGINT AS x, 200::BIGINT AS w FROM ec)"
_NONE = "SELECT video_id, chunk_id, d + x + w AS finish_ms, d + x + w AS billed_ms FROM {0}"
_CLONE = "SELECT video_id, chunk_id, least(d + x, t) + w AS finish_ms, 2 * least(d + x, t) + w AS billed_ms FROM (SELECT *, d * (90 + ((video_id * 100000 + chunk_id) * 2654435761 + 81006) % 2147483648 % 21) // 100 AS t FROM {0})"
_PAIR = """SELECT video_id, chunk_id, CASE WHEN size = 1 THEN own + w WHEN role = 1 THEN own + w ELSE least(own_b, own_a + d_b) + w END AS finish_ms,
 CASE WHEN size = 1 THEN own + w ELSE least(own_b, own_a + d_b) + CASE WHEN role = 1 THEN w + CASE WHEN own_a + d_b < own_b THEN w ELSE 0 END ELSE CASE WHEN own_a + d_b < own_b THEN 0 ELSE w END END END AS billed_ms
 FROM (SELECT *, max(own) FILTER (role = 1) OVER p AS own_a, max(own) FILTER (role = 2) OVER p AS own_b, max(d) FILTER (role = 2) OVER p AS d_b FROM
 (SELECT *, d + x AS own, count(*) OVER (PARTITION BY video_id, chunk_id // 2) AS size, row_number() OVER (PARTITION BY video_id, chunk_id // 2 ORDER BY d + x, chunk_id) AS role FROM {0}) WINDOW p AS (PARTITION BY video_id, chunk_id // 2))"""
_SPEC = """SELECT video_id, chunk_id, done + w AS finish_ms, (done + w + CASE WHEN late THEN greatest(0, done - seen) ELSE 0 END)::BIGINT AS billed_ms FROM
 (SELECT *, CASE WHEN late THEN least(d + x, seen + 6 + d) ELSE d + x END AS done FROM (SELECT *, d + x > seen AS late FROM {0}, (SELECT quantile_disc(d, 0.5) * 15 // 10 AS seen FROM {0})))"""
_ALL = {"none": _NONE, "clone": _CLONE, "pair": _PAIR, "speculate": _SPEC}


def _mitigated(spark, d, strategy: str) -> DataFrame:
    return ct.mitigate(ct.injected(_events(spark, d)), strategy)


def _straggler(strategy: str):
    def run(spark, d):
        return _mitigated(spark, d, strategy)

    run.__name__ = f"q_straggler_{strategy}"
    return query(f"WITH {_INJ} {_ALL[strategy].format('inj')}")(run)


q_straggler_none, q_straggler_clone, q_straggler_pair, q_straggler_speculate = map(_straggler, ("none", "clone", "pair", "speculate"))


@query(f"WITH {_LCI}, two AS (SELECT i * 2 + k AS i, work_ms FROM lci, (VALUES (0), (1)) AS c(k)), {_waves('lci', 20, name='one')}, {_waves('two', 20, name="dbl")} SELECT 'none' AS strategy, max(finish_ms)::BIGINT AS completion_ms FROM one UNION ALL SELECT 'clone', max(finish_ms)::BIGINT FROM dbl")
def q_clone_contention(spark, d):
    one = _long(spark, d).select("i", "work_ms")
    two = one.withColumn("k", F.explode(F.array(F.lit(0), F.lit(1)))).select((F.col("i") * 2 + F.col("k")).alias("i"), "work_ms")
    end = lambda t, name: ct.wave_schedule(t, 20).agg(F.max("finish_ms").alias("completion_ms")).select(F.lit(name).alias("strategy"), "completion_ms")
    return end(one, "none").unionByName(end(two, "clone"))


_TWO = FACES + f", one AS (SELECT {bits('px', 'before')} AS b FROM (SELECT px, lag(px) OVER (PARTITION BY pts // 24 ORDER BY pts) AS before FROM faces)), dbl AS (SELECT {bits('px', 'before')} AS b FROM (SELECT px, lag(px) OVER (PARTITION BY pts // 48 ORDER BY pts) AS before FROM faces))"


@query(f"WITH {_TWO}, t AS (SELECT (SELECT sum(b) FROM one)::BIGINT AS single_bits, (SELECT sum(b) FROM dbl)::BIGINT AS double_bits) SELECT *, (2 * double_bits - single_bits) * 10000 // single_bits AS extra_bp FROM t")
def q_pair_overhead(spark, d):
    f = faces(spark, d)
    single, double = (fr.frame_bits(f, n).agg(F.sum("bits").alias(name)) for n, name in ((24, "single_bits"), (48, "double_bits")))
    return single.crossJoin(double).withColumn("extra_bp", div((2 * F.col("double_bits") - F.col("single_bits")) * 10000, F.col("single_bits")))


_SKEW = _sampled(5) + """, h AS (SELECT scene_id, bool_or(hit) AS hit FROM sampled GROUP BY 1), fw AS (SELECT scene_id, pts, CASE WHEN hit THEN 400 ELSE 100 END::BIGINT AS work_ms FROM placed JOIN h USING (scene_id)),
sw AS (SELECT scene_id AS i, sum(work_ms)::BIGINT AS work_ms FROM fw GROUP BY 1), pf AS (SELECT pts AS i, work_ms FROM fw)"""


@query(f"WITH {_SKEW}, {_waves('sw', 8, name='a')}, {_waves('pf', 8, name='b')} SELECT 'scene' AS plan, max(finish_ms)::BIGINT AS completion_ms FROM a UNION ALL SELECT 'frame', max(finish_ms)::BIGINT FROM b")
def q_skew_split(spark, d):
    marked = sc.mark_scenes(_placed(spark, d).select("video_id", "scene_id", "pts"), _hits(spark, d, 5))
    work = marked.select("scene_id", "pts", F.when(F.col("hit"), 400).otherwise(100).cast("long").alias("work_ms"))
    scene = work.groupBy(F.col("scene_id").alias("i")).agg(F.sum("work_ms").alias("work_ms"))
    end = lambda t, name: ct.wave_schedule(t, 8).agg(F.max("finish_ms").alias("completion_ms")).select(F.lit(name).alias("plan"), "completion_ms")
    return end(scene, "scene").unionByName(end(work.select(F.col("pts").alias("i"), "work_ms"), "frame"))


_EACH = " UNION ALL ".join(f"SELECT '{k}' AS strategy, * FROM ({v.format('inj')})" for k, v in _ALL.items())


def _each(spark, d, tasks: DataFrame | None = None) -> DataFrame:
    tasks = ct.injected(_events(spark, d)) if tasks is None else tasks
    parts = [ct.mitigate(tasks, k).withColumn("strategy", F.lit(k)) for k in _ALL]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@query(f"WITH {_INJ}, e AS ({_EACH}) SELECT strategy, video_id, chunk_id, (max(finish_ms) OVER (PARTITION BY strategy, video_id ORDER BY chunk_id))::BIGINT AS delivered_ms FROM e")
def q_delivery_times(spark, d):
    w = Window.partitionBy("strategy", "video_id").orderBy("chunk_id")
    return _each(spark, d).select("strategy", "video_id", "chunk_id", F.max("finish_ms").over(w).alias("delivered_ms"))


# ---- 2.12 --------------------------------------------------------------------

#: name, workers, boot ms, launch us for each worker, micro-dollars for 100 ms of a worker
_PLATFORMS = (("cluster", 72, 120_000, 0, 3), ("cluster_ready", 72, 0, 0, 3), ("server", 64, 0, 0, 6), ("workers_cold", 1000, 0, 6000, 5), ("workers_warm", 1000, 0, 600, 5))
_LENGTHS = (50, 100, 200, 400, 800)
_PLAT = LONG + f""", c50 AS (SELECT pts // 50 AS i, sum(work_ms)::BIGINT AS work_ms FROM long GROUP BY 1), plat AS (SELECT * FROM (VALUES {', '.join(str(p) for p in _PLATFORMS)}) AS p(platform, workers, boot_ms, launch_us, rate)),
runs AS (SELECT platform, workers, boot_ms, launch_us, rate, length, i, work_ms FROM c50, plat, (VALUES {', '.join(f'({n})' for n in _LENGTHS)}) AS l(length) WHERE i < length),
{_waves('runs', 'workers', 'platform, length')}, done AS (SELECT platform, length, any_value(rate) AS rate, (any_value(boot_ms) + any_value(launch_us) * least(any_value(workers), length) // 1000 + max(finish_ms))::BIGINT AS completion_ms, sum(work_ms)::BIGINT AS billed_ms FROM ws GROUP BY 1, 2)"""

_ALL_PLAT = _PLAT.replace(f"(VALUES {', '.join(f'({n})' for n in _LENGTHS)}) AS l(length) WHERE i < length", "(SELECT count(*) AS length FROM c50) AS l")


def _platform_runs(spark, d, whole: bool = False) -> DataFrame:
    chunks = _long(spark, d, 50).select("i", "work_ms")
    plat = spark.createDataFrame(list(_PLATFORMS), "platform string, workers long, boot_ms long, launch_us long, rate long")
    plat = plat.crossJoin(chunks.agg(F.count("*").alias("length")) if whole else spark.createDataFrame([(n,) for n in _LENGTHS], "length long"))
    runs = chunks.crossJoin(F.broadcast(plat))
    runs = runs if whole else runs.filter("i < length")
    done = ct.wave_schedule(runs, F.col("workers"), ["platform", "length"]).groupBy("platform", "length", "workers", "boot_ms", "launch_us", "rate").agg(F.max("finish_ms").alias("finish_ms"), F.sum("work_ms").alias("billed_ms"))
    return done.withColumn("completion_ms", F.col("boot_ms") + div(F.col("launch_us") * F.least("workers", "length"), 1000) + F.col("finish_ms"))


_COMPARED = f"WITH {_PLAT} SELECT platform, length::BIGINT AS length, completion_ms, billed_ms FROM done"


@query(_COMPARED, whole=_COMPARED.replace(_PLAT, _ALL_PLAT))
def q_platforms(spark, d, whole=False):
    return _platform_runs(spark, d, whole).select("platform", "length", "completion_ms", "billed_ms")


_PLANS = _PACE + f""", {_waves('hc', 1000, name='wide')}, {_waves('hc', 20, name='few')}, plans AS (SELECT 'all' AS plan, i, finish_ms FROM wide UNION ALL SELECT 'few', i, finish_ms FROM few
UNION ALL SELECT 'paced', i, start_ms + work_ms FROM hc JOIN paced ON wave = i // {PACED})"""


def _plans(spark, d, most: int | None = HOUR) -> DataFrame:
    chunks = _long(spark, d, most=most).select("video_id", "i", "work_ms")
    paced = chunks.withColumn("wave", div(F.col("i"), PACED)).join(_paced(spark, d, most).select("wave", "start_ms"), "wave").select(F.lit("paced").alias("plan"), "i", (F.col("start_ms") + F.col("work_ms")).alias("finish_ms"))
    waves = [ct.wave_schedule(chunks, w).select(F.lit(name).alias("plan"), "i", "finish_ms") for name, w in (("all", 1000), ("few", 20))]
    return waves[0].unionByName(waves[1]).unionByName(paced)


_SLACK = f"WITH RECURSIVE {_PLANS}, s AS (SELECT plan, i, (SELECT work_ms FROM hc WHERE i = 0) + i * {CHUNK_MS} - finish_ms AS slack FROM plans) SELECT plan, count(*) AS chunks, sum((slack < 0)::BIGINT)::BIGINT AS misses, min(slack)::BIGINT AS worst_ms FROM s GROUP BY 1"


@query(_SLACK, whole=_all(_SLACK))
def q_streaming_deadline(spark, d, whole=False):
    slack = ct.deadline(_plans(spark, d, None if whole else HOUR), ["plan"], CHUNK_MS)
    return slack.groupBy("plan").agg(F.count("*").alias("chunks"), F.sum((F.col("slack_ms") < 0).cast("long")).alias("misses"), F.min("slack_ms").alias("worst_ms"))


# ---- 2.13 --------------------------------------------------------------------


_PARTS = f"""WITH {_COST}, c AS (SELECT decode + encode AS code, filter, io, wait, decode + encode + filter + io + wait AS total FROM cost WHERE chunk_id < 734),
u AS (UNPIVOT c ON code, filter, io, wait INTO NAME part VALUE ms) SELECT part, sum(ms)::BIGINT AS ms, (sum(ms) * 10000 // sum(total))::BIGINT AS sum_bp, (sum(ms * 10000 // total) // count(*))::BIGINT AS mean_bp FROM u GROUP BY 1"""


@query(_PARTS, whole=_PARTS.replace(" WHERE chunk_id < 734", ""))
def q_time_breakdown(spark, d, whole=False):
    costs = ct.stage_costs(_long(spark, d, most=None if whole else 734)).select((F.col("decode") + F.col("encode")).alias("code"), "filter", "io", "wait")
    total = costs.withColumn("total", F.col("code") + F.col("filter") + F.col("io") + F.col("wait"))
    parts = total.unpivot(["total"], ["code", "filter", "io", "wait"], "part", "ms")
    return parts.groupBy("part").agg(F.sum("ms").alias("ms"), div(F.sum("ms") * 10000, F.sum("total")).alias("sum_bp"), div(F.sum(div(F.col("ms") * 10000, F.col("total"))), F.count("*")).alias("mean_bp"))


_RUNS = EVENT_CHUNKS + ", " + LONG_CHUNKS + """, base AS (SELECT 'long' AS profile, chunk_id AS i, work_ms FROM lc UNION ALL SELECT 'uniform', chunk_id, (SELECT work_ms FROM lc WHERE chunk_id = 0) FROM lc
UNION ALL SELECT 'events', row_number() OVER (ORDER BY video_id, chunk_id) - 1, work_ms FROM ec UNION ALL SELECT 'skewed', doc_id, length(text) FROM documents),
runs AS (SELECT profile, length, run, i, work_ms * (95 + (i * 2654435761 + run * 40503) % 2147483648 % 11) // 100 AS finish_ms
 FROM base, (SELECT unnest(range(100, 1001, 100)) AS length), (SELECT unnest(range(0, 5)) AS run) WHERE i < length)"""

_ALL_RUNS = _RUNS.replace("(SELECT unnest(range(100, 1001, 100)) AS length), ", "(SELECT profile, count(*) AS length FROM base GROUP BY 1) JOIN base USING (profile), ").replace("FROM base, ", "FROM ").replace(" WHERE i < length", "")


def _runs(spark, d, whole: bool = False) -> DataFrame:
    """Each length with as many workers as chunks: a task ends after its own work.
    The whole profile is one length, its count of rows."""
    long = _long(spark, d, most=None if whole else 1000).select("i", "work_ms")
    one = long.filter("i = 0").select(F.col("work_ms").alias("one"))
    uniform = long.crossJoin(F.broadcast(one)).select("i", F.col("one").alias("work_ms"))
    events = cl.number_rows(_events(spark, d), "video_id", ["chunk_id"], "i").select("i", "work_ms")
    skewed = table(spark, d, "documents").select(F.col("doc_id").alias("i"), F.char_length("text").cast("long").alias("work_ms"))
    every = None
    for name, t in (("long", long), ("uniform", uniform), ("events", events), ("skewed", skewed)):
        t = (t if whole else t.filter("i < 1000")).withColumn("profile", F.lit(name))
        every = t if every is None else every.unionByName(t)
    if whole:
        many = every.join(F.broadcast(every.groupBy("profile").agg(F.count("*").alias("length"))), "profile")
    else:
        many = every.withColumn("length", F.explode(F.sequence(F.lit(100).cast("long"), F.lit(1000).cast("long"), F.lit(100).cast("long")))).filter("i < length")
    many = many.withColumn("run", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(4).cast("long"))))
    return many.withColumn("finish_ms", div(F.col("work_ms") * (95 + F.pmod(jitter(F.col("run"), F.col("i")), F.lit(11))), 100))


_BURST = f"""WITH {_RUNS}, r AS (SELECT *, row_number() OVER (PARTITION BY profile, length, run ORDER BY finish_ms) AS k, count(*) OVER (PARTITION BY profile, length, run) AS n FROM runs)
SELECT profile, length, run, max(finish_ms)::BIGINT AS completion_ms, max(finish_ms) FILTER (k = (n * 99 + 99) // 100)::BIGINT AS p99 FROM r GROUP BY 1, 2, 3"""


@query(_BURST, whole=_BURST.replace(_RUNS, _ALL_RUNS))
def q_burst_completion(spark, d, whole=False):
    runs, by = _runs(spark, d, whole), ["profile", "length", "run"]
    return runs.groupBy(*by).agg(F.max("finish_ms").alias("completion_ms")).join(ct.nearest_rank(runs, by, "finish_ms", 99), by)


_SUMMARY = f"""WITH {_RUNS}, c AS (SELECT profile, length, run, max(finish_ms)::BIGINT AS ms FROM runs GROUP BY 1, 2, 3)
SELECT profile, length, (sum(ms) // count(*))::BIGINT AS mean_ms, min(ms) AS least_ms, max(ms) AS most_ms, floor(stddev_samp(ms))::BIGINT AS sd_ms FROM c GROUP BY 1, 2"""


@query(_SUMMARY, whole=_SUMMARY.replace(_RUNS, _ALL_RUNS))
def q_run_summary(spark, d, whole=False):
    total = _runs(spark, d, whole).groupBy("profile", "length", "run").agg(F.max("finish_ms").alias("ms"))
    return total.groupBy("profile", "length").agg(div(F.sum("ms"), F.count("*")).alias("mean_ms"), F.min("ms").alias("least_ms"), F.max("ms").alias("most_ms"), F.floor(F.stddev_samp("ms")).alias("sd_ms"))


_FIRST = f"WITH RECURSIVE {_PLANS} SELECT plan, min(finish_ms) FILTER (i = 0)::BIGINT AS first_ms, max(finish_ms)::BIGINT AS completion_ms FROM plans GROUP BY 1"


@query(_FIRST, whole=_all(_FIRST))
def q_first_frame(spark, d, whole=False):
    return _plans(spark, d, None if whole else HOUR).groupBy("plan").agg(F.min_by("finish_ms", "i").alias("first_ms"), F.max("finish_ms").alias("completion_ms"))


@query(f"WITH {EVENT_CHUNKS}, eci AS (SELECT *, chunk_id AS i FROM ec), {_waves('eci', 4, 'video_id')} SELECT video_id, count(*) AS chunks, max(finish_ms)::BIGINT AS completion_ms FROM ws GROUP BY 1")
def q_video_completion(spark, d):
    done = ct.wave_schedule(_events(spark, d).withColumn("i", F.col("chunk_id")), 4, ["video_id"])
    return done.groupBy("video_id").agg(F.count("*").alias("chunks"), F.max("finish_ms").alias("completion_ms"))


_CALM = _INJ + ", calm AS (SELECT video_id, chunk_id, d, 0::BIGINT AS x, w FROM inj)"
_EACH2 = " UNION ALL ".join(f"SELECT '{k}' AS strategy, '{s}' AS straggler, billed_ms FROM ({v.format(t)})" for k, v in _ALL.items() for s, t in (("yes", "inj"), ("no", "calm")))


def _table(spark, d) -> DataFrame:
    tasks = ct.injected(_events(spark, d))
    calm = tasks.withColumn("x", F.lit(0).cast("long"))
    return _each(spark, d, tasks).withColumn("straggler", F.lit("yes")).unionByName(_each(spark, d, calm).withColumn("straggler", F.lit("no")))


@query(f"WITH {_CALM}, e AS ({_EACH2}) SELECT coalesce(strategy, 'all') AS strategy, coalesce(straggler, 'all') AS straggler, sum(billed_ms)::BIGINT AS billed_ms FROM e GROUP BY CUBE (strategy, straggler)")
def q_straggler_table(spark, d):
    cube = _table(spark, d).cube("strategy", "straggler").agg(F.sum("billed_ms").alias("billed_ms"))
    return cube.select(F.coalesce("strategy", F.lit("all")).alias("strategy"), F.coalesce("straggler", F.lit("all")).alias("straggler"), "billed_ms")


@query(f"WITH {_CALM}, e AS ({_EACH2}), t AS (SELECT straggler, sum(billed_ms) FILTER (strategy = 'clone') AS c, sum(billed_ms) FILTER (strategy = 'pair') AS p, sum(billed_ms) FILTER (strategy = 'none') AS n FROM e GROUP BY 1) SELECT straggler, (c * 10000 // p)::BIGINT AS clone_to_pair_bp, (c * 10000 // n)::BIGINT AS clone_to_none_bp, (p * 10000 // n)::BIGINT AS pair_to_none_bp FROM t")
def q_straggler_ratio(spark, d):
    wide = _table(spark, d).groupBy("straggler").pivot("strategy", ["clone", "pair", "none"]).agg(F.sum("billed_ms"))
    ratio = lambda a, b: div(F.col(a) * 10000, F.col(b)).alias(f"{a}_to_{b}_bp")
    return wide.select("straggler", ratio("clone", "pair"), ratio("clone", "none"), ratio("pair", "none"))


_PAID = f"WITH {_PLAT} SELECT platform, length::BIGINT AS length, (CASE WHEN platform LIKE 'workers%' THEN (billed_ms + 99) // 100 ELSE (completion_ms + 99) // 100 * (SELECT workers FROM plat p WHERE p.platform = done.platform) END * rate)::BIGINT AS micro_dollars FROM done"


@query(_PAID, whole=_PAID.replace(_PLAT, _ALL_PLAT))
def q_job_cost(spark, d, whole=False):
    """Workers are billed for their own time, machines for as long as they are held."""
    held = F.when(F.col("platform").startswith("workers"), ct.cost(F.col("billed_ms"), 1)).otherwise(ct.cost(F.col("completion_ms"), 1) * F.col("workers"))
    return _platform_runs(spark, d, whole).select("platform", "length", (held * F.col("rate")).alias("micro_dollars"))


_ACTIVE = f"""WITH RECURSIVE {_PACE}, s AS (SELECT start_ms AS a, start_ms + work_ms AS z FROM hc JOIN paced ON wave = i // {PACED}), c AS (SELECT a AS t_ms, 1 AS k FROM s UNION ALL SELECT z, -1 FROM s),
n AS (SELECT t_ms, sum(k) AS k FROM c GROUP BY 1) SELECT t_ms, (sum(k) OVER (ORDER BY t_ms))::BIGINT AS active FROM n"""


@query(_ACTIVE, whole=_all(_ACTIVE))
def q_active_workers(spark, d, whole=False):
    most = None if whole else HOUR
    chunks = _long(spark, d, most=most).withColumn("wave", div(F.col("i"), PACED)).join(_paced(spark, d, most).select("wave", "start_ms"), "wave")
    return ct.active_workers(chunks.select("video_id", "start_ms", (F.col("start_ms") + F.col("work_ms")).alias("finish_ms"))).drop("video_id")
