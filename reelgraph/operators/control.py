"""Schedules as tables: waves, list scheduling, limits, launches, pacing, retries.

A schedule has start_ms, finish_ms and worker beside the task's own columns. Tasks
of one list come in the order of a column ``i`` from 0.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.pixels import div

#: Launch of one worker, microseconds.
COLD_US, WARM_US = 6000, 600
#: Cost model in ms for a chunk of B bytes (or frames).
PER_MS = {"code": 800, "io": 503}
FILTER_MS, WAIT_MS = 116, 698


def stage_costs(chunks: DataFrame) -> DataFrame:
    """Adds decode, filter, encode, io and wait, in ms, to chunks with bytes, frames."""
    code, io = div(F.col("bytes"), PER_MS["code"]), div(F.col("bytes"), PER_MS["io"])
    return chunks.select("*", code.alias("decode"), (F.col("frames") * FILTER_MS).alias("filter"), code.alias("encode"), io.alias("io"), F.lit(WAIT_MS).cast("long").alias("wait"))


def expand_tasks(chunks: DataFrame, stages: list[str]) -> DataFrame:
    """A task for each stage and chunk, with the task it waits for."""
    costs = stage_costs(chunks)
    parts = F.array(*[F.struct(F.lit(k).cast("long").alias("level"), F.lit(s).alias("stage"), F.col(s).alias("work_ms")) for k, s in enumerate(stages)])
    task = F.col("chunk_id") * len(stages) + F.col("level")
    return costs.select("chunk_id", F.explode(parts).alias("p")).select("chunk_id", "p.*").select(task.alias("task_id"), "chunk_id", "stage", "work_ms", F.when(F.col("level") > 0, task - 1).otherwise(-1).alias("after"))


def wave_schedule(tasks: DataFrame, workers: Column | int, by: list[str] | None = None) -> DataFrame:
    """Tasks i in waves of ``workers``: a wave starts when the slowest of the one
    before it has ended. Only one row for each wave is put in order."""
    by = by or []
    workers = F.lit(workers) if isinstance(workers, int) else workers
    waves = tasks.withColumn("wave", div(F.col("i"), workers))
    longest = waves.groupBy(*by, "wave").agg(F.max("work_ms").alias("longest"))
    before = Window.partitionBy(*by).orderBy("wave").rowsBetween(Window.unboundedPreceding, -1)
    starts = longest.select(*by, "wave", F.coalesce(F.sum("longest").over(before), F.lit(0)).alias("start_ms"))
    return waves.join(starts, [*by, "wave"]).withColumn("finish_ms", F.col("start_ms") + F.col("work_ms")).withColumn("worker", F.pmod("i", workers))


def prebound_schedule(tasks: DataFrame, workers: int) -> DataFrame:
    """Worker i mod W from the start: each runs its own tasks one after another."""
    w = Window.partitionBy("worker").orderBy("i")
    ran = tasks.withColumn("worker", F.pmod("i", F.lit(workers))).withColumn("finish_ms", F.sum("work_ms").over(w))
    return ran.withColumn("start_ms", F.col("finish_ms") - F.col("work_ms"))


def list_schedule(tasks: DataFrame, group: str, workers: int) -> DataFrame:
    """The next task goes to the worker that is free first (the lowest on ties), and
    starts once that worker is free, the task has arrived and the task that it waits
    for has ended.

    tasks: group, task_id, i (order, from 0), work_ms; where they have ``after_i``
    (the place of the task waited for, before its own; -1: none) or ``arrive_ms``,
    these hold too. One job is folded inside its row, by built-in expressions, so it
    is bounded by the job's tasks; for a job too large for a row
    :func:`wave_schedule` is the distributed form."""
    for name, default in (("after_i", -1), ("arrive_ms", 0)):
        if name not in tasks.columns:
            tasks = tasks.withColumn(name, F.lit(default))
    wide = [F.col(c).cast("long").alias(c) for c in ("i", "task_id", "work_ms", "after_i", "arrive_ms")]
    jobs = tasks.select(group, F.struct(*wide).alias("t")).groupBy(group).agg(F.sort_array(F.collect_list("t")).alias("list"))
    zero = F.lit(0).cast("long")
    empty = F.struct(F.array_repeat(zero, workers).alias("free"), F.array().cast("array<struct<task_id:bigint,worker:bigint,start_ms:bigint,finish_ms:bigint>>").alias("done"))

    def step(acc: Column, t: Column) -> Column:
        at = F.array_min(acc["free"])
        who = F.array_position(acc["free"], at).cast("long") - 1
        waited = F.when(t["after_i"] >= 0, F.element_at(acc["done"], F.greatest(t["after_i"], zero).cast("int") + 1)["finish_ms"]).otherwise(zero)
        start = F.greatest(at, t["arrive_ms"], waited)
        done = F.struct(t["task_id"].alias("task_id"), who.alias("worker"), start.alias("start_ms"), (start + t["work_ms"]).alias("finish_ms"))
        free = F.transform(acc["free"], lambda f, k: F.when(k == who, start + t["work_ms"]).otherwise(f))
        return F.struct(free.alias("free"), F.concat(acc["done"], F.array(done)).alias("done"))

    return jobs.select(group, F.explode(F.aggregate("list", empty, step, lambda acc: acc["done"])).alias("d")).select(group, "d.*")


def stage_tasks(chunks: DataFrame, group: str, shares: dict[str, int]) -> DataFrame:
    """A task for each stage of each chunk: task_id, chunk_id, level, stage, work_ms
    (of the chunk's work the stage's percent) and after (the same chunk's task one
    stage before, -1 for the first)."""
    parts = F.array(*[F.struct(F.lit(k).cast("long").alias("level"), F.lit(name).alias("stage"), div(F.col("work_ms") * percent, 100).alias("work_ms")) for k, (name, percent) in enumerate(shares.items())])
    task = F.col("chunk_id") * len(shares) + F.col("p.level")
    return chunks.select(group, "chunk_id", F.explode(parts).alias("p")).select(group, task.alias("task_id"), "chunk_id", "p.level", "p.stage", "p.work_ms", F.when(F.col("p.level") > 0, task - 1).otherwise(-1).alias("after"))


def policy_schedule(tasks: DataFrame, group: str, workers: int, policy: str) -> DataFrame:
    """List schedule of tasks that wait for each other, by a policy: ``overall`` runs
    the widest stage first, the longest tasks of it before others; ``first_frame``
    takes the earliest chunk as far as it goes before the next one starts."""
    order = {"overall": ["level", F.desc("work_ms"), "task_id"], "first_frame": ["chunk_id", "level", "task_id"]}[policy]
    placed = ordered(tasks, group, order)
    # as many rows as tasks, which Spark's estimate (of a few narrow columns) would broadcast
    before = placed.select(group, F.col("task_id").alias("after"), F.col("i").alias("after_i")).hint("merge")
    return list_schedule(placed.join(before, [group, "after"], "left").withColumn("after_i", F.coalesce("after_i", F.lit(-1))), group, workers)


def ordered(tasks: DataFrame, group: str, order: list[Column | str]) -> DataFrame:
    return tasks.withColumn("i", (F.row_number().over(Window.partitionBy(group).orderBy(*order)) - 1).cast("long"))


def admitted(arrivals: DataFrame, key: str, order: list[str], period_ms: int) -> DataFrame:
    """When each arrival gets through a limit of one per period: max-plus scan."""
    w = Window.partitionBy(key).orderBy(*order)
    rank = (F.row_number().over(w) - 1).cast("long")
    ahead = arrivals.withColumn("j", rank).withColumn("lead", F.col("arrive_ms") - F.col("j") * period_ms)
    return ahead.withColumn("admit_ms", F.col("j") * period_ms + F.max("lead").over(w)).drop("lead", "j")


def launches(calls: DataFrame, key: str, ttl_ms: int) -> DataFrame:
    """cold: whether an instance had to be started anew (first call or long idle)."""
    gap = F.col("at_ms") - F.lag("at_ms").over(Window.partitionBy(key).orderBy("at_ms", "event_id"))
    return calls.withColumn("cold", F.coalesce(gap > ttl_ms, F.lit(True)))


def transitions(status: DataFrame, key: str, state: str, order: str) -> DataFrame:
    before = F.lag(state).over(Window.partitionBy(key).orderBy(order))
    return status.select(F.coalesce(before, F.lit("start")).alias("before"), F.col(state).alias("after")).groupBy("before", "after").agg(F.count("*").alias("n"))


def retries(status: DataFrame, key: str, order: str, failed: Column, most: int = 2) -> DataFrame:
    """Runs of errors in a row: re-sent ``most`` times, then a new worker."""
    w = Window.partitionBy(key).orderBy(order)
    runs = status.withColumn("bad", failed.cast("long")).withColumn("island", F.sum(1 - F.col("bad")).over(w)).filter("bad = 1")
    errors = runs.groupBy(key, "island").agg(F.min(order).alias("first"), F.count("*").alias("errors"))
    respawn = div(F.col("errors"), most + 1)
    return errors.select(key, "first", "errors", (F.col("errors") - respawn).alias("resends"), respawn.alias("respawns"))


def pace(waves: DataFrame, workers: int, chunk_ms: int, phi_pct: int = 90) -> DataFrame:
    """Wave by wave, sleeping for nearly the slack while ahead of the deadline.

    waves: video_id, wave, longest, first_work (work of chunk 0). A wave's start
    needs the one before it, so this is a loop over the waves of one video."""

    def loop(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("wave")
        first, at, out = int(pdf["first_work"].iloc[0]), 0, []
        for wave, longest in zip(pdf["wave"].tolist(), pdf["longest"].tolist(), strict=True):
            end = at + longest
            slack = first + (wave + 1) * workers * chunk_ms - (end + longest)
            sleep = phi_pct * max(0, slack) // 100
            out.append((pdf["video_id"].iloc[0], wave, at, end, sleep))
            at = end + sleep
        return pd.DataFrame(out, columns=["video_id", "wave", "start_ms", "end_ms", "sleep_ms"])

    return waves.groupBy("video_id").applyInPandas(loop, "video_id long, wave long, start_ms long, end_ms long, sleep_ms long")


def adaptive_pace(waves: DataFrame, chunk_ms: int, least: int = 1, most: int = 1000) -> DataFrame:
    """As many workers in each wave as keep the output just ahead of the deadline.

    waves: video_id, i (chunk), work_ms. Chunk i must be ready by the first chunk's
    finish plus i chunk lengths. Wave by wave, the next one gets the workers whose
    chunks play as long as its work is expected to take, which is the longest of the
    wave before: more after slow chunks, fewer after quick ones, and none is started
    before its deadline needs it. Gives video_id, wave, first, workers, start_ms,
    end_ms, late_ms. A wave's start needs the one before it, so this is a loop over
    one video's chunks."""

    def loop(pdf: pd.DataFrame) -> pd.DataFrame:
        work = pdf.sort_values("i")["work_ms"].tolist()
        out, at, first, wave, longest, ready = [], 0, 0, 0, work[0], None
        while first < len(work):
            n = 1 if ready is None else max(least, min(most, -(-longest // chunk_ms)))
            mine = work[first : first + n]
            if ready is not None:
                at = max(at, ready + first * chunk_ms - max(longest, chunk_ms))
            end = at + max(mine)
            ready = work[0] if ready is None else ready
            late = max(0, max(at + w - (ready + (first + k) * chunk_ms) for k, w in enumerate(mine)))
            out.append((pdf["video_id"].iloc[0], wave, first, len(mine), at, end, late))
            at, first, wave, longest = end, first + len(mine), wave + 1, max(mine)
        return pd.DataFrame(out, columns=["video_id", "wave", "first", "workers", "start_ms", "end_ms", "late_ms"])

    return waves.select("video_id", "i", "work_ms").groupBy("video_id").applyInPandas(loop, "video_id long, wave long, first long, workers long, start_ms long, end_ms long, late_ms long")


def stage_latency(calls: DataFrame) -> DataFrame:
    """Latency of one call (no face) or two: fixed range plus the portable hash."""
    from ..functions.pixels import jitter

    first = 1500 + F.pmod(jitter(F.lit(0), F.col("id")), F.lit(2501))
    second = F.when(F.col("face") == 1, 1500 + F.pmod(jitter(F.lit(1), F.col("id")), F.lit(2001))).otherwise(0)
    return calls.withColumn("latency_ms", first + second)


# ---- stragglers --------------------------------------------------------------


def injected(chunks: DataFrame, delay_ms: int = 30_000, write_ms: int = 200) -> DataFrame:
    """decode, extra (one chosen task sleeps: chunk 0 of the first video) and write."""
    first = chunks.agg(F.min("video_id").alias("first"))
    return chunks.crossJoin(F.broadcast(first)).select("video_id", "chunk_id", F.col("work_ms").alias("d"), F.when((F.col("video_id") == F.col("first")) & (F.col("chunk_id") == 0), delay_ms).otherwise(0).cast("long").alias("x"), F.lit(write_ms).cast("long").alias("w"))


def mitigate(tasks: DataFrame, strategy: str) -> DataFrame:
    """video_id, chunk_id, finish_ms, billed_ms under a strategy."""
    from ..functions.pixels import jitter

    d, x, w = F.col("d"), F.col("x"), F.col("w")
    if strategy == "none":
        return tasks.select("video_id", "chunk_id", (d + x + w).alias("finish_ms"), (d + x + w).alias("billed_ms"))
    if strategy == "clone":
        twin = div(d * (90 + F.pmod(jitter(F.lit(2), F.pmod("video_id", F.lit(1 << 31)) * 100000 + F.col("chunk_id")), F.lit(21))), 100)
        first = F.least(d + x, twin)
        return tasks.select("video_id", "chunk_id", (first + w).alias("finish_ms"), (2 * first + w).alias("billed_ms"))
    if strategy == "speculate":
        median = tasks.agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY d)").cast("long").alias("m"))
        seen = div(F.col("m") * 15, 10)
        late = tasks.crossJoin(F.broadcast(median)).withColumn("late", d + x > seen)
        done = F.when(F.col("late"), F.least(d + x, seen + 6 + d)).otherwise(d + x)
        extra = F.when(F.col("late"), F.greatest(F.lit(0), done - seen)).otherwise(0)
        return late.select("video_id", "chunk_id", (done + w).alias("finish_ms"), (done + w + extra).cast("long").alias("billed_ms"))
    if strategy != "pair":
        raise ValueError(strategy)
    pairs = Window.partitionBy("video_id", div(F.col("chunk_id"), 2))
    both = tasks.withColumn("size", F.count("*").over(pairs)).withColumn("own", d + x)
    # the partner that ends its own half first is A; ties go to the lower chunk
    rank = F.row_number().over(pairs.orderBy("own", "chunk_id"))
    named = both.withColumn("role", rank)
    at = {c: [F.max(F.when(F.col("role") == r, F.col(c))).over(pairs) for r in (1, 2)] for c in ("own", "d")}
    redo = at["own"][0] + at["d"][1]
    end = F.least(at["own"][1], redo)
    finish = F.when(F.col("role") == 1, F.col("own")).otherwise(end) + w
    wrote = F.when(F.col("role") == 1, w + F.when(redo < at["own"][1], w).otherwise(0)).otherwise(F.when(redo < at["own"][1], 0).otherwise(w))
    return named.select("video_id", "chunk_id", F.when(F.col("size") == 1, F.col("own") + w).otherwise(finish).alias("finish_ms"), F.when(F.col("size") == 1, F.col("own") + w).otherwise(end + wrote).alias("billed_ms"))


def delivery_times(finish: DataFrame) -> DataFrame:
    """Chunk i can be handed on once all up to it are there."""
    w = Window.partitionBy("video_id").orderBy("chunk_id")
    return finish.withColumn("delivered_ms", F.max("finish_ms").over(w))


# ---- measures ----------------------------------------------------------------


def nearest_rank(values: DataFrame, by: list[str], column: str, percent: int) -> DataFrame:
    """Row ceil(p * n / 100) in ascending order, for each group."""
    ranked = values.withColumn("__r", F.row_number().over(Window.partitionBy(*by).orderBy(column))).withColumn("__n", F.count("*").over(Window.partitionBy(*by)))
    return ranked.filter(F.col("__r") == div(F.col("__n") * percent + 99, 100)).select(*by, F.col(column).alias(f"p{percent}"))


def deadline(schedule: DataFrame, by: list[str], chunk_ms: int) -> DataFrame:
    """slack_ms against a line from chunk 0's finish, one chunk length each."""
    first = schedule.filter("i = 0").select(*by, F.col("finish_ms").alias("first_ms"))
    return schedule.join(F.broadcast(first), by).withColumn("slack_ms", F.col("first_ms") + F.col("i") * chunk_ms - F.col("finish_ms"))


def cost(billed_ms: Column, micro_dollars: int, quantum_ms: int = 100) -> Column:
    """Micro-dollars of time rounded up to the billing quantum."""
    return F.ceil(billed_ms / quantum_ms) * micro_dollars


def active_workers(schedule: DataFrame) -> DataFrame:
    """t_ms, active: workers at each change."""
    change = F.explode(F.array(F.struct(F.col("start_ms").alias("t_ms"), F.lit(1).alias("k")), F.struct(F.col("finish_ms").alias("t_ms"), F.lit(-1).alias("k"))))
    net = schedule.select("video_id", change.alias("c")).groupBy("video_id", "c.t_ms").agg(F.sum("c.k").alias("k"))
    return net.select("video_id", "t_ms", F.sum("k").over(Window.partitionBy("video_id").orderBy("t_ms")).alias("active"))
