"""The clip views once more, in DuckDB's SQL, as common table expressions."""

FACES = """faces AS (SELECT 0::BIGINT AS video_id, row_number() OVER (ORDER BY label, vec_id) - 1 AS pts, vec_id, label::BIGINT AS identity,
  embedding AS feat, list_transform(embedding, lambda e: floor(label * 24 + 12 * (e::DOUBLE + 1))::BIGINT) AS px FROM embeddings)"""
LONG = """long AS (SELECT 0::BIGINT AS video_id, row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey,
  l_extendedprice, l_quantity, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS pts, (5 * l_quantity)::BIGINT AS r,
  (round(l_discount * 100) * 20)::BIGINT AS g, (round(l_tax * 100) * 25)::BIGINT AS b, round(l_extendedprice)::BIGINT AS bytes,
  (40 * l_quantity)::BIGINT AS work_ms, l_orderkey FROM lineitem)"""
EVENTS = """ev AS (SELECT user_id AS video_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS pts, event_id, ts, event_type,
  json_extract_string(props, '$.k')::BIGINT AS k, round(value * 100)::BIGINT AS work_ms FROM events)"""
LINES = """lines AS (SELECT doc_id AS video_id, i - 1 AS pts, x[i] AS line FROM (SELECT doc_id, string_split(text, chr(10)) AS x FROM documents),
  unnest(range(1, len(x) + 1)) AS t(i))"""
TURNS = """turns AS (SELECT conv_id AS video_id, role, row_number() OVER (PARTITION BY conv_id, role ORDER BY turn) - 1 AS pts, text
  FROM conversations WHERE role <> 'system')"""
TASKS = """tasks AS (SELECT l_orderkey AS job_id, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_shipdate, l_linenumber, l_partkey, l_suppkey,
  l_extendedprice, l_quantity, l_discount, l_tax, l_returnflag, l_linestatus) - 1 AS task_id, (l_quantity * 1000)::BIGINT AS work_ms FROM lineitem)"""
LONG_CHUNKS = LONG + """, lc AS (SELECT pts // 25 AS chunk_id, count(*) AS frames, sum(bytes)::BIGINT AS bytes, sum(work_ms)::BIGINT AS work_ms FROM long GROUP BY 1)"""
EVENT_CHUNKS = EVENTS + """, ec AS (SELECT video_id, pts // 24 AS chunk_id, count(*) AS frames, sum(work_ms)::BIGINT AS work_ms FROM ev GROUP BY 1, 2)"""


def programs(broken: bool = False) -> str:
    """Each job's program, with a stage for each of its tasks; ``broken``: with wrong types and a missing stage."""
    taken = "CASE WHEN part % 10 = 0 THEN ':chunks_0' ELSE ':frames_0' END" if broken else "':frames_0'"
    lost = """ || CASE WHEN supplier % 10 = 0 THEN ', {"src": "t' || task_id || ':frames_0", "dst": "lost:frames_0"}' ELSE '' END""" if broken else ""
    return TASKS.replace(" AS work_ms FROM", " AS work_ms, l_partkey AS part, l_suppkey AS supplier FROM") + f""", pieces AS (SELECT job_id, task_id,
  '{{"name": "t' || task_id || '", "kind": "' || CASE WHEN part % 2 = 0 THEN 'filter' ELSE 'grayscale' END || '"' || CASE WHEN part % 4 = 0 THEN '' ELSE ', "params": {{"n": "' || coalesce(work_ms, 0) || '"' || CASE WHEN part % 3 = 0 THEN ', "part": "' || part || '"' ELSE '' END || '}}' END || '}}' AS stage,
  '{{"src": "' || CASE WHEN task_id = 0 THEN 'input' WHEN task_id = 1 OR part % 2 = 0 THEN 't' || (task_id - 1) ELSE 't' || (task_id - 2) END || ':frames_0", "dst": "t' || task_id || {taken} || '"}}'
  || CASE WHEN task_id > 1 AND supplier % 3 = 0 THEN ', {{"src": "t0:frames_0", "dst": "t' || task_id || ':frames_1"}}' ELSE '' END{lost} AS streams FROM tasks),
programs AS (SELECT job_id, ('{{"stages": [' || string_agg(stage, ', ' ORDER BY task_id) || '], "streams": [' || string_agg(streams, ', ' ORDER BY task_id) || ', {{"src": "t' || max(task_id) || ':frames_0", "dst": "output:frames_0"}}]}}')::JSON AS text FROM pieces GROUP BY job_id)"""


LUMA = "((299 * r + 587 * g + 114 * b) // 1000)"


def gamma(delta: str) -> str:
    return f"(2 * length(bin(CASE WHEN {delta} >= 0 THEN 2 * ({delta}) ELSE -2 * ({delta}) - 1 END + 1)) - 1)"


def bits(px: str, before: str) -> str:
    """Bits of a frame given the frame before it in its group (null: keyframe)."""
    return f"(CASE WHEN {before} IS NULL THEN 8 * len({px}) ELSE list_sum(list_transform(range(1, len({px}) + 1), lambda i: {gamma(f'{px}[i] - {before}[i]')})) END)::BIGINT"


def apart(a: str, b: str) -> str:
    return f"list_sum(list_transform(range(1, len({a}) + 1), lambda i: abs({a}[i] - {b}[i])))::BIGINT"


#: Cuts of the faces clip over the whole video, then scenes.
CUTS = FACES + f""", lagged AS (SELECT *, lag(px) OVER (ORDER BY pts) AS before FROM faces),
cuts AS (SELECT *, coalesce({apart('px', 'before')}, 0) AS sum_abs, (before IS NOT NULL AND {apart('px', 'before')} > 512) AS is_cut FROM lagged),
scenes AS (SELECT *, sum(is_cut::BIGINT) OVER (ORDER BY pts)::BIGINT AS scene_id FROM cuts)"""
DOT = "list_inner_product(list_transform({a}, lambda x: x::DOUBLE), list_transform({b}, lambda x: x::DOUBLE))"


def cosine(a: str, b: str) -> str:
    return f"({DOT.format(a=a, b=b)} / sqrt({DOT.format(a=a, b=a)} * {DOT.format(a=b, b=b)}))"


#: The target of label 3 and each frame's place in its scene.
TARGET = CUTS + """, target AS (SELECT embedding AS face FROM embeddings WHERE label = 3 AND embedding[1] > 0 ORDER BY vec_id LIMIT 1),
placed AS (SELECT *, row_number() OVER (PARTITION BY scene_id ORDER BY pts) - 1 AS k FROM scenes)"""
