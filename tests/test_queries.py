"""Every reference query against its DuckDB twin."""

import pytest
from oracle import same

from reelgraph import queries as q


@pytest.mark.parametrize("name", sorted(q.QUERIES))
def test_query(spark, sf, name):
    assert name in q.ORACLE_SQL
    same(q.QUERIES[name](spark, sf), q.ORACLE_SQL[name], sf)


def test_names_are_those_of_the_plan():
    assert len(q.QUERIES) == 116


@pytest.mark.parametrize("name", ["q_scene_range_join", "q_ref_roundtrip"])
def test_every_frame_is_taken(spark, sf, name):
    whole = q.WHOLE[f"{name}_whole"](spark, sf)
    same(whole, q.WHOLE_SQL[f"{name}_whole"], sf)
    frames = whole.count() if name == "q_scene_range_join" else whole.agg({"n": "sum"}).first()[0]
    assert frames == spark.read.parquet(f"{sf}/embeddings.parquet").count()


@pytest.mark.parametrize("name", sorted(n for n in q.WHOLE if n not in ("q_scene_range_join_whole", "q_ref_roundtrip_whole")))
def test_every_chunk_is_taken(spark, large, name):
    same(q.WHOLE[name](spark, large), q.WHOLE_SQL[name], large)


def test_published_parts_are_less_than_the_whole(spark, large):
    chunks = -(-spark.read.parquet(f"{large}/lineitem.parquet").count() // 25)
    whole = q.WHOLE["q_streaming_deadline_whole"](spark, large)
    assert chunks > 3600 and {r.chunks for r in whole.collect()} == {chunks}


@pytest.fixture(scope="module")
def large():
    """Tables with more chunks than any published length."""
    return "/root/testdata/sf0.1"
