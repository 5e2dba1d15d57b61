"""The pipeline on small data, and the queries against their oracles."""

import pytest
from oracle import same

import corpus_pipeline
from reelgraph.llm import registry


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_oracle(spark, sf, name):
    same(registry.QUERIES[name](spark, sf), registry.ORACLE_SQL[name], sf)


def test_all_ten_are_registered():
    assert sorted(int(n[2:].split("_")[0]) for n in registry.QUERIES) == list(range(1, 11))


def test_stages_pass_awkward_rows(spark, sf, make, rows):
    docs = make(rows).withColumnRenamed("value", "kept_id").withColumnRenamed("shard", "rows")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        found = stage(spark, docs, sf)
        assert found.columns == docs.columns, name
        docs = spark.createDataFrame(found.collect(), found.schema)
    left = {r.doc_id: r.text for r in docs.collect()}
    assert 1 in left and 2 not in left and 13 not in left and 17 not in left  # one of the near copies stays
    assert 8 in left and 9 in left and {5, 6, 7} <= set(left)
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert {r.doc_id for r in packed.collect()} == set(left)
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf).count() == 0


def test_decontamination_judges_rows_by_text(spark, sf, make):
    item = spark.read.parquet(f"{sf}/benchmark.parquet").filter("size(split(text, ' ')) >= 20").first().text
    clean = [(None, "plain words of no benchmark"), (None, None), (7, "others, of none either"), (8, "")]
    docs = make([*clean, clean[0], (None, item), (7, item), (7, item)])
    assert sorted(map(str, ((r.doc_id, r.text) for r in corpus_pipeline.decontaminated(spark, docs, sf).collect()))) == sorted(map(str, [*clean, clean[0]]))


def test_one_near_copy_stays_whatever_its_id(spark, sf, make):
    a, b, c, d = (" ".join(f"{x}{k}" for k in range(90)) for x in "abcd")
    near = [(None, a), (None, a + " end"), (None, "start " + a), (None, b), (3, b + " end"), (7, c), (7, c + " end"), (7, c), (8, d), (9, d + " end"), (9, "another text"), (None, None), (None, ""), (5, "")]
    left = [(r.doc_id, r.text) for r in corpus_pipeline.near_duplicates(spark, make(near), sf).collect()]
    letters = sorted((t or "-").replace("start ", "")[:1] for _, t in left if t and t != "another text")
    assert letters == ["a", "b", "c", "d"] and (None, b) in left and (8, d) in left
    assert sorted(map(str, (x for x in left if not x[1] or x[1] == "another text"))) == sorted(map(str, [(9, "another text"), (None, None), (None, ""), (5, "")]))


def test_run(spark, sf):
    pieces = corpus_pipeline.run(spark, sf)
    assert pieces.selectExpr("max(offset + length)").first()[0] <= 2048


def test_memory_is_given_back_before_each_stage(spark, sf, monkeypatch):
    from reelgraph import runtime

    def collected() -> int:
        beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
        return sum(b.getCollectionCount() for b in beans if "Young" not in b.getName())

    before = collected()
    runtime.give_back(spark)
    assert collected() > before
    seen = []
    monkeypatch.setattr(corpus_pipeline, "give_back", seen.append)
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES, 1):
        stage(spark, spark.read.parquet(f"{sf}/documents.parquet").limit(20), sf)
        assert len(seen) >= k
