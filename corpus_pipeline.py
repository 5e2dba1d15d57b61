"""The training-data pipeline: documents in, packed training sequences out.

Each stage takes (spark, docs, sf_dir), works on every row that the stage before
it kept, and returns a DataFrame that is written as Parquet and read again as the
next stage's docs. Each begins by having executors give back the memory that the
one before took. All but the last return the columns of documents. Null texts
and null ids pass through stages 1 to 4 like empty texts; repeated rows are near
copies of each other; an empty table gives empty results; further columns of
documents are carried along unless they clash with documents' own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reelgraph.llm.decontaminate import contaminated, find_benchmark_passages
from reelgraph.llm.jaccard_join import near_documents
from reelgraph.llm.language_id import fold
from reelgraph.llm.packing import pack_documents
from reelgraph.llm.suffix_dedup import remove_repeated_bytes
from reelgraph.llm.tokens import vocabulary
from reelgraph.llm.toxicity import learn_toxicity, score_toxicity
from reelgraph.runtime import give_back, prepare, staged, table

#: Score from which a document is rejected.
TOXIC = 0.7
#: Rows (of an id and a digest, about 100 bytes) that a broadcast may hold.
BROADCAST_ROWS = 500_000
#: Near copies in the pipeline: words in a shingle, percent of likeness.
WORDS, PERCENT = 5, 80


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves out documents that the toxicity machine scores TOXIC or more."""
    give_back(prepare(spark))
    machine = learn_toxicity(docs.filter(fold(3) != 1), table(spark, sf_dir, "labels"))
    return score_toxicity(docs, machine, "__toxicity").filter(F.col("__toxicity") < TOXIC).select(docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each group of near copies: that of the smallest doc_id
    (none at all comes first), then of the smallest text digest. Documents without
    words are no near copies; of those with equal doc_id and text one stays."""
    give_back(prepare(spark))
    found = staged(near_documents(docs, percent=PERCENT, size=WORDS, digests=True).select("doc_id", "digest", "label"), "near")
    give_back(spark)
    rows = found.groupBy("doc_id", "digest").agg(F.max("label").alias("label"), F.count("*").alias("rows"))
    first = rows.filter("label is not null").groupBy("label").agg(F.min(F.struct("doc_id", "digest", "rows")).alias("first")).select("first.*")
    stay = first.unionByName(rows.filter("label is null").drop("label")).toDF("__stay_id", "__digest", "__stay_rows")
    digest = F.unhex(F.sha2(F.coalesce(F.col("text"), F.lit("")), 256))
    kept = docs.join(stay, F.col("doc_id").eqNullSafe(F.col("__stay_id")) & (digest == F.col("__digest")))
    if not stay.filter("__stay_rows > 1").take(1):
        return kept.select(docs.columns)
    return kept.filter("__stay_rows = 1").select(docs.columns).unionByName(kept.filter("__stay_rows > 1").select(docs.columns).dropDuplicates(["doc_id", "text"]))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Takes passages of 200 bytes and more that stand elsewhere too out of the
    texts. Cuts are moved to whole characters: a character cut in two goes. A
    document of which nothing is left goes, unless it was empty before."""
    give_back(prepare(spark))
    found = remove_repeated_bytes(docs, whole_characters=True).filter("n_removed > 0")
    cut = staged(found.select(F.col("doc_id").alias("__cut_id"), F.col("kept").cast("string").alias("__kept"), F.lower(F.hex("digest")).alias("__digest")).dropDuplicates(["__cut_id", "__digest"]), "cut")
    give_back(spark)
    ids = cut.select("__cut_id", "__digest")
    same = F.col("doc_id").eqNullSafe(F.col("__cut_id")) & (F.sha2(F.col("text"), 256) == F.col("__digest"))
    if ids.count() <= BROADCAST_ROWS:  # then only the texts that change are shuffled
        whole = docs.join(F.broadcast(ids), same, "left_anti")
        touched = docs.join(F.broadcast(ids), same, "left_semi").join(cut, same)
    else:
        joined = docs.join(cut, same, "left")
        whole, touched = joined.filter("__kept is null").select(docs.columns), joined.filter("__kept is not null")
    text = F.col("__kept")
    columns = [text.alias("text") if c == "text" else F.char_length(text).cast("long").alias("n_chars") if c == "n_chars" else F.col(c) for c in docs.columns]
    return whole.unionByName(touched.filter(F.char_length("__kept") > 0).select(columns))


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Leaves out documents of which benchmark passages cover a twentieth or more.

    Rows that share a doc_id, or have none, are judged each by its own text."""
    give_back(prepare(spark))
    found = find_benchmark_passages(docs, table(spark, sf_dir, "benchmark"))
    bad = found.filter(contaminated()).select(F.col("doc_id").alias("__bad_id"), F.lower(F.hex("digest")).alias("__digest")).distinct()
    return docs.join(bad, F.col("doc_id").eqNullSafe(F.col("__bad_id")) & (F.sha2(F.col("text"), 256) == F.col("__digest")), "left_anti").select(docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in training sequences, with their ids."""
    give_back(prepare(spark))
    return pack_documents(docs, vocabulary(), with_ids=True)


STAGES = [
    ("toxicity", toxicity),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("decontaminated", decontaminated),
    ("packed", packed),
]
ORACLE_SQL = None  # learned scores and token ids have no SQL form


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
