"""Documents dealt into shards of bounded size, and repeated window minima.

Shards are a pure function of doc_id and text, so a lost task reads the same shard
again and rows of one doc_id (or of none) don't all meet in one; only rows equal in
both do.
Both repeat removers find their candidates here: the windows of one length whose
smallest inner fingerprint occurs more than once in the corpus. Equal windows
have equal minima, so no repeat is missed, and all else is left out early.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Stands for a null doc_id inside an operator; put back at its end.
NULL_ID = -(2**63)
SHARD_BYTES = 2 << 20


def shard_count(docs: DataFrame, text: str = "text", size: int = SHARD_BYTES) -> int:
    """One number from one pass over the text column."""
    total = docs.agg(F.sum(F.octet_length(F.col(text)).cast("long"))).first()[0] or 0
    return max(1, -(-total // size))


def sharded(docs: DataFrame, n: int) -> DataFrame:
    """shard, doc_id, text without nulls; other columns are left behind."""
    doc, text = F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)), F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.pmod(F.xxhash64(doc, text), F.lit(n)).cast("int").alias("shard"), doc.alias("doc_id"), text.alias("text"))


def restored(col: str = "doc_id"):
    return F.when(F.col(col) != NULL_ID, F.col(col)).alias(col)


def copies(docs: DataFrame) -> DataFrame:
    """shard, doc_id, sha (of the text), first (whether it is the first of its text)
    for each row whose whole text occurs in more than one row. Only digests are
    shuffled."""
    ids = docs.select("shard", "doc_id", F.sha2("text", 256).alias("sha"))
    many = ids.groupBy("sha").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")).filter("n > 1").drop("n")
    return ids.join(many, "sha").select("shard", "doc_id", "sha", (F.col("doc_id") == F.col("first")).alias("first"))


def beside(docs: DataFrame, right: DataFrame):
    """Both sides grouped by shard; the right side's columns get new identities,
    as it often derives from the left one."""
    return docs.groupBy("shard").cogroup(right.select([F.col(c).alias(c) for c in right.columns]).groupBy("shard"))


class Shard:
    """A shard's documents in ascending doc_id, and what is known of their copies."""

    def __init__(self, table: pa.Table, doc_copies: dict[tuple[int, str], bool]):
        from .textnum import flatten

        order = np.lexsort((np.arange(table.num_rows), table["doc_id"].to_numpy()))
        if len(order) and len(np.unique(table["doc_id"].to_numpy())) < len(order):
            # rows of one doc_id: by text, so that any rerun has the same order
            texts = table["text"].to_pylist()
            ids = table["doc_id"].to_pylist()
            order = np.array(sorted(range(len(ids)), key=lambda i: (ids[i], texts[i])))
        table = table.take(pa.array(order))
        self.doc_id = table["doc_id"].to_numpy()
        self.bytes, self.offsets = flatten(table["text"])
        self.copied = np.zeros(len(order), bool)
        self.active = np.ones(len(order), bool)
        seen: set[tuple[int, str]] = set()
        for k in np.flatnonzero(np.isin(self.doc_id, np.array([doc for doc, _ in doc_copies], np.int64))):
            mine = (int(self.doc_id[k]), hashlib.sha256(self.text(k)).hexdigest())
            if mine in doc_copies:
                self.copied[k] = True
                self.active[k] = doc_copies[mine] and mine not in seen
                seen.add(mine)

    def text(self, k: int) -> bytes:
        return self.bytes[self.offsets[k] : self.offsets[k + 1]].tobytes()


def copy_map(table: pa.Table) -> dict[tuple[int, str], bool]:
    """(doc_id, digest) -> whether it is the first of its copies."""
    return dict(zip(zip(table["doc_id"].to_pylist(), table["sha"].to_pylist(), strict=True), table["first"].to_pylist(), strict=True))


MINIMA = T.StructType([T.StructField("value", T.LongType()), T.StructField("shard", T.IntegerType()), T.StructField("n", T.LongType())])


def repeated_minima(docs: DataFrame, known: DataFrame, minima: Callable[[Shard], tuple[np.ndarray, np.ndarray]]) -> DataFrame:
    """shard, value, n: the window minima of a shard that occur again anywhere.

    ``minima`` gives, for a shard, the place and the value of each place that is
    some window's minimum. A shard sends each of its values once, with its count,
    so a passage in a third of all documents is one row for each shard.
    """

    def emit(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return pa.table({"value": pa.array([], pa.int64()), "shard": pa.array([], pa.int32()), "n": pa.array([], pa.int64())})
        values, n = np.unique(minima(Shard(left, copy_map(right)))[1], return_counts=True)
        return pa.table({"value": values.view(np.int64), "shard": pa.array(np.full(len(values), left["shard"][0].as_py(), np.int32)), "n": n.astype(np.int64)})

    values = beside(docs, known).applyInArrow(emit, MINIMA)
    from pyspark.sql import Window

    return values.withColumn("n", F.sum("n").over(Window.partitionBy("value"))).filter("n > 1").select("shard", "value", "n")


def minimum_places(h: np.ndarray, starts: np.ndarray, low: np.ndarray, w: int) -> tuple[np.ndarray, np.ndarray]:
    """Places that hold the minimum of a window of ``w``, each once. A window
    never has more than its minimum at any of its places, so a place holds one
    if the largest minimum of the windows over it is its own value."""
    from .textnum import SLICE, window_min

    most = np.full(len(h) + w - 1, ~np.uint64(0))
    for lo in range(0, len(starts), SLICE):
        most[starts[lo : lo + SLICE] + (w - 1)] = ~low[lo : lo + SLICE]
    most = window_min(most, w)
    np.invert(most, out=most)
    at = np.flatnonzero((most == h) & (most > 0))
    return at, h[at]


def among(low: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Which of the window minima are among the values. Neighbouring windows
    mostly share their minimum, so it is looked up once for each run of them."""
    head = np.flatnonzero(np.append(True, low[1:] != low[:-1])[: len(low)])
    return np.repeat(np.isin(low[head], values), np.diff(np.append(head, len(low))))


def runs(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of True."""
    edge = np.diff(np.concatenate(([0], mask.view(np.int8), [0])))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def covered(starts: np.ndarray, length: int, n: int) -> np.ndarray:
    """Which of n units lie in start .. start + length of any start."""
    edge = np.zeros(n + 1, np.int32)
    np.add.at(edge, starts, 1)
    np.add.at(edge, np.minimum(starts + length, n), -1)
    return np.cumsum(edge[:-1]) > 0
