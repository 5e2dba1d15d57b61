"""Operator 1: removal of byte strings that occur more than once in the corpus.

Way through Spark:

1. Documents are dealt by doc_id and text into shards of about 2 MB; that exchange of the
   text is used by all three passes below. Whole-text copies are found by digest
   first, and only the first of them takes part further.
2. Shards report the minima of their windows (:mod:`common`); windows whose
   minimum occurs once in the corpus can't repeat and are left out.
3. Each shard builds the suffix array of the rest (refinement of unsorted
   groups) and Kasai's common prefixes. Neighbours that share ``length`` bytes
   are repeats inside the shard. One fingerprint for each distinct window goes,
   sorted, to the bucket of its leading bits.
4. Buckets hold one sorted run for each shard and merge them by binary search; a
   bit for each fingerprint goes back to its shard, which marks its windows.

Edge cases: null text is empty; null doc_id is kept; rows that repeat are copies
of each other; texts shorter than ``length`` are never changed; an empty table
gives an empty result; columns other than doc_id and text don't matter.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..runtime import prepare, table
from .common import Shard, among, beside, copies, copy_map, covered, minimum_places, repeated_minima, restored, runs, shard_count, sharded
from .suffix import common_prefixes, pack_bytes, suffix_array
from .textnum import byte_sums, grams_hash, spans_hash, window_min

#: Bytes of an inner fingerprint, of which each window has its smallest.
GRAM = 64
#: Shards for each bucket of fingerprints.
SHARDS_PER_BUCKET = 8
_FACTS = T.StructType([T.StructField("shard", T.IntegerType()), T.StructField("bucket", T.LongType()), T.StructField("payload", T.BinaryType()), T.StructField("starts", T.BinaryType())])
_FACTS_ARROW = pa.schema([("shard", pa.int32()), ("bucket", pa.int64()), ("payload", pa.binary()), ("starts", pa.binary())])
_RESULT = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("spans", T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))), T.StructField("kept", T.BinaryType()), T.StructField("digest", T.BinaryType())])


def _windows(shard: Shard, length: int, inner: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Starts of the whole windows of active documents, and their minima. ``inner``:
    the fingerprints inside windows, where they are known."""
    b, off = shard.bytes, shard.offsets
    if len(b) < length:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    gram = min(GRAM, length)
    low = window_min(grams_hash(b, gram) if inner is None else inner, length - gram + 1)
    lens = np.diff(off)
    ok = np.zeros(len(b) + 1, np.int32)
    good = shard.active & (lens >= length)
    np.add.at(ok, off[:-1][good], 1)
    np.add.at(ok, off[1:][good] - length + 1, -1)
    starts = np.flatnonzero(np.cumsum(ok[: len(low)], dtype=np.int32) > 0)
    return starts, low[starts]


def _minima(shard: Shard, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Places whose fingerprint is the minimum of some window, and the values."""
    b, gram = shard.bytes, min(GRAM, length)
    inner = grams_hash(b, gram)
    starts, low = _windows(shard, length, inner)
    if not len(starts):
        return starts, low
    return minimum_places(inner, starts, low, length - gram + 1)


def _window_keys(shard: Shard, starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct fingerprints in order, and for each start the place of its own."""
    keys, place = np.unique(spans_hash(byte_sums(shard.bytes), starts, starts + length), return_inverse=True)
    return keys, place


def _repeats_inside(shard: Shard, starts: np.ndarray, length: int) -> np.ndarray:
    """Which of the starts have their window again inside the shard."""
    if not len(starts):
        return np.zeros(0, bool)
    gap = np.flatnonzero(np.diff(starts) > 1)
    first, last = starts[np.append(0, gap + 1)], starts[np.append(gap, len(starts) - 1)]
    # one separator, a byte that UTF-8 never has, after each stretch of windows
    size = last + length - first
    ends = np.cumsum(size + 1) - 1
    b = np.full(int(ends[-1]) + 1, 0xFF, np.uint8)
    origin = np.repeat(first - (ends - size), size) + np.delete(np.arange(len(b)), ends)
    inside = np.ones(len(b), bool)
    inside[ends] = False
    b[inside] = shard.bytes[origin]
    source = np.full(len(b), len(shard.bytes), np.int64)
    source[inside] = origin
    full = np.repeat(ends, size + 1) - np.arange(len(b)) >= length
    key = pack_bytes(b)
    order = suffix_array(key, 8, 8, ends)
    same = common_prefixes(key, order, length, ends) >= length
    both = same & full[order]
    both[1:] &= full[order[:-1]]
    hit = both.copy()
    hit[:-1] |= both[1:]
    again = np.zeros(len(shard.bytes) + 1, bool)
    again[source[order[hit]]] = True
    return again[starts]


def remove_repeated_bytes(docs: DataFrame, length: int = 200, shards: int | None = None, whole_characters: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, spans (removed runs, in bytes), kept (the rest),
    digest (with ``whole_characters`` and where bytes were removed: SHA-256 of the
    bytes that came in, to tell rows of one doc_id apart).

    A byte goes if any ``length`` bytes around it also start anywhere else. With
    ``whole_characters``, kept leaves out what is left of a character cut in two.
    """
    n = shards or shard_count(docs)
    buckets = -(-n // SHARDS_PER_BUCKET)
    edges = np.array([b * 2**64 // buckets for b in range(buckets)], np.uint64)
    base = sharded(docs, n)
    known = copies(base)
    low = repeated_minima(base, known, lambda shard: _minima(shard, length))

    def build(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[dict] = []
        if left.num_rows:
            me, values = left["shard"][0].as_py(), right.filter(pa.compute.is_valid(right["value"]))["value"].to_numpy()
            shard = Shard(left, copy_map(right.filter(pa.compute.is_valid(right["doc_id"]))))
            starts, minima = _windows(shard, length)
            starts = starts[among(minima, values.view(np.uint64))]
            if len(starts):
                keys, place = _window_keys(shard, starts, length)
                again = np.zeros(len(keys), bool)
                again[place[_repeats_inside(shard, starts, length)]] = True
                cut = np.searchsorted(keys, edges)
                for bucket, (lo, hi) in enumerate(zip(cut, np.append(cut[1:], len(keys)), strict=True)):
                    if hi > lo:
                        out.append({"shard": me, "bucket": bucket, "payload": keys[lo:hi].tobytes(), "starts": None})
                out.append({"shard": me, "bucket": buckets + me, "payload": np.packbits(again).tobytes(), "starts": _packed(starts)})
        return pa.Table.from_pylist(out, _FACTS_ARROW)

    def merge(group: pa.Table) -> pa.Table:
        if group["bucket"][0].as_py() >= buckets:
            return group
        sent = [np.frombuffer(x, np.uint64) for x in group["payload"].to_pylist()]
        keys, count = _merged(sent)
        keys = keys[count > 1]
        bits = []
        for mine in sent:
            at = np.minimum(np.searchsorted(keys, mine), max(0, len(keys) - 1))
            bits.append(np.packbits(keys[at] == mine).tobytes() if len(keys) else np.packbits(np.zeros(len(mine), bool)).tobytes())
        return group.set_column(2, "payload", pa.array(bits, pa.binary()))

    def finish(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return _rows([], [], [], [], [], [])
        facts = right.filter(pa.compute.is_valid(right["bucket"])).sort_by("bucket").to_pylist()
        shard = Shard(left, copy_map(right.filter(pa.compute.is_valid(right["doc_id"]))))
        gone = np.zeros(len(shard.bytes), bool)
        if facts:
            starts = _unpacked(facts[-1]["starts"])
            keys, place = _window_keys(shard, starts, length)
            hit = np.unpackbits(np.frombuffer(facts[-1]["payload"], np.uint8), count=len(keys)).astype(bool)
            cut = np.append(np.searchsorted(keys, edges), len(keys))
            for fact in facts[:-1]:
                lo, hi = cut[fact["bucket"]], cut[fact["bucket"] + 1]
                hit[lo:hi] |= np.unpackbits(np.frombuffer(fact["payload"], np.uint8), count=hi - lo).astype(bool)
            gone = covered(starts[hit[place]], length, len(shard.bytes))
        sizes, removed, spans, kept, digest = [], [], [], [], []
        off = shard.offsets
        for k in range(len(shard.doc_id)):
            mask = gone[off[k] : off[k + 1]]
            if shard.copied[k]:
                mask = np.full(len(mask), len(mask) >= length)
            s, e = runs(mask)
            sizes.append(len(mask))
            removed.append(int(mask.sum()))
            spans.append([{"start": int(a), "end": int(z)} for a, z in zip(s, e, strict=True)])
            rest = shard.bytes[off[k] : off[k + 1]][~mask].tobytes()
            kept.append(rest.decode("utf-8", "ignore").encode() if whole_characters and len(s) else rest)
            digest.append(hashlib.sha256(shard.text(k)).digest() if whole_characters and len(s) else None)
        return _rows(shard.doc_id.tolist(), sizes, removed, spans, kept, digest)

    nothing = F.lit(None)
    no_copy = [nothing.cast("long").alias("doc_id"), nothing.cast("string").alias("sha"), nothing.cast("boolean").alias("first")]
    right = low.select("shard", "value", *no_copy).unionByName(known.select("shard", nothing.cast("long").alias("value"), "doc_id", "sha", "first"))
    facts = beside(base, right).applyInArrow(build, _FACTS)
    merged = facts.groupBy("bucket").applyInArrow(merge, _FACTS)
    reply = merged.select("*", *no_copy).unionByName(known.select("shard", nothing.cast("long").alias("bucket"), nothing.cast("binary").alias("payload"), nothing.cast("binary").alias("starts"), "doc_id", "sha", "first"))
    return beside(base, reply).applyInArrow(finish, _RESULT).withColumn("doc_id", restored())


def _merged(sent: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys of all runs and in how many runs each is: runs are merged
    two by two, each key finding its place in the other run by binary search."""
    level = [(x, np.ones(len(x), np.int32)) for x in sent]
    while len(level) > 1:
        level = [_pair(*level[k], *level[k + 1]) if k + 1 < len(level) else level[k] for k in range(0, len(level), 2)]
    return level[0]


def _pair(a: np.ndarray, na: np.ndarray, b: np.ndarray, nb: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if len(a) < len(b):
        a, na, b, nb = b, nb, a, na
    at = np.searchsorted(a, b)
    found = at < len(a)
    found[found] = a[at[found]] == b[found]
    na = na.copy()
    na[at[found]] += nb[found]
    fresh = ~found
    return np.insert(a, at[fresh], b[fresh]), np.insert(na, at[fresh], nb[fresh])


def _packed(starts: np.ndarray) -> bytes:
    """Ascending starts as runs: first place and number of each."""
    gap = np.flatnonzero(np.diff(starts) > 1)
    first, last = starts[np.append(0, gap + 1)], starts[np.append(gap, len(starts) - 1)]
    return np.stack((first, last - first + 1)).astype(np.int64).tobytes()


def _unpacked(data: bytes) -> np.ndarray:
    first, size = np.frombuffer(data, np.int64).reshape(2, -1)
    return np.repeat(first - np.cumsum(size) + size, size) + np.arange(size.sum())


def _rows(doc_id: list, n_bytes: list, removed: list, spans: list, kept: list, digest: list) -> pa.Table:
    span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
    return pa.table({"doc_id": pa.array(doc_id, pa.int64()), "n_bytes": pa.array(n_bytes, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "spans": pa.array(spans, span), "kept": pa.array(kept, pa.binary()), "digest": pa.array(digest, pa.binary())})


def op1_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_repeated_bytes(table(prepare(spark), sf_dir, "documents"))
    return found.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


# Bytes as pairs of hex digits; windows are cut from pieces, as a cut from a very long string reads it from its start.
OP1_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
piece AS (SELECT r, p, substr(h, 2 * p + 1, 1396) AS h FROM d, unnest(range(0, CAST(length(h) // 2 - 199 AS BIGINT), 499)) AS t(p) WHERE length(h) >= 400),
win AS (SELECT r, p + i AS i, sha256(substr(h, 2 * i + 1, 400)) AS s FROM piece, unnest(range(0, CAST(least(499, length(h) // 2 - 199) AS BIGINT))) AS t(i)),
again AS (SELECT r, i FROM win QUALIFY count(*) OVER (PARTITION BY s) > 1),
ends AS (SELECT r, i, i - coalesce(lag(i) OVER (PARTITION BY r ORDER BY i), -201) > 200 AS fresh FROM again),
span AS (SELECT r, min(i) AS a, max(i) + 200 AS z FROM (SELECT r, i, sum(fresh::INT) OVER (PARTITION BY r ORDER BY i) AS k FROM ends) GROUP BY r, k),
part AS (SELECT r, a, z, coalesce(lag(z) OVER (PARTITION BY r ORDER BY a), 0) AS last FROM span),
cut AS (SELECT r, count(*) AS n_spans, sum(z - a) AS n_removed, max(z) AS z,
               string_agg(substr(h, 2 * last + 1, 2 * (a - last)), '' ORDER BY a) AS kept FROM part JOIN d USING (r) GROUP BY r)
SELECT doc_id, (length(h) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans,
       sha256(unhex(coalesce(kept, '') || substr(h, 2 * coalesce(z, 0) + 1))) AS kept_sha256
FROM d LEFT JOIN cut USING (r)
"""
