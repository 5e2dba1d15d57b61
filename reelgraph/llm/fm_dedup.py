"""Operator 5: removal of word sequences that stand earlier in the corpus.

Way through Spark:

1. Documents go by doc_id and text into shards (one exchange of the text for all passes);
   whole-text copies are found by digest and only the first takes part further.
2. Windows of ``length`` words whose smallest inner fingerprint occurs once in
   the corpus are left out (:mod:`common`).
3. The rest are stretches of words around such a fingerprint. Each goes to the
   bucket of its fingerprint, so all places of a window meet. A stretch that a
   shard holds twice is sent once. Stretches around a very frequent fingerprint
   are sent window by window, each to the bucket of its own content, so no bucket
   holds one passage's whole surroundings.
4. Each bucket builds an FM-index of its stretches in corpus order and streams
   them through it by backward search over the wavelet matrix; a window whose
   interval of matches reaches back before it is marked.

Words are compared by 64-bit fingerprints.

Edge cases: null text has no words; null doc_id comes first in order; rows of one
doc_id are ordered by shard and then by text, and rows that repeat are later
copies; texts of fewer words than ``length`` are never changed; an empty table
gives no rows; further columns don't matter.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..runtime import prepare, table
from .common import Shard, among, beside, copies, copy_map, covered, minimum_places, repeated_minima, restored, runs, shard_count, sharded
from .fm_index import FMIndex
from .textnum import byte_sums, runs_hash, spans_hash, starts_within, window_min, words

#: Words of an inner fingerprint, of which each window has its smallest.
GRAM = 8
#: Occurrences of a fingerprint from which its windows travel one by one.
FREQUENT = 1024
_STRETCH = T.StructType([T.StructField(n, t) for n, t in (("bucket", T.LongType()), ("shard", T.IntegerType()), ("doc", T.LongType()), ("row", T.IntegerType()), ("start", T.LongType()), ("words", T.BinaryType()), ("marks", T.BinaryType()))])
_STRETCH_ARROW = pa.schema([("bucket", pa.int64()), ("shard", pa.int32()), ("doc", pa.int64()), ("row", pa.int32()), ("start", pa.int64()), ("words", pa.binary()), ("marks", pa.binary())])
_RESULT = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("spans", T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))), T.StructField("kept", T.StringType())])


class _Words:
    """A shard's words and its windows."""

    def __init__(self, shard: Shard, length: int):
        self.s, self.e, self.doc = words(shard.bytes, shard.offsets)
        self.keys = spans_hash(byte_sums(shard.bytes), self.s, self.e)
        self.gram = min(GRAM, length)
        self.first = np.searchsorted(self.doc, np.arange(len(shard.doc_id) + 1))
        self.inner = runs_hash(self.keys, self.gram)
        if len(self.keys) >= length:
            ok = starts_within(self.doc, length)
            ok &= shard.active[self.doc[: len(ok)]]
            self.starts = np.flatnonzero(ok)
            self.low = window_min(self.inner, length - self.gram + 1)[self.starts]
        else:
            self.starts, self.low = np.zeros(0, np.int64), np.zeros(0, np.uint64)


def remove_earlier_passages(docs: DataFrame, length: int = 20, shards: int | None = None) -> DataFrame:
    """doc_id, n_words, n_removed, spans (removed runs, in words), kept (text of
    the other words, joined by single spaces)."""
    n = shards or shard_count(docs)
    base = sharded(docs, n)
    known = copies(base)

    def minima(shard: Shard) -> tuple[np.ndarray, np.ndarray]:
        own = _Words(shard, length)
        if not len(own.starts):
            return own.starts, own.low
        return minimum_places(own.inner, own.starts, own.low, length - own.gram + 1)

    low = repeated_minima(base, known, minima)

    def send(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return _STRETCH_ARROW.empty_table()
        me = left["shard"][0].as_py()
        given = right.filter(pc.is_valid(right["value"]))
        values, seen = given["value"].to_numpy().view(np.uint64), given["n"].to_numpy()
        shard = Shard(left, copy_map(right.filter(pc.is_valid(right["doc_id"]))))
        own = _Words(shard, length)
        frequent = among(own.low, values[seen >= FREQUENT])
        pick = among(own.low, values)
        starts, minimum, frequent = own.starts[pick], own.low[pick], frequent[pick]
        if not len(starts):
            return _STRETCH_ARROW.empty_table()
        new = np.ones(len(starts), bool)
        new[1:] = (starts[1:] != starts[:-1] + 1) | (minimum[1:] != minimum[:-1]) | (own.doc[starts[1:]] != own.doc[starts[:-1]]) | frequent[1:]
        head = np.flatnonzero(new)
        begin, count = starts[head], np.diff(np.append(head, len(starts)))
        key = minimum[head].copy()
        alone = frequent[head]
        key[alone] = runs_hash(own.keys, length)[begin[alone]]
        bucket = (key.astype(np.float64) / 2.0**64 * n).astype(np.int64).clip(0, n - 1)
        data = own.keys.tobytes()
        doc = own.doc[begin]
        out: dict[str, list] = {x: [] for x in _STRETCH_ARROW.names}
        met: set[bytes] = set()
        for b, d, at, k in zip(bucket.tolist(), doc.tolist(), begin.tolist(), count.tolist(), strict=True):
            stretch = data[8 * at : 8 * (at + k + length - 1)]
            again = stretch in met
            met.add(stretch)
            row = (n + me if again else b, me, int(shard.doc_id[d]), d, at - int(own.first[d]), None if again else stretch, np.packbits(np.ones(k, bool)).tobytes() if again else None)
            for column, value in zip(out.values(), row, strict=True):
                column.append(value)
        return pa.table(out, _STRETCH_ARROW)

    def search(group: pa.Table) -> pa.Table:
        if group["bucket"][0].as_py() >= n:
            return group
        group = group.sort_by([(x, "ascending") for x in ("doc", "shard", "row", "start")])
        index = FMIndex([np.frombuffer(x, np.uint64) for x in group["words"].to_pylist()])
        hit = index.earlier(length)
        marks = [np.packbits(hit[a : z - length + 1]).tobytes() for a, z in zip(index.begins.tolist(), index.ends.tolist(), strict=True)]
        return group.set_column(5, "words", pa.nulls(group.num_rows, pa.binary())).set_column(6, "marks", pa.array(marks, pa.binary()))

    def finish(left: pa.Table, right: pa.Table) -> pa.Table:
        out: dict[str, list] = {x: [] for x in ("doc_id", "n_words", "n_removed", "spans", "kept")}
        if left.num_rows:
            found = right.filter(pc.is_valid(right["start"]))
            shard = Shard(left, copy_map(right.filter(pc.is_valid(right["doc_id"]))))
            s, e, doc = words(shard.bytes, shard.offsets)
            first = np.searchsorted(doc, np.arange(len(shard.doc_id) + 1))
            starts = [first[row] + start + np.flatnonzero(np.unpackbits(np.frombuffer(marks, np.uint8))) for row, start, marks in zip(found["row"].to_pylist(), found["start"].to_pylist(), found["marks"].to_pylist(), strict=True)]
            gone = covered(np.concatenate(starts) if starts else np.zeros(0, np.int64), length, len(s))
            for k in np.flatnonzero(shard.copied & ~shard.active):
                gone[first[k] : first[k + 1]] = first[k + 1] - first[k] >= length
            joined, ends = _joined(shard.bytes, s[~gone], e[~gone])
            kept = np.searchsorted(np.flatnonzero(~gone), first)
            for k, doc_id in enumerate(shard.doc_id.tolist()):
                mask = gone[first[k] : first[k + 1]]
                a, z = runs(mask)
                out["doc_id"].append(doc_id)
                out["n_words"].append(len(mask))
                out["n_removed"].append(int(mask.sum()))
                out["spans"].append([{"start": x, "end": y} for x, y in zip(a.tolist(), z.tolist(), strict=True)])
                out["kept"].append(joined[ends[kept[k]] : max(ends[kept[k]], ends[kept[k + 1]] - 1)].decode())
        span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        kinds = (pa.int64(), pa.int64(), pa.int64(), span, pa.string())
        return pa.table({name: pa.array(v, kind) for (name, v), kind in zip(out.items(), kinds, strict=True)})

    def empty(**kinds: str) -> list:
        return [F.lit(None).cast(kind).alias(name) for name, kind in kinds.items()]

    right = low.select("shard", "value", "n", *empty(doc_id="long", sha="string", first="boolean")).unionByName(known.select("shard", *empty(value="long", n="long"), "doc_id", "sha", "first"))
    found = beside(base, right).applyInArrow(send, _STRETCH).groupBy("bucket").applyInArrow(search, _STRETCH)
    reply = found.select("shard", "row", "start", "marks", *empty(doc_id="long", sha="string", first="boolean")).unionByName(known.select("shard", *empty(row="int", start="long", marks="binary"), "doc_id", "sha", "first"))
    return beside(base, reply).applyInArrow(finish, _RESULT).withColumn("doc_id", restored())


def _joined(b: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The words, a space after each, and where each begins (and the end)."""
    size = e - s + 1
    ends = np.concatenate(([0], np.cumsum(size)))
    at = np.repeat(s - ends[:-1], size) + np.arange(ends[-1])
    out = np.append(b, np.uint8(32))[at]
    out[ends[1:] - 1] = 32
    return out.tobytes(), ends


def op5_fm_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_earlier_passages(table(prepare(spark), sf_dir, "documents"))
    return found.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


OP5_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
win AS (SELECT doc_id, i, sha256(array_to_string(w[i : i + 19], ' ')) AS h FROM d, unnest(range(1, len(w) - 18)) AS t(i) WHERE len(w) >= 20),
ranked AS (SELECT doc_id, i, row_number() OVER (PARTITION BY h ORDER BY doc_id, i) AS k FROM win),
gone AS (SELECT DISTINCT doc_id, p FROM ranked, unnest(range(i, i + 20)) AS t(p) WHERE k > 1),
word AS (SELECT d.doc_id, p, w[p] AS word FROM d, unnest(range(1, len(w) + 1)) AS t(p)),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY p) AS text, count(*) AS n FROM word ANTI JOIN gone USING (doc_id, p) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(text, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""
