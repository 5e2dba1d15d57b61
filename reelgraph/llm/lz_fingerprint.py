"""Operator 4: Lempel-Ziv phrase fingerprints.

A text is parsed into dictionary phrases: each is the longest one met so far in
this text plus one more code point. The phrases' hashes form a set, of which the
``SIZE`` smallest are kept as signature; the likeness of two signatures estimates
the share of common phrases (Jaccard), and is exact for texts of few phrases.
A dictionary made this way holds all beginnings of its phrases, so the longest
one is found by stepping up or down from the length of the phrase before.

Edge cases: null text is empty; an empty text has the empty fingerprint, which is
like itself (1) and like nothing else (0); a last, unfinished phrase is in the
dictionary already and adds nothing; null doc_id comes first in order; rows of
one doc_id are ordered by text; an empty table gives no rows; further columns
don't matter.
"""

from __future__ import annotations

import hashlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import prepare, table
from .common import NULL_ID, beside, restored, shard_count
from .textnum import U, mix, powers

SIZE = 64
#: Ranges whose first ids may be broadcast.
MOST_RANGES = 1 << 20
#: Texts drawn for each range of an id of very many rows, and characters of each.
DRAWN = 16
LEAD = 256
_BASE = 0xA24BAED4963EE407


def parse(text: str, at: int, seen: set[str], starts: list[int]) -> int:
    """Adds to ``seen`` the phrases of text from ``at`` on and to ``starts`` their
    places; returns where the last of them ends."""
    n, size = len(text), 1
    add, push = seen.add, starts.append
    while at < n:
        phrase = text[at : at + size]
        if phrase in seen:
            while True:
                if at + size >= n:
                    return at
                size += 1
                phrase = text[at : at + size]
                if phrase not in seen:
                    break
        else:
            while size > 1:
                shorter = text[at : at + size - 1]
                if shorter in seen:
                    break
                phrase = shorter
                size -= 1
        size = len(phrase)
        add(phrase)
        push(at)
        at += size
    return at


def _hashes(text: str, starts: list[int], end: int) -> np.ndarray:
    """32-bit hashes of the phrases, the same wherever they stand."""
    if not starts:
        return np.zeros(0, np.uint32)
    s = np.array(starts)
    e = np.append(s[1:], end)
    first = int(s[0])
    points = np.frombuffer(text[first:end].encode("utf-32-le", "surrogatepass"), np.uint32)
    up, down = powers(_BASE, len(points) + 1)
    sums = np.zeros(len(points) + 1, np.uint64)
    np.cumsum(mix(points.astype(np.uint64) + U(1)) * up[:-1], out=sums[1:])
    s, e = s - first, e - first
    return (mix((sums[e] - sums[s]) * down[s]) >> U(32)).astype(np.uint32)


def signature(hashes: np.ndarray) -> np.ndarray:
    some = np.sort(hashes if len(hashes) <= 2 * SIZE else np.partition(hashes, 2 * SIZE)[: 2 * SIZE])
    new = np.ones(len(some), bool)
    new[1:] = some[1:] != some[:-1]
    if new.sum() < SIZE < 2 * SIZE < len(hashes):
        return np.unique(hashes)[:SIZE]
    return some[new][:SIZE]


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Share of the smallest hashes of both that stand in both."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    x, y = set(a.tolist()), set(b.tolist())
    both = sorted(x | y)
    if max(len(x), len(y)) == SIZE:
        both = both[:SIZE]
    return len((x & y).intersection(both)) / len(both)


def as_text(sig: np.ndarray) -> str:
    return sig.astype(">u4").tobytes().hex()


def fingerprint(text: str) -> np.ndarray:
    starts: list[int] = []
    end = parse(text, 0, set(), starts)
    return signature(_hashes(text, starts, end))


def with_edit(text: str, other: str) -> tuple[np.ndarray, str, np.ndarray]:
    """Signature, edited text (its last half replaced by the first code points
    of other) and that text's signature; what both begin with is parsed once."""
    half = len(text) // 2
    cut = len(text) - half
    edited = text[:cut] + other[:half]
    starts: list[int] = []
    end = parse(text, 0, set(), starts)
    hashes = _hashes(text, starts, end)
    ends = np.append(np.array(starts[1:], np.int64), end) if starts else np.zeros(0, np.int64)
    shared = int(np.searchsorted(ends, cut, side="right"))
    at = int(ends[shared - 1]) if shared else 0
    seen = {text[a:z] for a, z in zip(starts[:shared], ends[:shared].tolist(), strict=True)}
    tail: list[int] = []
    end = parse(edited, at, seen, tail)
    return signature(hashes), edited, signature(np.concatenate((hashes[:shared], _hashes(edited, tail, end))))


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint of each row."""

    def each(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([as_text(fingerprint(t)) for t in batch.column(1).to_pylist()], pa.string())], ["doc_id", "fingerprint"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).mapInArrow(each, "doc_id long, fingerprint string")


def place_among(value: Column, splits: list, kind: str = "bigint") -> Column:
    """How many of the ascending splits are at most value, by binary search."""
    if not splits:
        return F.lit(0)
    bounds = F.lit(splits).cast(f"array<{kind}>")
    steps = F.sequence(F.lit(1), F.lit(len(splits).bit_length() + 1))

    def halve(acc: Column, _: Column) -> Column:
        mid = ((acc["lo"] + acc["hi"]) / 2).cast("int")
        up = F.element_at(bounds, F.least(mid + 1, F.lit(len(splits)))) <= value
        open_ = acc["lo"] < acc["hi"]
        return F.struct(F.when(open_ & up, mid + 1).otherwise(acc["lo"]).alias("lo"), F.when(open_ & ~up, mid).otherwise(acc["hi"]).alias("hi"))

    return F.aggregate(steps, F.struct(F.lit(0).alias("lo"), F.lit(len(splits)).alias("hi")), halve, lambda acc: acc["lo"])


def _ranged(rows: DataFrame, n: int) -> DataFrame:
    """shard, doc_id, text: about n ranges of rows in order of doc_id and text.

    An id that several quantiles fall on fills several ranges, so its rows are
    divided by text, at beginnings of texts drawn by hash; what is drawn decides
    only how even the ranges are.
    """
    found = Counter(int(x) for x in rows.stat.approxQuantile("doc_id", [k / n for k in range(1, n)], 1 / (8 * n))) if n > 1 else Counter()
    place = place_among(F.col("doc_id"), sorted(found))
    heavy = {v: k for v, k in found.items() if k > 1}
    if not heavy:
        return rows.select(place.cast("long").alias("shard"), "doc_id", "text")
    most = rows.filter(F.col("doc_id").isin(list(heavy)))
    every = max(1, most.count() // (sum(heavy.values()) * DRAWN))
    drawn = most.filter(F.pmod(F.xxhash64("text"), F.lit(every)) == 0).select("doc_id", F.substring("text", 1, LEAD).alias("lead")).distinct()
    inside, leads = F.lit(0), defaultdict(list)
    for doc_id, lead in drawn.collect():
        leads[doc_id].append(lead)
    for doc_id, some in leads.items():
        step = max(1, len(some) // heavy[doc_id])
        cuts = sorted(some)[step::step]
        if not cuts:
            continue
        inside = F.when(F.col("doc_id") == doc_id, place_among(F.col("text"), cuts, "string")).when(place == sorted(found).index(doc_id) + 1, F.lit(len(cuts) + 1)).otherwise(inside)
    return rows.select((place.cast("long") * MOST_RANGES + inside).alias("shard"), "doc_id", "text")


def edited_documents(docs: DataFrame) -> DataFrame:
    """Fingerprints of each text, of its edited text, and their likenesses.

    Documents go, in order of doc_id and text, into ranges of about 2 MB; a range
    also gets the first document of the next one (of the first one, after the
    last). The driver holds a few numbers for each range.
    """
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    n = shard_count(docs)
    dealt = _ranged(rows, n)
    firsts = sorted((r["shard"], r["doc_id"]) for r in dealt.groupBy("shard").agg(F.min("doc_id").alias("doc_id")).collect())
    after = [(here[0], *there) for here, there in zip(firsts, firsts[1:] + firsts[:1], strict=True)]
    wanted = docs.sparkSession.createDataFrame(after, "before long, shard long, doc_id long")
    # one row of three numbers for each range: broadcast while they are few
    heads = dealt.join(F.broadcast(wanted) if len(after) <= MOST_RANGES else wanted, ["shard", "doc_id"]).groupBy(F.col("before").alias("shard")).agg(F.min("text").alias("text"))

    def each(left: pa.Table, right: pa.Table) -> pa.Table:
        ids, texts = left["doc_id"].to_pylist(), left["text"].to_pylist()
        order = sorted(range(len(ids)), key=lambda k: (ids[k], texts[k]))
        follow = right["text"][0].as_py() if right.num_rows else ""
        out: dict[str, list] = {x: [] for x in ("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next")}
        next_sig = fingerprint(follow) if order else None
        for k in reversed(order):
            text = texts[k]
            sig, edited, edited_sig = with_edit(text, follow)
            for column, value in zip(out.values(), (ids[k], len(text), hashlib.sha256(edited.encode()).hexdigest(), as_text(sig), as_text(edited_sig), likeness(sig, edited_sig), likeness(sig, next_sig)), strict=True):
                column.append(value)
            follow, next_sig = text, sig
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        return pa.table({name: pa.array(v, kind) for (name, v), kind in zip(out.items(), kinds, strict=True)})

    found = beside(dealt, heads).applyInArrow(each, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    return found.withColumn("doc_id", restored())


def op4_lz_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edited_documents(table(prepare(spark), sf_dir, "documents"))
