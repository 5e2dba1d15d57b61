"""Operator 8: benchmark passages inside documents, by a prefix-filtered set join.

Words are lower-cased runs of a-z, 0-9 and non-ASCII. An item's windows are its
``window`` consecutive words, or all of them if it has fewer. A window asks for
full containment, so of its shingles ordered by rarity one is enough as prefix:
the one that the corpus holds least often. Steps:

1. All shingles of all items are counted over all documents; a partition sums its
   own counts first, so at most one row for each shingle and batch is shuffled.
2. Each window keeps its rarest shingle as token, with its place in the window.
3. A document's shingles are joined with the tokens. The place of the hit fixes
   where the window must start (positional bound) and that it fits the document
   (length bound); the window is then verified word by word over its whole length.

The item side is held by each task only while it is within ``broadcast_bytes``,
which is measured. Beyond that the same steps are joins: shingles of documents meet
the windows' shingles, counts choose each window's token, documents' shingles meet
the tokens, and the windows found travel to the text, where they are verified. Texts
are known by their digest, so equal texts are searched once. Results are the same,
and their number of jobs doesn't grow with the items.

Edge cases: null text has no words; an item without words has no window; items
with equal windows are all reported; ties of rarity go to the earliest place;
item ids are compared as strings; null doc_id and repeated rows are kept as they
are; very long texts are read whole, one at a time; empty tables give no rows, or
no hits; other columns don't matter.
"""

from __future__ import annotations

import pickle
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..runtime import prepare, staged, table
from .textnum import LOWER, NOT_ALNUM, byte_sums, flatten, runs_hash, slices, spans_hash, starts_within, words

SHINGLE = 3
_RESULT = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("digest", T.BinaryType()), T.StructField("n_words", T.LongType()), T.StructField("n_hit", T.LongType()), T.StructField("items", T.ArrayType(T.StringType())), T.StructField("hits", T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())])))])


def _word_keys(b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    b = LOWER[b]
    s, e, doc = words(b, off, NOT_ALNUM)
    return spans_hash(byte_sums(b), s, e), doc


def _windows(item_ids: list[str], texts: list[str], window: int) -> list[tuple[tuple[int, ...], str]]:
    """Word fingerprints and item of each distinct window of each item."""
    out: set[tuple[tuple[int, ...], str]] = set()
    b, off = flatten(pa.array([t or "" for t in texts], pa.string()))
    keys, doc = _word_keys(b, off)
    for k, item in enumerate(item_ids):
        mine = keys[np.searchsorted(doc, k) : np.searchsorted(doc, k, side="right")].tolist()
        n = min(window, len(mine))
        out.update((tuple(mine[j : j + n]), item) for j in range(len(mine) - n + 1) if n)
    return sorted(out)


def _shingles(win: tuple[int, ...]) -> np.ndarray:
    n = min(SHINGLE, len(win))
    return runs_hash(np.array(win, np.uint64), n)


class Index:
    """Windows by their rarest shingle."""

    def __init__(self, windows: list[tuple[tuple[int, ...], str]], counts: dict[int, int]):
        merged: dict[tuple[int, ...], list[str]] = {}
        for win, item in windows:
            merged.setdefault(win, []).append(item)
        self.windows = [np.array(w, np.uint64) for w in merged]
        self.items = [sorted(set(x)) for x in merged.values()]
        token, place, which = [], [], []
        for k, win in enumerate(self.windows):
            shingles = _shingles(tuple(win.tolist())).tolist()
            at = min(range(len(shingles)), key=lambda j: (counts.get(shingles[j], 0), j))
            token.append(shingles[at])
            place.append(at)
            which.append(k)
        order = np.argsort(np.array(token, np.uint64), kind="stable")
        self.token = np.array(token, np.uint64)[order]
        self.place, self.which = np.array(place, np.int64)[order], np.array(which, np.int64)[order]
        self.sizes = sorted({min(SHINGLE, len(w)) for w in self.windows})
        self.length = np.array([len(w) for w in self.windows], np.int64)

    def find(self, keys: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Start word and window of each occurrence."""
        starts, found = [], []
        for n in self.sizes:
            if len(keys) < n or not len(self.token):
                continue
            own = runs_hash(keys, n)
            lo = np.searchsorted(self.token, own)
            hit = np.flatnonzero((self.token[np.minimum(lo, len(self.token) - 1)] == own) & starts_within(doc, n))
            lo = lo[hit]
            hi = np.searchsorted(self.token, own[hit], side="right")
            size = hi - lo
            pair = np.repeat(lo - np.cumsum(size) + size, size) + np.arange(size.sum())
            start, win = np.repeat(hit, size) - self.place[pair], self.which[pair]
            end = start + self.length[win]
            fit = (start >= 0) & (end <= len(keys))
            start, win, end = start[fit], win[fit], end[fit]
            fit = doc[start] == doc[end - 1]
            start, win = start[fit], win[fit]
            for k in np.unique(win).tolist():
                mine = start[win == k]
                same = np.ones(len(mine), bool)
                for j, word in enumerate(self.windows[k]):
                    same &= keys[mine + j] == word
                starts.append(mine[same])
                found.append(np.full(int(same.sum()), k))
        z = np.zeros(0, np.int64)
        return (np.concatenate(starts), np.concatenate(found)) if starts else (z, z)


def _counts(docs: DataFrame, wanted: np.ndarray) -> dict[int, int]:
    """How often the corpus holds each wanted shingle: at most that many rows."""

    def count(batches):
        total = np.zeros(len(wanted), np.int64)
        for batch in batches:
            b, off = flatten(batch.column(0))
            for lo, hi in slices(off):
                keys, doc = _word_keys(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                if len(keys) < SHINGLE:
                    continue
                own = runs_hash(keys, SHINGLE)[starts_within(doc, SHINGLE)]
                at = np.minimum(np.searchsorted(wanted, own), len(wanted) - 1)
                total += np.bincount(at[wanted[at] == own], minlength=len(wanted))
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(wanted[some].view(np.int64)), pa.array(total[some])], ["shingle", "n"])

    if not len(wanted):
        return {}
    rows = docs.select("text").mapInArrow(count, "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n")).collect()
    return {r["shingle"] % 2**64: r["n"] for r in rows}


def find_benchmark_passages(docs: DataFrame, items: DataFrame, window: int = 13, broadcast_bytes: int = 64 << 20) -> DataFrame:
    """doc_id, digest (of the text, null as ''), n_words, n_hit, items (ids of items with occurring windows, sorted
    as strings), hits (runs of hit words) for each row of docs."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    items = items.select(F.col("item_id").cast("string").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).filter("item_id is not null")
    size = items.agg(F.sum(F.octet_length("text") + F.octet_length("item_id"))).first()[0] or 0
    # a window of 13 words takes about 20 times the bytes of its first word
    if size * 20 > broadcast_bytes:
        return _joined(docs, items, window)
    rows = items.collect()
    return _scan(docs, _index(docs, [r["item_id"] for r in rows], [r["text"] for r in rows], window))


def _index(docs: DataFrame, ids: list[str], texts: list[str], window: int) -> Index:
    windows = _windows(ids, texts, window)
    wanted = np.unique(np.concatenate([_shingles(w) for w, _ in windows])) if windows else np.zeros(0, np.uint64)
    return Index(windows, _counts(docs, wanted))


def _item_windows(items: DataFrame, window: int) -> DataFrame:
    """item_id, win (fingerprint of the words), words, shingles of each window."""

    def cut(batches):
        for batch in batches:
            found = _windows(batch.column(0).to_pylist(), batch.column(1).to_pylist(), window)
            for at in range(0, len(found), 4096):
                some = found[at : at + 4096]
                words_of = [np.array(w, np.uint64) for w, _ in some]
                win = [int(runs_hash(w, len(w))[0].view(np.int64)) for w in words_of]
                shingles = [_shingles(w).view(np.int64) for w, _ in some]
                yield pa.RecordBatch.from_arrays([pa.array([i for _, i in some], pa.string()), pa.array(win, pa.int64()), pa.array([w.tobytes() for w in words_of], pa.binary()), pa.array(shingles, pa.list_(pa.int64()))], ["item_id", "win", "words", "shingles"])

    return items.select("item_id", "text").mapInArrow(cut, "item_id string, win long, words binary, shingles array<long>")


def _doc_shingles(docs: DataFrame, sizes: list[int], places: bool) -> DataFrame:
    """shingle and, with places, digest and start of each; else how many a batch has."""

    def cut(batches):
        for batch in batches:
            b, off = flatten(batch.column(0))
            digest = batch.column(1)
            for lo, hi in slices(off):
                keys, doc = _word_keys(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                first = np.searchsorted(doc, np.arange(hi - lo + 1))
                for n in sizes:
                    if len(keys) < n:
                        continue
                    at = np.flatnonzero(starts_within(doc, n))
                    own = runs_hash(keys, n)[at].view(np.int64)
                    if not places:
                        values, k = np.unique(own, return_counts=True)
                        yield pa.RecordBatch.from_arrays([pa.array(values), pa.array(k.astype(np.int64))], ["shingle", "n"])
                        continue
                    for some in np.split(np.arange(len(at)), range(65536, len(at), 65536)):
                        d = doc[at[some]]
                        yield pa.RecordBatch.from_arrays([pa.array(own[some]), digest.take(pa.array(lo + d)), pa.array(at[some] - first[d])], ["shingle", "digest", "at"])

    return docs.select("text", "digest").mapInArrow(cut, "shingle long, digest binary, at long" if places else "shingle long, n long")


def _joined(docs: DataFrame, items: DataFrame, window: int) -> DataFrame:
    """A benchmark beyond the bound: no task holds more of it than its own share."""
    docs = docs.withColumn("digest", F.unhex(F.sha2("text", 256)))
    cut = staged(_item_windows(items, window), "windows")
    wins = staged(cut.groupBy("win", "words").agg(F.first("shingles").alias("shingles")), "wins")
    sizes = sorted(min(SHINGLE, r["n"]) for r in wins.select((F.length("words") / 8).cast("int").alias("n")).distinct().collect())
    sizes = sorted(set(sizes))
    places = wins.select("win", "words", F.posexplode("shingles").alias("place", "shingle"))
    wanted = places.select("shingle").distinct()
    counts = _doc_shingles(docs, sizes, False).join(wanted, "shingle", "left_semi").groupBy("shingle").agg(F.sum("n").alias("n"))
    # a window with a shingle that no document has is in no document
    token = places.join(counts, "shingle", "left").groupBy("win", "words").agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "place", "shingle")).alias("t")).filter("t.n > 0")
    tokens = staged(token.select("win", "words", F.col("t.place").cast("long").alias("place"), F.col("t.shingle").alias("shingle")), "tokens")
    met = _doc_shingles(docs, sizes, True).join(tokens, "shingle").select("digest", (F.col("at") - F.col("place")).alias("start"), "win", "words").filter("start >= 0").distinct()
    met = staged(met, "met")
    texts = docs.select("digest", "text").join(met.select("digest").distinct(), "digest", "left_semi").dropDuplicates(["digest"])
    deal = F.pmod(F.xxhash64("digest"), F.lit(4 * max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))))).alias("deal")

    def verify(left: pa.Table, right: pa.Table) -> pa.Table:
        out: dict[str, list] = {"digest": [], "n_hit": [], "wins": [], "hits": []}
        right = right.combine_chunks()
        by: dict[bytes, list[int]] = {}
        for k, d in enumerate(right["digest"].to_pylist()):
            by.setdefault(d, []).append(k)
        start, win = right["start"].to_numpy(), right["win"].to_numpy()
        for d, text in zip(left["digest"].to_pylist(), left["text"].to_pylist(), strict=True):
            keys, _ = _word_keys(*flatten(pa.array([text], pa.string())))
            edge, found = np.zeros(len(keys) + 1, np.int64), set()
            mine = by.get(d, [])
            for k, data in zip(mine, right["words"].take(pa.array(mine, pa.int64())).to_pylist(), strict=True):
                words_of = np.frombuffer(data, np.uint64)
                at, end = int(start[k]), int(start[k]) + len(words_of)
                if end <= len(keys) and (keys[at:end] == words_of).all():
                    found.add(int(win[k]))
                    edge[at] += 1
                    edge[end] -= 1
            hit = np.cumsum(edge)[:-1] > 0
            at = np.diff(np.concatenate(([0], hit.view(np.int8), [0])))
            out["digest"].append(d)
            out["n_hit"].append(int(hit.sum()))
            out["wins"].append(sorted(found))
            out["hits"].append([{"start": int(x), "end": int(y)} for x, y in zip(np.flatnonzero(at == 1), np.flatnonzero(at == -1), strict=True)])
        kinds = (pa.binary(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))
        return pa.table({c: pa.array(v, kind) for (c, v), kind in zip(out.items(), kinds, strict=True)})

    verified = texts.withColumn("deal", deal).groupBy("deal").cogroup(met.withColumn("deal", deal).groupBy("deal")).applyInArrow(verify, "digest binary, n_hit long, wins array<long>, hits array<struct<start:long,end:long>>")
    verified = staged(verified.filter("n_hit > 0"), "verified")
    ids = verified.select("digest", F.explode("wins").alias("win")).join(cut.select("win", "item_id").distinct(), "win").groupBy("digest").agg(F.array_sort(F.collect_set("item_id")).alias("items"))
    found = verified.select("digest", "n_hit", "hits").join(ids, "digest")
    empty = F.array().cast("array<struct<start:long,end:long>>")
    return _word_counts(docs).join(found, "digest", "left").select("doc_id", "digest", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items"), F.coalesce("hits", empty).alias("hits"))


def _word_counts(docs: DataFrame) -> DataFrame:
    def count(batches):
        for batch in batches:
            b, off = flatten(batch.column(0))
            n = []
            for lo, hi in slices(off):
                _, doc = _word_keys(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                n += np.bincount(doc, minlength=hi - lo).tolist()
            yield pa.RecordBatch.from_arrays([batch.column(1), batch.column(2), pa.array(n, pa.int64())], ["doc_id", "digest", "n_words"])

    return docs.select("text", "doc_id", "digest").mapInArrow(count, "doc_id long, digest binary, n_words long")


def _scan(docs: DataFrame, index: Index) -> DataFrame:
    packed = docs.sparkSession.sparkContext.broadcast(zlib.compress(pickle.dumps(index), 1))

    def scan(batches):
        own = pickle.loads(zlib.decompress(packed.value))
        for batch in batches:
            b, off = flatten(batch.column(1))
            n_words, n_hit, items, hits = [], [], [], []
            for lo, hi in slices(off):
                keys, doc = _word_keys(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                start, win = own.find(keys, doc)
                edge = np.zeros(len(keys) + 1, np.int64)
                np.add.at(edge, start, 1)
                np.add.at(edge, start + own.length[win] if len(win) else start, -1)
                hit = np.cumsum(edge)[:-1] > 0
                first = np.searchsorted(doc, np.arange(hi - lo + 1))
                n_words += np.diff(first).tolist()
                n_hit += np.bincount(doc, weights=hit, minlength=hi - lo).astype(np.int64).tolist()
                mine: list[set[str]] = [set() for _ in range(hi - lo)]
                spans: list[list[dict]] = [[] for _ in range(hi - lo)]
                for d, w in set(zip(doc[start].tolist(), win.tolist(), strict=True)):
                    mine[d].update(own.items[w])
                for d in np.unique(doc[start]).tolist():
                    at = np.diff(np.concatenate(([0], hit[first[d] : first[d + 1]].view(np.int8), [0])))
                    spans[d] = [{"start": int(x), "end": int(y)} for x, y in zip(np.flatnonzero(at == 1), np.flatnonzero(at == -1), strict=True)]
                items += [sorted(x) for x in mine]
                hits += spans
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(items, pa.list_(pa.string())), pa.array(hits, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))], ["doc_id", "digest", "n_words", "n_hit", "items", "hits"])

    return docs.select("doc_id", "text", F.unhex(F.sha2("text", 256)).alias("digest")).mapInArrow(scan, _RESULT)


def contaminated() -> F.Column:
    return (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))


def op8_prefix_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_benchmark_passages(table(prepare(spark), sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), contaminated().alias("contaminated"))


_LOWERED = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = f"regexp_extract_all({_LOWERED}, '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
OP8_SQL = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT item_id::VARCHAR AS item, {_WORDS} AS w FROM benchmark WHERE item_id IS NOT NULL),
bw AS (SELECT DISTINCT item, least(13, len(w)) AS n, array_to_string(w[i : i + least(13, len(w)) - 1], ' ') AS win
       FROM b, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS t(i) WHERE len(w) > 0),
ns AS (SELECT DISTINCT n FROM bw),
dw AS (SELECT doc_id, n, i, array_to_string(w[i : i + n - 1], ' ') AS win FROM d, ns, unnest(range(1, len(w) - n + 2)) AS t(i) WHERE len(w) >= n),
hits AS (SELECT doc_id, i, dw.n, item FROM dw JOIN bw ON dw.win = bw.win AND dw.n = bw.n),
words AS (SELECT DISTINCT doc_id, p FROM hits, unnest(range(i, i + n)) AS t(p)),
counted AS (SELECT doc_id, count(*) AS n_hit FROM words GROUP BY doc_id),
found AS (SELECT doc_id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM hits GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, (coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w)) AS contaminated
FROM d LEFT JOIN counted USING (doc_id) LEFT JOIN found USING (doc_id)
"""
