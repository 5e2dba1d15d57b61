"""Operator 10: toxicity by a factorization machine over hashed terms.

Terms of a text are its words (runs of letters, digits and non-ASCII, lowered)
and their beginnings of 4, 5 and 6 bytes, each hashed to 64 bits; a text is the
set of its terms. The machine adds a bias, a weight for each known term and, for
each pair of known terms, the product of their factor vectors; so terms that mean
something only together (an insult beside a mention of a group) count.

Learning uses at most ``rows`` labelled rows (those with the lowest fingerprints
of doc_id). Their terms are counted by label in Spark. Kept are the ``terms_kept``
with the largest likelihood ratio towards toxic rows, ``least`` at least, as many
towards other rows, and as many of pairs: of the ``pair_terms`` terms that stand in
most toxic rows, those pairs that tell the labels apart better than either term
alone does, by ``least`` and what chance gives among so many pairs. The machine is
fitted on the driver over those rows' known terms alone: all bounds are
parameters, so what reaches the driver doesn't grow with the corpus. Scoring reads
whole texts.

Edge cases: null or empty texts score the bias alone; labels of unknown or
several values count where they are 0 or 1; without rows to learn from every
score is 0; null doc_id counts as text ``''`` in the choice; repeated rows are
scored each; other columns don't matter.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..runtime import prepare, staged, table
from .language_id import fold
from .textnum import LOWER, NOT_ALNUM, U, byte_sums, flatten, slices, spans_hash, words

BEGINNINGS = (4, 5, 6)


def terms(b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Term hashes and their documents (repeats included)."""
    b = LOWER[b]
    s, e, doc = words(b, off, NOT_ALNUM)
    sums = byte_sums(b)
    out, owner = [spans_hash(sums, s, e)], [doc]
    for k in BEGINNINGS:
        long = e - s >= k
        out.append(spans_hash(sums, s[long], s[long] + k) ^ U(0xA5A5A5A5A5A5A5A5))
        owner.append(doc[long])
    return np.concatenate(out), np.concatenate(owner)


class Machine:
    """Bias, weights and factors of the known terms, in order of their hashes."""

    def __init__(self, known: np.ndarray, rank: int = 4, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.known = np.sort(known)
        self.bias = 0.0
        self.weight = np.zeros(len(known))
        self.factor = rng.normal(0, 0.02, (len(known), rank))

    def raw(self, doc: np.ndarray, term: np.ndarray, n: int) -> np.ndarray:
        """doc and term: one entry for each known term of each of n texts."""
        linear = np.bincount(doc, self.weight[term], n)
        pairs = np.zeros(n)
        for f in range(self.factor.shape[1]):
            v = self.factor[term, f]
            pairs += np.bincount(doc, v, n) ** 2 - np.bincount(doc, v * v, n)
        return self.bias + linear + 0.5 * pairs

    def fit(self, doc: np.ndarray, term: np.ndarray, y: np.ndarray, epochs: int = 60, rate: float = 0.1, shrink: float = 2e-4, batch: int = 512) -> Machine:
        """Logistic loss by Adagrad; doc is sorted."""
        n, rng = len(y), np.random.default_rng(11)
        begin = np.searchsorted(doc, np.arange(n + 1))
        squares = np.full(len(self.weight), 1e-6), np.full(self.factor.shape, 1e-6), np.array([1e-6])
        for _ in range(epochs):
            order = rng.permutation(n)
            for lo in range(0, n, batch):
                rows = order[lo : lo + batch]
                size = begin[rows + 1] - begin[rows]
                at = np.repeat(begin[rows] - np.cumsum(size) + size, size) + np.arange(size.sum())
                d, t = np.repeat(np.arange(len(rows)), size), term[at]
                slope = 1 / (1 + np.exp(-np.clip(self.raw(d, t, len(rows)), -30, 30))) - y[rows]
                g = slope.sum() / len(rows)
                squares[2][0] += g * g
                self.bias -= rate * g / math.sqrt(squares[2][0])
                if not len(t):
                    continue
                touched, place = np.unique(t, return_inverse=True)
                g = np.bincount(place, slope[d]) / len(rows) + shrink * self.weight[touched]
                squares[0][touched] += g * g
                self.weight[touched] -= rate * g / np.sqrt(squares[0][touched])
                for f in range(self.factor.shape[1]):
                    v = self.factor[t, f]
                    total = np.bincount(d, v, len(rows))
                    g = np.bincount(place, slope[d] * (total[d] - v)) / len(rows) + shrink * self.factor[touched, f]
                    squares[1][touched, f] += g * g
                    self.factor[touched, f] -= 0.3 * rate * g / np.sqrt(squares[1][touched, f])
        return self

    def find(self, b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Documents and places of their known terms, each once, by document."""
        if not len(self.known):
            z = np.zeros(0, np.int64)
            return z, z
        own, doc = terms(b, off)
        # a small table of the hashes' leading bits leaves out nearly all terms
        if not hasattr(self, "_seen"):
            self._seen = np.zeros(1 << 20, bool)
            self._seen[(self.known >> U(44)).astype(np.int64)] = True
        some = self._seen[(own >> U(44)).astype(np.int64)]
        own, doc = own[some], doc[some]
        at = np.minimum(np.searchsorted(self.known, own), len(self.known) - 1)
        hit = self.known[at] == own
        both = np.unique(doc[hit] * len(self.known) + at[hit])
        return both // len(self.known), both % len(self.known)


def _ratios(bad: np.ndarray, good: np.ndarray, all_bad: int, all_good: int) -> np.ndarray:
    """Log-likelihood ratio of presence against label, whichever way it leans."""
    n, out = bad + good, np.zeros(bad.shape)
    for seen, of, row in ((bad, n, all_bad), (good, n, all_good), (all_bad - bad, all_bad + all_good - n, all_bad), (all_good - good, all_bad + all_good - n, all_good)):
        out += 2 * seen * np.log(np.maximum(seen, 1) * (all_bad + all_good) / np.maximum(of * float(row), 1))
    return out


def pair_terms_of(has: np.ndarray, y: np.ndarray, least: float) -> np.ndarray:
    """Terms of telling pairs, best pair first. has: packed bits, a row a text."""
    width = has.shape[1] * 8
    both = np.zeros((2, width, width), np.float32)
    for mark in (0, 1):
        mine = has[y == mark]
        for lo in range(0, len(mine), 1024):
            x = np.unpackbits(mine[lo : lo + 1024], axis=1).astype(np.float32)
            both[mark] += x.T @ x
    all_good, all_bad = int((y == 0).sum()), int((y == 1).sum())
    alone = _ratios(np.diag(both[1]).astype(float), np.diag(both[0]).astype(float), all_bad, all_good)
    bound = least + 2 * np.log(max(1, width * (width - 1) // 2))
    gains, left, right = [np.zeros(0)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for lo in range(0, width, 128):
        gain = _ratios(both[1, lo : lo + 128].astype(float), both[0, lo : lo + 128].astype(float), all_bad, all_good) - np.maximum(alone[lo : lo + 128, None], alone)
        a, b = np.nonzero(gain >= bound)
        a, b = a[a + lo < b], b[a + lo < b]
        gains.append(gain[a, b])
        left.append(a + lo)
        right.append(b)
    order = np.argsort(-np.concatenate(gains), kind="stable")
    ends = np.stack((np.concatenate(left)[order], np.concatenate(right)[order]), axis=1).ravel()
    values, at = np.unique(ends, return_index=True)
    return values[np.argsort(at)]


def learn_toxicity(docs: DataFrame, labels: DataFrame, rows: int = 20_000, terms_kept: int = 4096, least: float = 9.0, rank: int = 4, pair_terms: int = 2048) -> Machine:
    """Fits on rows of docs that labels marks toxic 0 or 1."""
    marks = labels.filter("doc_id is not null and toxic in (0, 1)").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic"))
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id")).join(marks, "doc_id", "left_semi").distinct()
    chosen = ids.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    sample = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(marks.join(chosen, "doc_id")), "doc_id")
    sizes = {r["toxic"]: r["n"] for r in sample.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    bad, good = sizes.get(1, 0), sizes.get(0, 0)
    if not bad or not good:
        machine = Machine(np.zeros(0, np.uint64), rank)
        machine.bias = 30.0 if bad else -30.0
        return machine

    def each(batches):
        for batch in batches:
            b, off = flatten(batch.column(0))
            mark = batch.column(1).to_numpy()
            found: dict[int, list[np.ndarray]] = {0: [], 1: []}
            for lo, hi in slices(off):
                own, doc = terms(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                order = np.lexsort((own, doc))
                own, doc = own[order], doc[order]
                new = np.ones(len(own), bool)
                new[1:] = (own[1:] != own[:-1]) | (doc[1:] != doc[:-1])
                for y in (0, 1):
                    found[y].append(own[new & (mark[lo:hi][doc] == y)])
            for y, parts in found.items():
                values, n = np.unique(np.concatenate(parts) if parts else np.zeros(0, np.uint64), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(values.view(np.int64)), pa.array(n * (y == 0), pa.int64()), pa.array(n * (y == 1), pa.int64())], ["term", "good", "bad"])

    counts = sample.select("text", "toxic").mapInArrow(each, "term long, good long, bad long").groupBy("term").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad"))
    counts = staged(counts.filter("good + bad >= 2"), "terms")
    # log-likelihood ratio of a term that is oftener in rows of one label
    n_bad, n_good = F.col("bad"), F.col("good")
    ratio = 2 * (F.coalesce(n_bad * F.log(F.nullif(n_bad, F.lit(0)) * (bad + good) / (bad * (n_bad + n_good))), F.lit(0.0)) + F.coalesce(n_good * F.log(F.nullif(n_good, F.lit(0)) * (bad + good) / (good * (n_bad + n_good))), F.lit(0.0)))
    kept: set[int] = set()
    for likely in ((n_bad >= 2) & (n_bad * good > n_good * bad), (n_good >= 2) & (n_good * bad > n_bad * good)):
        best = counts.filter(likely).withColumn("ratio", ratio).filter(F.col("ratio") >= least).orderBy(F.desc("ratio"), "term").limit(terms_kept)
        kept |= {r["term"] % 2**64 for r in best.select("term").collect()}
    often = [r["term"] % 2**64 for r in counts.filter("bad >= 2").orderBy(F.desc("bad"), "term").limit(pair_terms).select("term").collect()]
    if often:
        tried = Machine(np.array(often, np.uint64), 1)
        sent = docs.sparkSession.sparkContext.broadcast(tried.known.tobytes())

        def present(batches):
            own = Machine(np.frombuffer(sent.value, np.uint64), 1)
            for batch in batches:
                b, off = flatten(batch.column(0))
                found = []
                for lo, hi in slices(off):
                    doc, term = own.find(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                    has = np.zeros((hi - lo, len(own.known)), bool)
                    has[doc, term] = True
                    found += [x.tobytes() for x in np.packbits(has, axis=1)]
                yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(found, pa.binary())], ["toxic", "has"])

        seen = sample.select("text", "toxic").mapInArrow(present, "toxic int, has binary").collect()
        has = np.frombuffer(b"".join(r["has"] for r in seen), np.uint8).reshape(len(seen), -1)
        kept |= set(tried.known[pair_terms_of(has, np.array([r["toxic"] for r in seen]), least)[:terms_kept]].tolist())
    machine = Machine(np.array(sorted(kept), np.uint64), rank)
    known = docs.sparkSession.sparkContext.broadcast(machine.known.tobytes())

    def features(batches):
        own = Machine(np.frombuffer(known.value, np.uint64), 1)
        for batch in batches:
            b, off = flatten(batch.column(0))
            found: list[list[int]] = []
            for lo, hi in slices(off):
                doc, term = own.find(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                found += [x.tolist() for x in np.split(term, np.searchsorted(doc, np.arange(1, hi - lo)))]
            yield pa.RecordBatch.from_arrays([batch.column(2), batch.column(1), pa.array(found, pa.list_(pa.int32()))], ["doc_id", "toxic", "terms"])

    data = sample.select("text", "toxic", "doc_id").mapInArrow(features, "doc_id long, toxic int, terms array<int>").collect()
    data.sort(key=lambda r: (r["doc_id"], r["toxic"], r["terms"]))
    term = np.array([t for r in data for t in r["terms"]], np.int64)
    doc = np.repeat(np.arange(len(data)), [len(r["terms"]) for r in data])
    return machine.fit(doc, term, np.array([r["toxic"] for r in data], np.float64))


def score_toxicity(docs: DataFrame, machine: Machine, into: str = "score") -> DataFrame:
    """All columns of docs, with the score (0 to 1) last; a column that has its
    name already is replaced."""
    docs = docs.select([c for c in docs.columns if c != into])
    packed = docs.sparkSession.sparkContext.broadcast(machine)
    others = docs.columns

    def score(batches):
        own = packed.value
        for batch in batches:
            b, off = flatten(batch.column(batch.num_columns - 1))
            out = []
            for lo, hi in slices(off):
                doc, term = own.find(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                out.append(1 / (1 + np.exp(-np.clip(own.raw(doc, term, hi - lo), -30, 30))))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(np.concatenate(out) if out else np.zeros(0))], [*others, into])

    # the scored text travels last, under a name that no column can have
    rows = docs.withColumn("\0text", F.coalesce(F.col("text").cast("string"), F.lit("")))
    return rows.mapInArrow(score, T.StructType([*docs.schema.fields, T.StructField(into, T.DoubleType())]))


def op10_toxicity_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(prepare(spark), sf_dir, "documents")
    machine = learn_toxicity(docs.filter(fold(3) != 1), table(spark, sf_dir, "labels"))
    slim = docs.select("doc_id", (fold(3) == 1).alias("held_out"), "text")
    # text is needed by name; it is dropped right after scoring
    return score_toxicity(slim, machine).select("doc_id", "held_out", "score", F.when(F.col("score") >= 0.7, 1).otherwise(0).alias("predicted"))
