"""Operator 9: language by hyperdimensional profiles of letter n-grams.

Each letter has a random vector of +1 and -1. An n-gram binds its letters: the
vector of the letter ``k`` places before the last is rotated ``k`` times, and the
rotated vectors are multiplied. A document bundles (adds) its n-grams' vectors,
runs of other signs counting as one gap letter; a language's prototype bundles
its documents, each weighed by the length of its counts. The language whose prototype, less the
mean of all prototypes, has the largest cosine with the document is predicted.

A document's bundle is its n-gram counts times the n-grams' vectors, so batches
are one matrix product. Prototypes need one row for each language and partition.

Edge cases: null text, or text without letters, gives ``und`` and score 0; rows
without lang teach nothing; without any rows to learn from all is ``und``; null
doc_id counts as text ``''`` in the choice of rows to learn from; ties go to the
first language by name; repeated rows count each; other columns don't matter.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import prepare, table
from .textnum import flatten, slices

DIMENSIONS = 1024
GRAM = 3
#: Bytes of text in one matrix product.
SLICE = 1 << 20
#: Counts (4 bytes each) in one of its tables of texts by n-grams.
CELLS = 16 << 20
_LETTERS: dict[int, int] = {}
_VECTORS: dict[int, np.ndarray] = {}


def fold(remainders: int) -> Column:
    """crc32 of doc_id as text, modulo ``remainders``."""
    return F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), F.lit(remainders))


def letter_vector(code: int) -> np.ndarray:
    if code not in _VECTORS:
        _VECTORS[code] = np.random.default_rng([20240301, code]).integers(0, 2, DIMENSIONS).astype(np.int8) * 2 - 1
    return _VECTORS[code]


def _lowered(code: int) -> int:
    """The letter in lower case, or 0 (gap) for what is not a letter."""
    if code not in _LETTERS:
        c = chr(code)
        low = c.lower() if c.isalpha() else ""
        _LETTERS[code] = ord(low[0]) if low else 0
    return _LETTERS[code]


def tables(owner: np.ndarray, which: np.ndarray, n: int, n_grams: int):
    """First and end text, counts (texts by n-grams) and those n-grams, for stretches
    of texts of which the counts take CELLS at most, whatever the script; a single
    text has no more n-grams than letters."""
    step = max(1, CELLS // max(1, n_grams))
    for lo in range(0, n, step):
        hi = min(n, lo + step)
        a, z = np.searchsorted(owner, (lo, hi))
        if hi - lo == n:
            own, place = np.arange(n_grams), which
        else:
            own, place = np.unique(which[a:z], return_inverse=True)
        counts = np.bincount((owner[a:z] - lo) * len(own) + place, minlength=(hi - lo) * len(own)).reshape(hi - lo, len(own))
        yield lo, hi, counts.astype(np.float32), own


def gram_counts(b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Text and place of each n-gram, the distinct n-grams' letters, letters per text."""
    n = len(off) - 1
    lead = (b & 0xC0) != 0x80
    begin = np.concatenate(([0], np.cumsum(lead)))[off]
    points = np.frombuffer(b.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
    if len(points) != begin[-1]:
        raise ValueError("text is not UTF-8")
    seen = np.flatnonzero(np.bincount(points, minlength=1)) if len(points) else np.zeros(0, np.int64)
    alphabet, own = np.unique(np.array([*(_lowered(int(c)) for c in seen), 0], np.int64), return_inverse=True)
    code = np.zeros(int(seen.max()) + 1 if len(seen) else 1, np.int32)
    code[seen] = own[:-1]
    letters = code[points]
    doc = np.repeat(np.arange(n), np.diff(begin))
    is_letter = letters > 0
    count = np.bincount(doc[is_letter], minlength=n)
    keep = is_letter.copy()
    keep[1:] |= is_letter[:-1]
    letters, doc = letters[keep], doc[keep]
    # one gap before and after each text
    sizes = np.bincount(doc, minlength=n) + 2
    padded = np.zeros(int(sizes.sum()), np.int64)
    padded[np.arange(len(letters)) + 2 * doc + 1] = letters
    owner = np.repeat(np.arange(n), sizes)
    size = len(alphabet)
    gram = padded[: max(0, len(padded) - GRAM + 1)].copy()
    for k in range(1, GRAM):
        gram = gram * size + padded[k : k + len(gram)]
    ok = owner[: len(gram)] == owner[GRAM - 1 : GRAM - 1 + len(gram)]
    gram, owner = gram[ok], owner[: len(gram)][ok]
    grams, which = _distinct(gram, size**GRAM)
    places = [alphabet[(grams // size ** (GRAM - 1 - k)) % size] for k in range(GRAM)]
    return owner, which, np.stack(places, axis=1), count


class Bound:
    """Vectors of n-grams, kept by the worker; forgotten beyond ``most`` of them."""

    place: dict[tuple, int] = {}
    vectors = np.zeros((1024, DIMENSIONS), np.int8)
    most = 1 << 16

    @classmethod
    def of(cls, grams: np.ndarray) -> np.ndarray:
        keys = list(map(tuple, grams.tolist()))
        if len(cls.place) + len(keys) > max(cls.most, len(keys)):
            cls.place = {}
        for key in keys:
            if key not in cls.place:
                k = cls.place[key] = len(cls.place)
                if k >= len(cls.vectors):
                    cls.vectors = np.concatenate((cls.vectors, np.zeros_like(cls.vectors)))
                vector = letter_vector(key[-1]).copy()
                for back, c in enumerate(key[-2::-1], 1):
                    vector *= np.roll(letter_vector(c), back)
                cls.vectors[k] = vector
        return cls.vectors[[cls.place[key] for key in keys]].astype(np.float32)


def bundles(b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A vector for each text, and the number of its letters."""
    owner, which, grams, letters = gram_counts(b, off)
    out = np.zeros((len(off) - 1, DIMENSIONS), np.float32)
    for lo, hi, counts, own in tables(owner, which, len(off) - 1, len(grams)):
        for at in range(0, len(own), 8192):
            out[lo:hi] += counts[:, at : at + 8192] @ Bound.of(grams[own[at : at + 8192]])
    return out, letters


def _distinct(x: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    if most > 1 << 24:
        return np.unique(x, return_inverse=True)
    there = np.zeros(most, bool)
    there[x] = True
    values = np.flatnonzero(there)
    place = np.zeros(most, np.int32)
    place[values] = np.arange(len(values))
    return values, place[x]


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=-1, keepdims=True), 1e-12)


def learn_prototypes(docs: DataFrame) -> dict[str, np.ndarray]:
    """lang -> prototype, from all given rows with text and lang."""

    def add(batches):
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            b, off = flatten(batch.column(0))
            lang = batch.column(1).to_pylist()
            for lo, hi in slices(off, SLICE):
                owner, which, grams, _ = gram_counts(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                for x, y, counts, own in tables(owner, which, hi - lo, len(grams)):
                    counts, names = _unit(counts), np.array(lang[lo + x : lo + y])
                    present = sorted(set(names.tolist()))
                    shares = np.stack([counts[names == name].sum(axis=0) for name in present])
                    for at in range(0, len(own), 8192):
                        for name, vector in zip(present, shares[:, at : at + 8192] @ Bound.of(grams[own[at : at + 8192]]), strict=True):
                            total[name] = total.get(name, 0) + vector.astype(np.float64)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.string()), pa.array([v.tolist() for v in total.values()], pa.list_(pa.float64()))], ["lang", "v"])

    rows = docs.filter("text is not null and lang is not null").select("text", "lang").mapInArrow(add, "lang string, v array<double>")
    # one row for each language: positions are summed where they are
    summed = rows.select("lang", F.posexplode("v").alias("k", "x")).groupBy("lang", "k").agg(F.sum("x").alias("x")).groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("k", "x"))).alias("v"))
    return {r["lang"]: _unit(np.array([p["x"] for p in r["v"]])) for r in summed.collect()}


def predict_languages(docs: DataFrame, prototypes: dict[str, np.ndarray], sharpness: float = 12.0) -> DataFrame:
    """All columns of docs but text, with lang_pred and score: the softmax share
    of the best cosine, times ``sharpness``; columns of these names are replaced."""
    names = sorted(prototypes)
    matrix = np.stack([prototypes[n] for n in names]) if names else np.zeros((0, DIMENSIONS))
    if len(names) > 1:
        matrix = _unit(matrix - matrix.mean(axis=0))
    matrix = matrix.astype(np.float32).T
    others = [c for c in docs.columns if c not in ("text", "lang_pred", "score")]

    def predict(batches):
        for batch in batches:
            b, off = flatten(batch.column(0))
            best, score = [], []
            for lo, hi in slices(off, SLICE):
                found, letters = bundles(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
                if not names:
                    best += ["und"] * (hi - lo)
                    score += [0.0] * (hi - lo)
                    continue
                cosine = _unit(found) @ matrix
                top = cosine.argmax(axis=1)
                share = 1 / np.exp(sharpness * (cosine - cosine.max(axis=1, keepdims=True))).sum(axis=1)
                best += [names[t] if k else "und" for t, k in zip(top.tolist(), letters.tolist(), strict=True)]
                score += np.where(letters > 0, share, 0.0).astype(float).tolist()
            yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(best, pa.string()), pa.array(score, pa.float64())], [*others, "lang_pred", "score"])

    from pyspark.sql import types as T

    rows = docs.select(F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), *others)
    return rows.mapInArrow(predict, T.StructType([*rows.drop("text").schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())]))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(prepare(spark), sf_dir, "documents")
    prototypes = learn_prototypes(docs.filter(fold(4) != 2))
    return predict_languages(docs.select("text", "doc_id", (fold(4) == 2).alias("held_out")), prototypes)
