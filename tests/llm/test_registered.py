"""The registered queries that SQL can't express, over a whole table."""

import hashlib
import zlib

import numpy as np
import pyarrow.parquet as pq
import pytest

from reelgraph.llm import lz_fingerprint as lz
from reelgraph.llm.registry import QUERIES
from reelgraph.llm.tokens import Encoder, vocabulary


@pytest.fixture(scope="module")
def documents(sf):
    rows = pq.read_table(f"{sf}/documents.parquet").to_pylist()
    return sorted(rows, key=lambda r: r["doc_id"])


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def ids_of(row):
    return Encoder.of(vocabulary()).tokenizer.encode(row["text"] or "", add_special_tokens=False).ids


def remainder(doc_id, n):
    return zlib.crc32(str(doc_id).encode()) % n


def test_fingerprints(spark, sf, documents):
    got = {r.doc_id: r for r in QUERIES["op4_lz_fingerprint"](spark, sf).collect()}
    assert len(got) == len(documents)
    for k, row in enumerate(documents):
        text, other = row["text"] or "", documents[(k + 1) % len(documents)]["text"] or ""
        edited = text[: len(text) - len(text) // 2] + other[: len(text) // 2]
        r, (a, e, o) = got[row["doc_id"]], map(lz.fingerprint, (text, edited, other))
        assert (r.n_chars, r.edited_sha256) == (len(text), hashlib.sha256(edited.encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint) == (lz.as_text(a), lz.as_text(e))
        assert (r.near_edited, r.near_next) == (lz.likeness(a, e), lz.likeness(a, o))


def test_token_files(spark, sf, documents):
    got = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in QUERIES["op6_token_files"](spark, sf).collect()}
    start, want = 0, {}
    for row in documents:
        ids = [*ids_of(row), 2]
        want[row["doc_id"]] = (start, len(ids), crc(ids))
        start += len(ids)
    assert got == want


def test_packing(spark, sf, documents):
    pieces = QUERIES["op7_vector_packing"](spark, sf).collect()
    of, by = {}, {}
    for p in pieces:
        of.setdefault(p.doc_id, []).append(p)
        by.setdefault(p.sequence_id, []).append(p)
    assert len(of) == len(documents)
    for row in documents:
        ids, at = [*ids_of(row), 1], 0
        for p in sorted(of[row["doc_id"]], key=lambda p: p.start):
            assert (p.start, p.doc_tokens, p.ids_crc32) == (at, len(ids), crc(ids[at : at + p.length]))
            at += p.length
        assert at == len(ids)
    for seq in by.values():
        seq.sort(key=lambda p: p.offset)
        ends = np.cumsum([p.length for p in seq])
        assert [p.offset for p in seq] == [0, *ends[:-1].tolist()] and ends[-1] <= 2048
    total = sum(p.length for p in pieces)
    assert len(by) * 2048 - total < 0.02 * total


def test_languages(spark, sf, documents):
    got = {r.doc_id: r for r in QUERIES["op9_language_id"](spark, sf).collect()}
    assert len(got) == len(documents)
    right = []
    for row in documents:
        r = got[row["doc_id"]]
        assert r.held_out == (remainder(row["doc_id"], 4) == 2) and 0 <= r.score <= 1
        if not any(c.isalpha() for c in row["text"] or ""):
            assert r.lang_pred == "und"
        elif r.held_out and row["lang"] is not None:
            right.append(r.lang_pred == row["lang"])
    assert len(right) > 20 and np.mean(right) > 0.95


def test_toxicity(spark, sf, documents):
    got = {r.doc_id: r for r in QUERIES["op10_toxicity_fm"](spark, sf).collect()}
    assert len(got) == len(documents)
    for row in documents:
        r = got[row["doc_id"]]
        assert r.held_out == (remainder(row["doc_id"], 3) == 1)
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7)


def test_toxicity_on_documents_that_it_has_not_learnt(spark):
    folder = "/root/testdata/sf0.1"
    toxic = {r["doc_id"]: r["toxic"] for r in pq.read_table(f"{folder}/labels.parquet").to_pylist()}
    held = [(r.predicted, toxic[r.doc_id]) for r in QUERIES["op10_toxicity_fm"](spark, folder).filter("held_out").collect() if toxic.get(r.doc_id) is not None]
    caught, said, real = sum(p and y for p, y in held), sum(p for p, _ in held), sum(y for _, y in held)
    print("held out:", len(held), "precision", caught / said, "recall", caught / real)
    assert real > 20 and caught > 0.9 * said and caught > 0.7 * real
