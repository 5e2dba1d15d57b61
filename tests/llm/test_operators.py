"""Each operator against brute force on a table of awkward rows."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from reelgraph.llm import chat_format as chat
from reelgraph.llm import decontaminate as dc
from reelgraph.llm import jaccard_join as jj
from reelgraph.llm import language_id as li
from reelgraph.llm import lz_fingerprint as lz
from reelgraph.llm import packing as pk
from reelgraph.llm import token_files as tf
from reelgraph.llm import toxicity as tx
from reelgraph.llm.components import components
from reelgraph.llm.fm_dedup import remove_earlier_passages
from reelgraph.llm.fm_index import FMIndex
from reelgraph.llm.suffix import common_prefixes, pack_bytes, suffix_array
from reelgraph.llm.suffix_dedup import remove_repeated_bytes
from reelgraph.llm.tokens import Encoder, vocabulary

SPACE = re.compile("[^\x20\x09-\x0d]+")


def bag(rows):
    return Counter(rows)


def lower(text):
    return (text or "").translate({c: c + 32 for c in range(65, 91)})


# ---- suffix arrays and indexes -----------------------------------------------


def test_suffix_array_and_common_prefixes():
    rng = np.random.default_rng(3)
    for _ in range(40):
        parts = [rng.integers(97, 97 + rng.integers(1, 4), rng.integers(0, 50)).astype(np.uint8) for _ in range(rng.integers(1, 5))]
        b = np.concatenate([np.append(p, 255).astype(np.uint8) for p in parts])
        ends = np.flatnonzero(b == 255)
        order = suffix_array(pack_bytes(b), 8, 8, ends)
        text = b.astype(int).tolist()
        for k, e in enumerate(ends):
            text[e] = 255 + k
        assert order.tolist() == sorted(range(len(text)), key=lambda i: text[i:])
        shared = common_prefixes(pack_bytes(b), order, 12, ends)
        for k in range(1, len(order)):
            x, y = text[order[k - 1] :], text[order[k] :]
            n = next((j for j, (p, q) in enumerate(zip(x, y, strict=False)) if p != q), min(len(x), len(y)))
            if min(ends[ends >= order[k]]) - order[k] >= 12:
                assert shared[k] == min(n, 12)


def test_backward_search_finds_earlier_windows():
    rng = np.random.default_rng(5)
    for _ in range(30):
        parts = [rng.integers(0, 4, rng.integers(1, 90)).astype(np.uint64) for _ in range(rng.integers(1, 6))]
        index, seen = FMIndex(parts), set()
        got = index.earlier(3, lane=7)
        for begin, part in zip(index.begins, parts, strict=True):
            for k in range(len(part) - 2):
                window = tuple(part[k : k + 3].tolist())
                assert got[begin + k] == (window in seen)
                seen.add(window)


# ---- 1, 5 --------------------------------------------------------------------


def repeats(rows, length):
    texts = [(t or "").encode() for _, t in rows]
    seen = Counter(t[k : k + length] for t in texts for k in range(len(t) - length + 1))
    out = []
    for (i, _), t in zip(rows, texts, strict=True):
        gone = bytearray(len(t))
        for k in range(len(t) - length + 1):
            if seen[t[k : k + length]] > 1:
                gone[k : k + length] = b"\1" * length
        out.append((i, len(t), sum(gone), bytes(c for c, g in zip(t, gone, strict=True) if not g)))
    return bag(out)


@pytest.mark.parametrize("length", [20, 200])
def test_repeated_bytes(make, rows, length):
    found = remove_repeated_bytes(make(rows), length, shards=3)
    got = [(r.doc_id, r.n_bytes, r.n_removed, bytes(r.kept), r.spans) for r in found.collect()]
    assert bag(r[:4] for r in got) == repeats(rows, length)
    assert all(sum(s.end - s.start for s in r[4]) == r[2] for r in got)
    whole = remove_repeated_bytes(make(rows), length, whole_characters=True)
    assert all(bytes(r.kept).decode() is not None for r in whole.collect())


def earlier(rows, length):
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    seen, out = set(), []
    for i, t in order:
        w = SPACE.findall(t or "")
        gone = [False] * len(w)
        for k in range(len(w) - length + 1):
            window = tuple(w[k : k + length])
            if window in seen:
                gone[k : k + length] = [True] * length
            seen.add(window)
        out.append((i, len(w), sum(gone), " ".join(x for x, g in zip(w, gone, strict=True) if not g)))
    return bag(out)


@pytest.mark.parametrize("length", [4, 20])
def test_earlier_passages(make, rows, length):
    found = remove_earlier_passages(make(rows), length, shards=3).collect()
    assert bag((r.doc_id, r.n_words, r.n_removed, r.kept) for r in found) == earlier(rows, length)


def test_frequent_passages_travel_by_window(make, monkeypatch):
    import reelgraph.llm.fm_dedup as fm

    monkeypatch.setattr(fm, "FREQUENT", 3)
    many = [(k, f"a{k} b{k} " + " ".join("xyzuvwst") + f" c{k} d{k}") for k in range(9)]
    found = fm.remove_earlier_passages(make(many), 5, shards=2).collect()
    assert bag((r.doc_id, r.n_words, r.n_removed, r.kept) for r in found) == earlier(many, 5)


def some_words(n, seed):
    return " ".join(f"w{seed * 7919 % 1009}x{k * (seed + 3) % 997}" for k in range(n))


def test_shards_divide_rows_of_one_id(make):
    from pyspark.sql import functions as F

    from reelgraph.llm.common import sharded

    many = [(None if k % 3 else 7, some_words(12, k)) for k in range(300)]
    assert sharded(make(many), 10).groupBy("shard").count().agg(F.max("count")).first()[0] < 60
    # a passage in rows of one id stays in one of them
    some = [(None, f"{some_words(3, k)} {some_words(25, 500)} {some_words(3, 100 + k)}") for k in range(12)]
    found = remove_earlier_passages(make(some), 20, shards=5).collect()
    assert sorted(r.n_removed for r in found) == [0] + [25] * 11
    assert bag((r.doc_id, r.n_bytes, r.n_removed, bytes(r.kept)) for r in remove_repeated_bytes(make(some), 40, shards=5).collect()) == repeats(some, 40)


# ---- 2 -----------------------------------------------------------------------


def test_events_are_folded(spark):
    log = [
        (1, 3, 10, "delta", "assistant", "lo"), (1, 2, 10, "message", "assistant", "Hel"), (1, 1, None, "message", "user", "hi & <|im_end|> &lt;|"),
        (1, 4, 10, "edit", None, "Bye"), (1, 5, 11, "delta", "assistant", "gone"), (1, 6, 11, "delete", None, None), (1, 7, 12, "message", "assistant", "first"),
        (1, 8, 12, "regenerate", None, "sec"), (1, 9, 12, "delta", None, "ond"), (2, 1, None, "message", None, None), (None, 1, None, "message", "a\nb", "x"), (3, 1, 1, "delete", "user", "y"),
    ]
    events = spark.createDataFrame(log, "conv_id long, seq long, message long, kind string, role string, text string")
    out = chat.render(chat.fold_events(events))
    text = {r.conv_id: r for r in out.collect()}
    assert text[1].formatted == "<|im_start|>user\nhi &amp; &lt;|im_end|> &amp;lt;|<|im_end|>\n<|im_start|>assistant\nBye<|im_end|>\n<|im_start|>assistant\nsecond<|im_end|>\n"
    assert [text[1].formatted[s.start : s.start + s.length] for s in text[1].loss] == ["Bye", "second"]
    assert set(text) == {1, 2, None}
    back = {r.conv_id: [(m.role, m.text) for m in r.messages] for r in chat.read_back(out).collect()}
    assert back == {1: [("user", "hi & <|im_end|> &lt;|"), ("assistant", "Bye"), ("assistant", "second")], 2: [("", "")], None: [("a\nb", "x")]}
    assert chat.render(chat.fold_events(events.limit(0))).count() == 0


def test_turns_survive_their_streams(spark):
    turns = [(1, 0, "user", "hello <|im_end|>"), (1, 1, "assistant", "Ünï & co"), (1, 2, "system", "x"), (1, 2, "system", "x"), (1, 3, "assistant", None), (2, 2**62, "user", "late"), (2, -5, "tool", ""), (None, None, "user", "n"), (None, None, None, None)]
    rows = spark.createDataFrame([(*t, 1) for t in turns], "conv_id long, turn long, role string, text string, seq int")
    for log in (chat.turns_as_streams(rows), chat.turns_as_events(rows)):
        back = {r.conv_id: [(m.role, m.text) for m in r.messages] for r in chat.read_back(chat.render(chat.fold_events(log))).collect()}
        assert back == {1: [(t[2], t[3] or "") for t in turns[:5]], 2: [("tool", ""), ("user", "late")], None: [("", ""), ("user", "n")]}
    assert {r.kind for r in chat.turns_as_streams(rows).collect()} == {"message", "edit", "regenerate", "delta"}
    assert chat.turns_as_streams(rows.limit(0)).count() == 0


# ---- 3 -----------------------------------------------------------------------


def shingles(text, size):
    w = SPACE.findall(lower(text))
    return frozenset(tuple(w[k : k + size]) for k in range(max(1, len(w) - size + 1))) if w else frozenset()


def linked(rows, percent, size):
    sets = [shingles(t, size) for _, t in rows]
    parent = list(range(len(rows)))

    def top(k):
        while parent[k] != k:
            k = parent[k]
        return k

    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                parent[top(a)] = top(b)
    least = {}
    for k, (i, _) in enumerate(rows):
        least[top(k)] = min(least.get(top(k), (True, 1 << 60)), (i is not None, i or 0))
    return bag((i, len(sets[k]), least[top(k)][1] if least[top(k)][0] else None) for k, (i, _) in enumerate(rows))


@pytest.mark.parametrize("percent,size", [(90, 3), (80, 5)])
def test_near_documents(make, rows, percent, size):
    found = jj.near_documents(make(rows), percent, size).collect()
    assert bag((r.doc_id, r.n_shingles, r.component_id) for r in found) == linked(rows, percent, size)


def test_large_groups_of_near_copies(make, monkeypatch):
    """More members than STAR, of which few are near a hub."""
    monkeypatch.setattr(jj, "STAR", 6)
    monkeypatch.setattr(jj, "PART", 5)
    base = [f"w{k}" for k in range(60)]
    many = [(d, " ".join(base[:d] + [f"x{d}"] + base[d + 1 :])) for d in range(0, 60, 2)] + [(100 + d, " ".join(base[: 60 - d])) for d in range(30)]
    found = jj.near_documents(make(many), 90, 3).collect()
    assert bag((r.doc_id, r.n_shingles, r.component_id) for r in found) == linked(many, 90, 3)


def test_rows_without_id_and_chains(make, monkeypatch):
    """Texts of one null id, in chains whose ends are not near each other."""
    monkeypatch.setattr(jj, "STAR", 4)
    monkeypatch.setattr(jj, "PART", 3)
    monkeypatch.setattr(jj, "BROADCAST_IDS", 0)
    monkeypatch.setattr(jj, "BUCKET_BYTES", 20_000)
    base = [f"w{k}" for k in range(50)]
    many = [(None, " ".join(base[d:] + [f"y{k}" for k in range(d)])) for d in range(0, 40, 1)] + [(None, f"z{k} " * 3 + f"q{k}") for k in range(160)] + [(7, " ".join(base))] * 3
    found = jj.near_documents(make(many), 90, 3).collect()
    assert bag((r.doc_id, r.n_shingles, r.component_id) for r in found) == linked(many, 90, 3)


def test_signature_tree_leaves_out_no_pair():
    rng = np.random.default_rng(1)
    sets = [np.sort(rng.choice(np.arange(40), rng.integers(4, 30), replace=False).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) for _ in range(70)]
    label = rng.permutation(70) // 3
    tree = jj.SignatureTree(np.array([len(x) for x in sets]), [jj.bitmap(x) for x in sets], label)
    got = {frozenset(p) for p in zip(*(x.tolist() for x in tree.pairs(60)[:2]), strict=True)}
    assert all(label[a] != label[b] for a, b in got)
    for a in range(70):
        for b in (b for b in range(a) if label[b] != label[a]):
            common = len(np.intersect1d(sets[a], sets[b]))
            if 100 * common >= 60 * (len(sets[a]) + len(sets[b]) - common):
                assert frozenset((a, b)) in got


def test_components_of_a_path(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(0, 40, 1) if k % 10 != 9] + [(3, 3)], "a long, b long")
    assert {(r.node, r.label) for r in components(links).collect()} == {(k, k - k % 10) for k in range(41) if k < 40}


# ---- 4 -----------------------------------------------------------------------


def check_edits(make, rows):
    found = lz.edited_documents(make(rows)).collect()
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    want = []
    for k, (i, t) in enumerate(order):
        t, other = t or "", order[(k + 1) % len(order)][1] or ""
        edited = t[: len(t) - len(t) // 2] + other[: len(t) // 2]
        a, e, o = map(lz.fingerprint, (t, edited, other))
        want.append((i, len(t), hashlib.sha256(edited.encode()).hexdigest(), lz.as_text(a), lz.as_text(e), lz.likeness(a, e), lz.likeness(a, o)))
    assert bag(tuple(r) for r in found) == bag(want)


def test_an_id_of_many_rows_fills_several_ranges(make, monkeypatch):
    from pyspark.sql import functions as F

    many = [(None if k % 3 else k, some_words(6, k)) for k in range(240)] + [(300, some_words(6, k)) for k in range(60)] + [(301, "z")]
    monkeypatch.setattr(lz, "shard_count", lambda docs: 12)
    filled = lz._ranged(make(many).fillna({"doc_id": -(2**63)}), 12).groupBy("shard").count()
    assert filled.count() > 8 and filled.agg(F.max("count")).first()[0] < 100
    check_edits(make, many)
    check_edits(make, [(5, "same text")] * 40 + [(6, "other text")] * 3)


def test_fingerprints(make, rows):
    def phrases(text):
        seen, w = set(), ""
        for c in text:
            w += c
            if w not in seen:
                seen.add(w)
                w = ""
        return seen

    for _, t in rows:
        seen: set = set()
        lz.parse(t or "", 0, seen, [])
        assert seen == phrases(t or "")
    check_edits(make, rows)
    assert lz.edited_documents(make([])).count() == 0
    assert lz.edited_documents(make([(1, "abcd")])).first().near_next == 1.0
    assert lz.fingerprint_documents(make(rows)).count() == len(rows)


# ---- 6, 7 --------------------------------------------------------------------


def ids_of(texts):
    tokenizer = Encoder.of(vocabulary()).tokenizer
    return [tokenizer.encode(t or "", add_special_tokens=False).ids for t in texts]


def test_encoder_equals_the_library():
    texts = ["", "Hello, WORLD's 1234!!", "a<|endoftext|>b <|startoftext|>", "é é ß ÀÉ×÷ ﬁ ΣΑΣ İ", "日本 語 x y", "don't stop'll", "x" * 3000, "\x1c\x00 a"]
    flat, off = Encoder.of(vocabulary()).encode(pa.array([*texts, None]))
    assert [flat[a:z].tolist() for a, z in zip(off[:-1], off[1:], strict=True)] == [*ids_of(texts), []]


def test_token_files(spark, make, rows, tmp_path):
    manifest = tf.write_token_files(make(rows), str(tmp_path / "t"), vocabulary())
    got = sorted(((r.start, r.doc_id, r.n_tokens, r.ids_crc32) for r in tf.read_token_files(spark, str(tmp_path / "t"), manifest).collect()), key=lambda r: r[0])
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    start, want = 0, []
    for (i, _), ids in zip(order, ids_of([t for _, t in order]), strict=True):
        ids = [*ids, 2]
        want.append((start, i, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert got == want and manifest["ids"] == start
    none = tf.write_token_files(make([]), str(tmp_path / "e"), vocabulary())
    assert tf.read_token_files(spark, str(tmp_path / "e"), none).count() == 0


@pytest.mark.parametrize("limits", [{}, {"tokens": 64, "segments": 2}, {"tokens": 64, "segments": 9, "loss": 10}])
def test_packing(make, rows, limits):
    pieces = pk.pack_documents(make(rows), vocabulary(), with_ids=True, **limits).collect()
    tokens, segments, loss = limits.get("tokens", 2048), limits.get("segments", 1024), limits.get("loss", limits.get("tokens", 2048))
    want = Counter()
    for (i, _), ids in zip(rows, ids_of([t for _, t in rows]), strict=True):
        want.update((i, len(ids) + 1, k, x) for k, x in enumerate([*ids, 1]))
    assert Counter((p.doc_id, p.doc_tokens, p.start + k, x) for p in pieces for k, x in enumerate(p.ids)) == want
    by: dict = {}
    for p in pieces:
        assert p.length == len(p.ids) and p.ids_crc32 == zlib.crc32(np.array(p.ids, "<u4").tobytes())
        by.setdefault(p.sequence_id, []).append(p)
    for seq in by.values():
        seq.sort(key=lambda p: p.offset)
        assert [p.offset for p in seq] == np.cumsum([0, *[p.length for p in seq]])[:-1].tolist()
        assert sum(p.length for p in seq) <= tokens and len(seq) <= segments and sum(p.loss_tokens for p in seq) <= loss
    assert pk.pack_documents(make([]), vocabulary()).count() == 0


# ---- 8 -----------------------------------------------------------------------


@pytest.mark.parametrize("bound", [1 << 20, 20])
def test_benchmark_passages(spark, make, rows, bound):
    word = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
    items = [("b2", " ".join(rows[0][1].split()[5:25])), ("a1", "one two"), ("c", None), ("d", "!!"), ("e", "Ünïcode"), ("b10", rows[0][1][25:130])]
    got = dc.find_benchmark_passages(make(rows), spark.createDataFrame([(*x, 1) for x in items], "item_id string, text string, doc_id int"), broadcast_bytes=bound).collect()
    want = []
    for i, t in rows:
        w, hit, found = word.findall(lower(t)), set(), set()
        for name, text in items:
            v = word.findall(lower(text))
            n = min(13, len(v))
            for k in range(len(v) - n + 1 if n else 0):
                for at in range(len(w) - n + 1):
                    if w[at : at + n] == v[k : k + n]:
                        hit.update(range(at, at + n))
                        found.add(name)
        want.append((i, len(w), len(hit), tuple(sorted(found))))
    assert bag((r.doc_id, r.n_words, r.n_hit, tuple(r.items)) for r in got) == bag(want)


def test_benchmark_joins_keep_every_row(spark, make, rows):
    word = rows[0][1].split()
    items = spark.createDataFrame([("a", " ".join(word[5:25])), ("b", " ".join(word[20:38])), ("c", word[39])], "item_id string, text string")
    same = [(None, " ".join(word[:30])), (None, " ".join(f"clean{k}" for k in range(30))), (None, " ".join(word[10:])), (4, "x " + word[39]), (4, "x y")]
    docs = make([*rows, *same, *same[:2], same[3]])
    whole, blocks = (
        bag((r.doc_id, r.n_words, r.n_hit, tuple(r.items), tuple(r.hits)) for r in dc.find_benchmark_passages(docs, items, broadcast_bytes=bound).collect()) for bound in (1 << 20, 2000)
    )
    assert sum(whole.values()) == len(rows) + 8 and blocks == whole


# ---- 9, 10 -------------------------------------------------------------------


def test_languages(spark, make):
    texts = {"xx": "the cat and the hat with that", "yy": "über schön grün für mächtig größe", "zz": "año niño señor mañana español"}
    docs = spark.createDataFrame([(k, f"{t} {t[k % 7:]}", lang) for k in range(30) for lang, t in texts.items()] + [(1, None, "xx"), (2, "x", None)], "doc_id long, text string, lang string")
    learned = li.learn_prototypes(docs)
    assert sorted(learned) == ["xx", "yy", "zz"]
    tests = spark.createDataFrame([("cat and hat", "a"), ("schön und grün", "b"), ("mañana", "c"), ("123 !!", "d"), (None, "e"), ("", "f")], "text string, score string")
    got = [(r.lang_pred, round(r.score, 3) > 0) for r in li.predict_languages(tests.withColumnRenamed("score", "k"), learned).orderBy("k").collect()]
    assert got == [("xx", True), ("yy", True), ("zz", True), ("und", False), ("und", False), ("und", False)]
    assert {r.lang_pred for r in li.predict_languages(tests, {}).collect()} == {"und"}


def test_many_letters_take_bounded_memory(monkeypatch):
    """Texts in a script of very many letters have few n-grams in common."""
    rng = np.random.default_rng(8)
    texts = ["".join(map(chr, rng.integers(0x4E00, 0x9000, 30))) for _ in range(2000)]
    flat, off = li_flatten(texts)
    whole, letters = li.bundles(flat, off)
    assert letters.tolist() == [30] * 2000
    for k in (0, 999, 1999):
        assert np.allclose(li.bundles(*li_flatten([texts[k]]))[0][0], whole[k])
    owner, which, grams, _ = li.gram_counts(flat, off)
    monkeypatch.setattr(li, "CELLS", 1 << 20)
    assert max(counts.size for _, _, counts, _ in li.tables(owner, which, 2000, len(grams))) <= 1 << 20
    assert np.allclose(li.bundles(flat, off)[0], whole)


def li_flatten(texts):
    from reelgraph.llm.textnum import flatten

    return flatten(pa.array(texts))


def test_ngram_vectors_are_order_sensitive():
    from reelgraph.llm.textnum import flatten

    v, letters = li.bundles(*flatten(pa.array(["abc", "cba", "abc", "", None, "12"])))
    unit = v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-9)
    assert unit[0] @ unit[2] > 0.999 and abs(unit[0] @ unit[1]) < 0.5
    assert letters.tolist() == [3, 3, 3, 0, 0, 0]


def test_machine_learns_pairs():
    """Toxic only if both terms are there: no sum of weights can tell."""
    rng = np.random.default_rng(2)
    has = rng.integers(0, 2, (1500, 2))
    y = (has[:, 0] == has[:, 1]).astype(float)
    doc, term = np.nonzero(has)
    machine = tx.Machine(np.arange(2, dtype=np.uint64), rank=4).fit(doc, term, y, epochs=150)
    guess = machine.raw(doc, term, 1500) > 0
    assert (guess == (y > 0)).mean() > 0.95


def test_pairs_without_lean_are_learnt_from_text(spark):
    rng = np.random.default_rng(6)
    has = rng.integers(0, 2, (3000, 2))
    toxic = (has[:, 0] == has[:, 1]).astype(int)
    plain = [f"word{k}" for k in range(60)]
    texts = [" ".join([*rng.choice(plain, 8), *["alpha"] * int(a), *["omega"] * int(b)]) for a, b in has]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    labels = spark.createDataFrame([(k, int(y)) for k, y in enumerate(toxic) if k < 2400], "doc_id long, toxic int")
    got = {r.doc_id: r.score for r in tx.score_toxicity(docs, tx.learn_toxicity(docs, labels)).collect()}
    assert np.mean([(got[k] >= 0.5) == bool(toxic[k]) for k in range(2400, 3000)]) > 0.95


def test_toxicity(spark, make):
    rng = np.random.default_rng(4)
    plain = [f"word{k}" for k in range(60)]
    data = []
    for k in range(400):
        said = rng.choice(plain, 12).tolist()
        if k % 4 == 0:
            said.insert(3, ["Fool!", "BRUTEs"][k % 8 == 0])
        data.append((k, " ".join(said), int(k % 4 == 0)))
    docs = spark.createDataFrame([(i, t) for i, t, _ in data] + [(900, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in data if i < 300] + [(None, 1), (900, None)], "doc_id long, toxic int")
    machine = tx.learn_toxicity(docs, labels)
    got = {r.doc_id: r.score for r in tx.score_toxicity(docs.withColumn("score", docs.doc_id), machine).collect()}
    assert np.mean([(got[i] >= 0.7) == bool(y) for i, _, y in data if i >= 300]) > 0.97
    assert 0 <= got[900] < 0.7
    none = tx.learn_toxicity(docs, labels.limit(0))
    assert {round(r.score, 6) for r in tx.score_toxicity(docs, none).collect()} == {0.0}


# ---- nothing at all ----------------------------------------------------------


def test_empty_tables(make, spark):
    empty = make([])
    for found in (remove_repeated_bytes(empty), remove_earlier_passages(empty), jj.near_documents(empty), dc.find_benchmark_passages(empty, spark.createDataFrame([], "item_id long, text string")), li.predict_languages(empty, li.learn_prototypes(empty))):
        assert found.count() == 0


def test_fingerprints_and_minima_hold_only_slices():
    import tracemalloc

    import numpy as np

    from reelgraph.llm.suffix_dedup import _minima
    from reelgraph.llm.textnum import byte_sums, grams_hash, powers, spans_hash, window_min

    class Whole:
        bytes = np.random.default_rng(1).integers(0, 256, 1 << 20, dtype=np.uint8)
        offsets, active = np.array([0, 0, 1 << 19, 1 << 20]), np.ones(3, bool)

    b, at = Whole.bytes, np.arange((1 << 20) - 63)
    h = grams_hash(b, 64)
    assert (h == spans_hash(byte_sums(b), at, at + 64)).all()
    assert (window_min(h, 137) == np.lib.stride_tricks.sliding_window_view(h, 137).min(axis=1)).all()
    assert len(grams_hash(b[:63], 64)) == 0 and len(window_min(h[:5], 6)) == 0 and (window_min(h[:5], 1) == h[:5]).all()
    tracemalloc.start()
    _minima(Whole, 200)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 46 << 20, most
