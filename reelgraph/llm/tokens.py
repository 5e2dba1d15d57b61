"""Token ids of whole texts by a public tokenizer file, through a cache of pieces.

The tokenizer drops white space, lowers, and splits what is left into runs of
letters, single digits and runs of other signs before it merges; so the ids of a
text are those of its pieces in order. Pieces of ASCII and common Latin letters
are cut and lowered in numpy; a word with anything else is one unit and goes to
the library whole. Only units that a worker hasn't met reach the library.
"""

from __future__ import annotations

import os

import numpy as np
import pyarrow as pa

from .textnum import LOWER, SPACE, byte_sums, flatten, slices, spans_hash, words

#: Units a worker remembers before it starts afresh.
MOST_UNITS = 400_000
#: 0 white space, 1 letters (also both bytes of a Latin letter), 2 digits, 3 other signs.
_CLASS = np.full(256, 3, np.int8)
_CLASS[SPACE] = 0
_CLASS[97:123] = _CLASS[65:91] = _CLASS[128:] = 1
_CLASS[48:58] = 2


def units(b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Lowered bytes; start, end and document of each unit; whether it is a plain piece."""
    s, e, doc = words(b, off)
    low, kind = LOWER[b], _CLASS[b]
    odd = b == 0x27
    if (b >= 0x80).any():
        lead = np.zeros(len(b), bool)
        lead[1:] = b[:-1] == 0xC3
        upper = lead & (b < 0x9F) & (b != 0x97)
        low[upper] += 0x20
        odd |= (b >= 0x80) & ((b != 0xC3) & ~lead | lead & ((b == 0x97) | (b == 0xB7)))
    odd[:-1] |= (b[:-1] == 0x3C) & (b[1:] == 0x7C)
    count = np.concatenate(([0], np.cumsum(odd)))
    whole = count[e] > count[s]
    first = (kind == 2) | (kind == 3)
    first[1:] = (kind[1:] != kind[:-1]) & (kind[1:] > 0) | (kind[1:] == 2)
    first[s] = True
    if whole.any():
        edge = np.zeros(len(b) + 1, np.int8)
        edge[s[whole]] += 1
        edge[e[whole]] -= 1
        inside = np.cumsum(edge[:-1]) > 0
        low[inside] = b[inside]
        first &= ~inside
        first[s] = True
    us = np.flatnonzero(first)
    word = np.searchsorted(s, us, side="right") - 1
    ue = np.minimum(np.append(us[1:], len(b)), e[word])
    return low, us, ue, doc[word], ~whole[word]


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    from reelgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """Encodes batches; one for each Python worker and file."""

    _made: dict[str, Encoder] = {}

    @classmethod
    def of(cls, path: str) -> Encoder:
        if path not in cls._made:
            cls._made[path] = cls(path)
        return cls._made[path]

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocab = self.tokenizer.get_vocab(with_added_tokens=True)
        self.size = max(vocab.values()) + 1
        self.last = np.zeros(self.size, bool)
        self.last[[i for token, i in vocab.items() if token.endswith("</w>")]] = True
        self.special = [t for t in vocab if t.startswith("<|")]
        self._forget()

    def _forget(self) -> None:
        self.place: dict[int, int] = {}
        self.flat = np.zeros(1 << 16, np.uint32)
        self.begin = np.zeros(1 << 14, np.int64)
        self.used = self.n = 0

    def _whole(self, word: str) -> list[int]:
        return self.tokenizer.encode(word, add_special_tokens=False).ids

    def _learn(self, keys: list[int], new: list[str], plain: list[bool]) -> None:
        found: list[list[int] | None] = [None] * len(new)
        joined = [k for k, p in enumerate(plain) if p]
        for lo in range(0, len(joined), 8192):
            some = joined[lo : lo + 8192]
            ids = self.tokenizer.encode(" ".join([new[k] for k in some]), add_special_tokens=False).ids
            ends = (np.flatnonzero(self.last[np.array(ids, np.int64)]) + 1).tolist()
            if len(ends) == len(some) and ends[-1] == len(ids):
                begin = 0
                for k, end in zip(some, ends, strict=True):
                    found[k] = ids[begin:end]
                    begin = end
        flat: list[int] = []
        begin = []
        for word, ids in zip(new, found, strict=True):
            flat += self._whole(word) if ids is None else ids
            begin.append(len(flat))
        self.place.update(zip(keys, range(self.n, self.n + len(new)), strict=True))
        while self.used + len(flat) > len(self.flat):
            self.flat = np.concatenate((self.flat, np.zeros_like(self.flat)))
        while self.n + len(new) + 1 > len(self.begin):
            self.begin = np.concatenate((self.begin, np.zeros_like(self.begin)))
        self.flat[self.used : self.used + len(flat)] = flat
        self.begin[self.n + 1 : self.n + 1 + len(new)] = np.array(begin, np.int64) + self.used
        self.used += len(flat)
        self.n += len(new)

    def encode(self, column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row, and n + 1 offsets."""
        b, off = flatten(column)
        ids, counts = [], []
        for lo, hi in slices(off):
            x, n = self._encode(b[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])
            ids.append(x)
            counts.append(n)
        counts = np.concatenate(counts) if counts else np.zeros(0, np.int64)
        return np.concatenate(ids) if ids else np.zeros(0, np.uint32), np.concatenate(([0], np.cumsum(counts)))

    def _encode(self, b: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if self.n > MOST_UNITS:
            self._forget()
        low, s, e, doc, plain = units(b, off)
        if not len(s):
            return np.zeros(0, np.uint32), np.zeros(len(off) - 1, np.int64)
        own = spans_hash(byte_sums(low), s, e)
        order = np.argsort(own)
        head = np.ones(len(own), bool)
        head[1:] = own[order[1:]] != own[order[:-1]]
        which = np.empty(len(own), np.int64)
        which[order] = np.cumsum(head) - 1
        first = order[head]
        keys = own[first].tolist()
        get, data = self.place.get, low.tobytes()
        at = np.array([get(k, -1) for k in keys], np.int64)
        new = np.flatnonzero(at < 0)
        if len(new):
            starts, ends = s[first[new]].tolist(), e[first[new]].tolist()
            self._learn([keys[k] for k in new.tolist()], [data[x:y].decode("utf-8", "replace") for x, y in zip(starts, ends, strict=True)], plain[first[new]].tolist())
            at[new] = np.arange(self.n - len(new), self.n)
        at = at[which]
        size = self.begin[at + 1] - self.begin[at]
        total = np.cumsum(size)
        ids = self.flat[np.repeat(self.begin[at] - total + size, size) + np.arange(total[-1])]
        return ids, np.bincount(doc, weights=size, minlength=len(off) - 1).astype(np.int64)
