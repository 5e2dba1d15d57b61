"""Whole batches of texts as numpy byte arrays: words, rolling fingerprints, window minima.

A text is its UTF-8 bytes. All separators used here are single ASCII bytes, so
splitting bytes equals splitting code points. Fingerprints are 64-bit: a
polynomial over random byte values modulo 2**64, then a bijective mixer.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
_BASE = 0x9E3779B97F4A7C15
_WORD_BASE = 0xD6E8FEB86659FD93
_VALUES = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.uint64) * U(2) + U(1)
#: Values that are worked on at once where whole arrays of temporaries would be large.
SLICE = 1 << 17
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}

SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: What does not belong to a word of lower-case letters, digits and non-ASCII.
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[0x00:0x30] = NOT_ALNUM[0x3A:0x61] = NOT_ALNUM[0x7B:0x80] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n, kept between calls."""
    have = _POWERS.get(base)
    if have is None or len(have[0]) < n:
        size = max(n, 1 << 16)
        up = np.full(size, U(base), np.uint64)
        up[0] = 1
        down = np.full(size, U(pow(base, -1, 2**64)), np.uint64)
        down[0] = 1
        have = _POWERS[base] = np.multiply.accumulate(up), np.multiply.accumulate(down)
    return have[0][:n], have[1][:n]


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> U(30))
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def flatten(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts and n + 1 offsets; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
        if isinstance(column, pa.ChunkedArray):
            column = pa.array([], pa.string())
    if column.null_count:
        column = pc.fill_null(column, "")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None or off[-1] == off[0]:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[off[0] : off[-1]], off - off[0]


def slices(offsets: np.ndarray, most: int = 1 << 20) -> list[tuple[int, int]]:
    """Row ranges of at most ``most`` bytes; a longer text stands alone, whole."""
    out, lo, n = [], 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, side="right")) - 1)
        out.append((lo, min(hi, n)))
        lo = out[-1][1]
    return out


def words(b: np.ndarray, off: np.ndarray, separators: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First byte, end and document of each maximal run without separators."""
    if not len(b):
        z = np.zeros(0, np.int64)
        return z, z, z
    inside = ~separators[b]
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    starts = off[:-1][off[:-1] < off[1:]]
    first[starts] = inside[starts]
    ends = off[1:][off[:-1] < off[1:]] - 1
    last[ends] = inside[ends]
    s = np.flatnonzero(first)
    return s, np.flatnonzero(last) + 1, np.searchsorted(off, s, side="right") - 1


def byte_sums(b: np.ndarray) -> np.ndarray:
    up, _ = powers(_BASE, len(b) + 1)
    out = np.zeros(len(b) + 1, np.uint64)
    np.take(_VALUES, b, out=out[1:], mode="clip")
    out[1:] *= up[: len(b)]
    return np.cumsum(out, out=out)


def grams_hash(b: np.ndarray, n: int) -> np.ndarray:
    """Fingerprint of each n consecutive bytes, as :func:`spans_hash` has it; beside
    the sums and the result only slices are held."""
    sums = byte_sums(b)
    _, down = powers(_BASE, len(sums))
    out = np.empty(max(0, len(b) - n + 1), np.uint64)
    for lo in range(0, len(out), SLICE):
        hi = min(len(out), lo + SLICE)
        out[lo:hi] = mix((sums[lo + n : hi + n] - sums[lo:hi]) * down[lo:hi])
    return out


def spans_hash(sums: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """Fingerprint of bytes s..e, the same wherever the bytes stand."""
    _, down = powers(_BASE, len(sums))
    return mix((sums[e] - sums[s]) * down[s])


def runs_hash(values: np.ndarray, n: int) -> np.ndarray:
    """Fingerprint of each n consecutive values (one for each start that has n)."""
    up, down = powers(_WORD_BASE, len(values) + 1)
    sums = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * up[:-1], out=sums[1:])
    k = max(0, len(values) - n + 1)
    return mix((sums[n : n + k] - sums[:k]) * down[:k] + U(n))


def window_min(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values, by doubling, slice by slice."""
    out = np.empty(max(0, len(h) - w + 1), h.dtype)
    step = max(SLICE, 4 * w)
    for lo in range(0, len(out), step):
        part, size = h[lo : lo + step + w - 1], 1
        while size * 2 <= w:
            part = np.minimum(part[:-size], part[size:])
            size *= 2
        out[lo : lo + step] = np.minimum(part[: len(part) - (w - size)], part[w - size :]) if w > size else part
    return out


def starts_within(doc: np.ndarray, n: int) -> np.ndarray:
    """Whether the n units from each start on belong to one document."""
    k = max(0, len(doc) - n + 1)
    return doc[:k] == doc[n - 1 : n - 1 + k]
