"""Suffix arrays by refinement of unsorted groups, and common prefixes of neighbours."""

from __future__ import annotations

import numpy as np

U = np.uint64


def pack_bytes(b: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on, big-endian; beyond the end: zero."""
    padded = np.zeros(len(b) + 8, np.uint8)
    padded[: len(b)] = b
    key = np.zeros(len(b), np.uint64)
    for k in range(8):
        key |= padded[k : k + len(b)].astype(np.uint64) << U(56 - 8 * k)
    return key


def pack_symbols(x: np.ndarray, bits: int) -> tuple[np.ndarray, int]:
    """As many symbols from each place on as 64 bits hold, and that number."""
    h = max(1, 64 // bits)
    padded = np.zeros(len(x) + h, np.uint64)
    padded[: len(x)] = x
    key = np.zeros(len(x), np.uint64)
    for k in range(h):
        key |= padded[k : k + len(x)] << U(bits * (h - 1 - k))
    return key, h


def suffix_array(key: np.ndarray, h: int, bits: int, ends: np.ndarray) -> np.ndarray:
    """Larsson-Sadakane refinement: sort by ``h`` symbols, then double ``h``
    inside those groups only that are not yet single suffixes. ``key`` holds the
    ``h`` symbols, of ``bits`` bits each, from each place on.

    ``ends`` are the places of separators, the last place among them. A
    separator's symbol occurs nowhere else, and each separator differs from all
    others (the earlier is the smaller), so no order reaches across one.
    """
    n, key = len(key), key.copy()
    near = np.zeros(n, bool)
    for k in range(h - 1, -1, -1):
        at = ends[ends >= k] - k
        near[at] = True
        key[at] &= ~U(0) << U(bits * (h - 1 - k))
    order = np.argsort(key)
    # within h symbols of a separator: single groups, in order of place
    slots = np.flatnonzero(near[order])
    sub = order[slots]
    order[slots] = sub[np.lexsort((sub, key[sub]))]
    ordered = key[order]
    new = np.ones(n, bool)
    new[1:] = (ordered[1:] != ordered[:-1]) | near[order[1:]]
    where = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.empty(n, np.int64)
    rank[order] = where
    slots = _open(new, np.arange(n))
    while len(slots):
        sub = order[slots]
        both = (rank[sub].astype(np.uint64) << U(32)) | rank[sub + h].astype(np.uint64)
        by = np.argsort(both)
        both, sub = both[by], sub[by]
        order[slots] = sub
        new = np.ones(len(slots), bool)
        new[1:] = both[1:] != both[:-1]
        rank[sub] = slots[np.maximum.accumulate(np.where(new, np.arange(len(slots)), 0))]
        slots = _open(new, slots)
        h *= 2
    return order


def _open(new: np.ndarray, slots: np.ndarray) -> np.ndarray:
    """Slots of groups of two or more."""
    last = np.ones(len(new), bool)
    last[:-1] = new[1:]
    return slots[~(new & last)]


def common_prefixes(key: np.ndarray, sa: np.ndarray, most: int, ends: np.ndarray) -> np.ndarray:
    """Kasai's pass: bytes that each suffix shares with the one before it in the
    suffix array, counted up to ``most``; result by place in the array.

    The text is walked in stretches at once, one numpy lane each; within a lane
    the next suffix starts from the length of the one before, less one. ``key``
    is that of :func:`pack_bytes`. Lengths past a separator mean nothing.
    """
    n = len(sa)
    before = np.full(n, -1, np.int64)
    before[sa[1:]] = sa[:-1]
    lane = max(64, min(1024, n // 256 + 1))
    heads = np.arange(0, n, lane)
    plcp = np.zeros(n, np.int64)
    fresh = np.zeros(n, bool)
    fresh[np.minimum(ends + 1, n - 1)] = True
    length = np.zeros(len(heads), np.int64)
    for step in range(lane):
        i = heads + step
        i = i[i < n]
        length = np.maximum(length[: len(i)] - 1, 0)
        length[fresh[i]] = 0
        j = before[i]
        length[j < 0] = 0
        live = np.flatnonzero((j >= 0) & (length < most))
        while len(live):
            at = length[live]
            x, y = i[live] + at, j[live] + at
            inside = (x < n) & (y < n)
            diff = key[np.minimum(x, n - 1)] ^ key[np.minimum(y, n - 1)]
            same = inside & (diff == 0)
            part = live[inside & (diff != 0)]
            if len(part):
                length[part] += _leading_bytes(diff[inside & (diff != 0)])
            live = live[same]
            length[live] += 8
            live = live[length[live] < most]
        plcp[i] = np.minimum(length, most)
    return plcp[sa]


def _leading_bytes(diff: np.ndarray) -> np.ndarray:
    """Zero bytes before the first that differs."""
    out = np.zeros(len(diff), np.int64)
    for k in range(1, 8):
        out += diff < (U(1) << U(64 - 8 * k))
    return out
