"""FM-index over symbols: bit-packed wavelet matrix of the Burrows-Wheeler string."""

from __future__ import annotations

import numpy as np

from .suffix import pack_symbols, suffix_array

U = np.uint64


class WaveletMatrix:
    """Ranks of symbols; each level is one bit for each place and counts by word."""

    def __init__(self, values: np.ndarray, bits: int):
        self.bits, self.words, self.counts, self.zeros = bits, [], [], []
        for level in range(bits - 1, -1, -1):
            bit = (values >> level) & 1 == 1
            packed = np.packbits(bit, bitorder="little")
            words = np.zeros(-(-len(bit) // 64) + 1, np.uint64)
            words.view(np.uint8)[: len(packed)] = packed
            self.words.append(words)
            self.counts.append(np.concatenate(([0], np.cumsum(np.bitwise_count(words), dtype=np.int64))))
            self.zeros.append(int(len(bit) - bit.sum()))
            values = np.concatenate((values[~bit], values[bit]))

    def follow(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Where place ``at`` leads on the path of its symbol."""
        for k in range(self.bits):
            word = at >> 6
            ones = self.counts[k][word] + np.bitwise_count(self.words[k][word] & ((U(1) << (at & 63).astype(np.uint64)) - U(1)))
            up = (symbol >> (self.bits - 1 - k)) & 1 == 1
            at = np.where(up, self.zeros[k] + ones, at - ones)
        return at


class FMIndex:
    """Index of stretches of symbols (0 to 2**31), apart from each other."""

    def __init__(self, stretches: list[np.ndarray]):
        sizes = np.array([len(x) for x in stretches])
        self.ends = np.cumsum(sizes + 1) - 1
        self.begins = self.ends - sizes
        alphabet, own = np.unique(np.concatenate(stretches), return_inverse=True)
        n = int(self.ends[-1]) + 1
        self.text = np.zeros(n, np.int64)  # 0 is the separator
        inside = np.ones(n, bool)
        inside[self.ends] = False
        self.text[inside] = own + 1
        bits = max(1, int(len(alphabet)).bit_length())
        key, h = pack_symbols(self.text.astype(np.uint64), bits)
        self.sa = suffix_array(key, h, bits, self.ends)
        self.wavelet = WaveletMatrix(self.text[self.sa - 1], bits)
        symbols = np.arange(len(alphabet) + 1)
        first = np.concatenate(([0], np.cumsum(np.bincount(self.text, minlength=len(symbols)))))[:-1]
        self.shift = first - self.wavelet.follow(symbols, np.zeros(len(symbols), np.int64))

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Interval of the pattern with one more symbol before it."""
        both = self.wavelet.follow(np.concatenate((symbol, symbol)), np.concatenate((lo, hi))) + np.concatenate((self.shift[symbol],) * 2)
        return both[: len(symbol)], both[len(symbol) :]

    def classes(self, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each place of the suffix array: first and end of the interval of
        suffixes with the same ``length`` symbols; and the least text place there."""
        n = len(self.sa)
        padded = np.concatenate((self.text, np.zeros(length, np.int64)))
        same = np.ones(n - 1, bool)
        for k in range(length):
            same &= padded[self.sa[1:] + k] == padded[self.sa[:-1] + k]
        head = np.flatnonzero(np.concatenate(([True], ~same)))
        size = np.diff(np.append(head, n))
        return np.repeat(head, size), np.repeat(head + size, size), np.repeat(np.minimum.reduceat(self.sa, head), size)

    def earlier(self, length: int, lane: int = 64) -> np.ndarray:
        """For each text place: whether its ``length`` symbols also start before.

        The stretches are streamed through the index from right to left: an
        interval grows by a symbol to the left, and once it stands for more than
        ``length`` symbols it is widened to those of its first ``length``; that
        is the matching statistic, cut at ``length``. Long stretches are streamed
        in parts that overlap.
        """
        lo_of, hi_of, least = self.classes(length)
        low, high = [], []  # window starts of each lane: low <= start < high
        counts = self.ends - self.begins - length + 1
        whole = np.flatnonzero(counts > 0)
        parts = -(-counts[whole] // lane)
        begin = np.repeat(self.begins[whole], parts) + lane * (np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts))
        low, high = begin, np.minimum(begin + lane, np.repeat(self.begins[whole] + counts[whole], parts))
        order = np.argsort(low - high)
        low, high = low[order], high[order]
        out = np.zeros(len(self.text), bool)
        n = len(self.text)
        lo, hi = np.zeros(len(low), np.int64), np.full(len(low), n, np.int64)
        steps = high - low + length - 1
        for step in range(int(steps[0]) if len(steps) else 0):
            live = int(np.searchsorted(-steps, -step, side="left"))
            at = high[:live] + length - 2 - step
            lo, hi = self.extend(self.text[at], lo[:live], hi[:live])
            if step >= length - 1:
                out[at] = least[lo] < at
                lo, hi = lo_of[lo], hi_of[lo]
        return out
