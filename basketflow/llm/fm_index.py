"""A compressed FM-index over words: suffix order, wavelet matrix of the Burrows-Wheeler transform, backward search.

Symbols are small whole numbers; 0 parts texts. Suffixes are sorted on their first ``depth`` symbols, which is enough for
patterns of up to ``depth`` symbols. Bits of the wavelet matrix are packed, with one count for every 64 of them. All searches
run for many patterns at once as numpy arrays.
"""

from __future__ import annotations

import numpy as np


class BitVector:
    """Packed bits with the number of ones before any place."""

    def __init__(self, bits: np.ndarray):
        n = len(bits) // 64 + 1
        padded = np.zeros(n * 64, dtype=np.uint8)
        padded[: len(bits)] = bits
        self.packed = np.packbits(padded, bitorder="little").view(np.uint64)
        self.before = np.zeros(n, dtype=np.uint32)
        np.cumsum(np.bitwise_count(self.packed[:-1]), out=self.before[1:], dtype=np.uint32)
        self.zeros = len(bits) - int(bits.sum())

    def rank(self, at: np.ndarray) -> np.ndarray:
        """Ones among the first ``at`` bits."""
        word = at >> 6
        mask = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[word].astype(np.int64) + np.bitwise_count(self.packed[word] & mask)


class WaveletMatrix:
    def __init__(self, symbols: np.ndarray, top: int):
        self.levels: list[BitVector] = []
        rest = symbols
        self.shifts = list(range(max(1, int(top).bit_length()) - 1, -1, -1))
        for shift in self.shifts:
            bits = (rest >> shift & 1).astype(bool)
            self.levels.append(BitVector(bits))
            rest = np.concatenate([rest[~bits], rest[bits]])

    def descend(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Where place ``at`` of the symbol's subsequence ends up below the last level."""
        for shift, level in zip(self.shifts, self.levels, strict=True):
            ones = level.rank(at)
            at = np.where(symbol >> shift & 1, level.zeros + ones, at - ones)
        return at


class FMIndex:
    def __init__(self, symbols: np.ndarray, depth: int):
        """``symbols``: all texts one after another, each followed by a 0."""
        self.n, self.depth = len(symbols), depth
        rank = symbols.astype(np.int64)
        top = int(rank.max(initial=0))
        self._ranks: list[np.ndarray] = []  # by the first 1, 2, 4, ... symbols
        width = 1
        while True:
            self._ranks.append(rank)
            if width >= depth:
                break
            tail = np.zeros(self.n, dtype=np.int64)
            tail[: max(0, self.n - width)] = rank[width:]
            _, rank = np.unique(rank * (int(rank.max(initial=0)) + 1) + tail, return_inverse=True)
            rank = rank.astype(np.int64)
            width *= 2
        self.suffixes = np.argsort(rank, kind="stable")
        self.last = np.where(self.suffixes > 0, symbols[self.suffixes - 1], 0).astype(np.int64)
        self.matrix = WaveletMatrix(self.last, top)
        counts = np.bincount(self.last, minlength=top + 1)
        self.first = np.concatenate([[0], np.cumsum(counts)])  # of the suffixes that start with a symbol
        self.floor = self.matrix.descend(np.arange(top + 1), np.zeros(top + 1, dtype=np.int64))
        self._lcp: np.ndarray | None = None
        self._classes: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def step(self, symbol: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Backward search by one symbol: the suffixes that start with it and go on as those in left..right."""
        k = len(symbol)
        both = self.matrix.descend(np.concatenate([symbol, symbol]), np.concatenate([left, right]))
        base = self.first[symbol] - self.floor[symbol]
        return base + both[:k], base + both[k:]

    @property
    def lcp(self) -> np.ndarray:
        """Symbols that a suffix shares with the one before it in order, up to the depth."""
        if self._lcp is None:
            got = np.zeros(self.n + 1, dtype=np.int64)
            if self.n > 1:
                a, b = self.suffixes[:-1].copy(), self.suffixes[1:].copy()
                common = np.zeros(self.n - 1, dtype=np.int64)
                for k in range(len(self._ranks) - 1, -1, -1):
                    for _ in range(2 if k == len(self._ranks) - 1 else 1):
                        inside = (a < self.n) & (b < self.n)
                        same = inside & (self._ranks[k][np.minimum(a, self.n - 1)] == self._ranks[k][np.minimum(b, self.n - 1)])
                        add = np.where(same, 1 << k, 0)
                        common, a, b = common + add, a + add, b + add
                got[1 : self.n] = np.minimum(common, self.depth)
            got[0] = got[self.n] = -1
            self._lcp = got
        return self._lcp

    def classes(self, length: int) -> tuple[np.ndarray, np.ndarray]:
        """(class of each place in suffix order, first place of each class and the total): equal first ``length`` symbols."""
        if length not in self._classes:
            new = self.lcp[: self.n] < length
            self._classes[length] = (np.cumsum(new) - 1, np.concatenate([np.flatnonzero(new), [self.n]]))
        return self._classes[length]

    def _widen(self, left: np.ndarray, right: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The largest ranges around left..right that share ``length`` symbols, by doubling over range minima."""
        if not hasattr(self, "_minima"):
            self._minima = [self.lcp]
            while 1 << len(self._minima) <= self.n:
                m, w = self._minima[-1], 1 << (len(self._minima) - 1)
                self._minima.append(np.minimum(m[:-w], m[w:]))
        for m, w in zip(reversed(self._minima), reversed([1 << k for k in range(len(self._minima))]), strict=True):
            at = left - w + 1
            go = (at >= 0) & (m[np.maximum(at, 0)] >= length)
            left = np.where(go, left - w, left)
            go = (right + w <= self.n + 1) & (m[np.minimum(right, len(m) - 1)] >= length) & (right <= len(m) - 1)
            right = np.where(go, right + w, right)
        return left, right

    def matching(self, texts: np.ndarray, starts: np.ndarray, ends: np.ndarray, most: int):
        """Matching statistics of texts (ranges of ``texts``; symbol -1: not in the index), capped at ``most``.

        Yields, from the last word of every text to its first, (texts' numbers, places in ``texts``, match lengths, left,
        right): the longest match that starts there and its range of suffixes. All texts move on together.
        """
        order = np.argsort(starts - ends, kind="stable")  # the longest first
        size = (ends - starts)[order]
        left, right, length = (np.zeros(len(order), dtype=np.int64) for _ in range(3))
        right += self.n
        for t in range(int(size.max(initial=0))):
            k = int(np.searchsorted(-size, -t, side="left"))  # texts longer than t
            at = ends[order[:k]] - 1 - t
            symbol = texts[at]
            lo, hi, n = left[:k], right[:k], length[:k]
            todo = np.arange(k)
            known = symbol > 0
            lo[~known], hi[~known], n[~known] = 0, self.n, 0
            todo = todo[known]
            new_lo, new_hi = lo.copy(), hi.copy()
            while len(todo):
                a, b = self.step(symbol[todo], lo[todo], hi[todo])
                found = a < b
                at_found = todo[found]
                new_lo[at_found], new_hi[at_found] = a[found], b[found]
                n[at_found] += 1
                todo = todo[~found]
                if len(todo):  # drop symbols at the right until something else follows
                    shorter = np.maximum(self.lcp[lo[todo]], self.lcp[hi[todo]])
                    stuck = shorter < 0  # the whole index was searched: the symbol is nowhere
                    gone = todo[stuck]
                    new_lo[gone], new_hi[gone], n[gone] = 0, self.n, 0
                    todo, shorter = todo[~stuck], shorter[~stuck]
                    lo[todo], hi[todo] = self._widen(lo[todo], hi[todo], shorter)
                    n[todo] = shorter
            over = np.flatnonzero(n > most)
            if len(over):
                of, begin = self.classes(most)
                c = of[new_lo[over]]
                new_lo[over], new_hi[over], n[over] = begin[c], begin[c + 1], most
            left[:k], right[:k], length[:k] = new_lo, new_hi, n
            yield order[:k], at, n.copy(), new_lo, new_hi
