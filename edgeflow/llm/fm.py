"""A compressed full-text index of word sequences: Burrows-Wheeler transform in a wavelet matrix, with matching statistics.

Sequences are separated by symbol 0, which no pattern holds. Suffixes are told
apart by as many symbols as patterns may have, so lengths are exact up to that.
"""

from __future__ import annotations

import numpy as np


class Bits:
    """A bit vector with constant-time rank."""

    def __init__(self, bits: np.ndarray):
        padded = np.zeros(-(-(len(bits) + 1) // 64) * 64, np.uint8)
        padded[: len(bits)] = bits
        self.words = np.packbits(padded, bitorder="little").view(np.uint64)
        self.before = np.concatenate(([0], np.cumsum(np.bitwise_count(self.words), dtype=np.int64)))[:-1].astype(np.int32)

    def rank(self, i: np.ndarray) -> np.ndarray:
        """Ones among the first i bits."""
        word, bit = i >> 6, (i & 63).astype(np.uint64)
        return self.before[word] + np.bitwise_count(self.words[word] & ((np.uint64(1) << bit) - np.uint64(1)))


class FMIndex:
    """What is kept: log2(symbols) bits of each position, a byte of each for what neighbours in order share, and minima of
    these over spans that double; the order itself, ranks and the text are dropped when it is built."""

    def __init__(self, text: np.ndarray, limit: int, owner: np.ndarray):
        """text: symbols with separators; owner: a number for each position (smaller is earlier); limit: pattern length to report."""
        if not 1 <= limit < 2**15:
            raise ValueError("limit has to lie from 1 to 32767")
        n, self.limit = len(text), limit
        ranks, span = [text.astype(np.int32)], 1
        order = np.argsort(text, kind="stable")
        while span < limit:
            after = np.zeros(n, np.int64)
            after[: max(0, n - span)] = ranks[-1][span:].astype(np.int64) + 1
            key = ranks[-1].astype(np.int64) * (int(ranks[-1].max(initial=0)) + 2) + after
            order = np.argsort(key, kind="stable")
            held = key[order]
            rank = np.empty(n, np.int32)
            rank[order] = np.concatenate(([0], np.cumsum(held[1:] != held[:-1])))
            ranks.append(rank)
            span *= 2
        shared = self._shared(order, ranks, n)
        del ranks
        #: Least numbers of symbols that neighbours in order share, over spans of 1, 2, 4 ... places; place i is that of i - 1 and i.
        self.least = [shared]
        while len(self.least[-1]) > 1 and 1 << len(self.least) <= n:
            step, last = 1 << (len(self.least) - 1), self.least[-1]
            self.least.append(np.minimum(last[:-step], last[step:]))
        fresh = shared < limit
        #: Suffixes that agree in their first `limit` symbols: their range, and the earliest owner of each range.
        self.opens = np.concatenate((np.flatnonzero(fresh), [n])).astype(np.int32)
        self.group = Bits(fresh)
        self.earliest = np.minimum.reduceat(owner[order], self.opens[:-1])
        bwt = text[order - 1].astype(np.int32)
        symbols = int(text.max(initial=0)) + 1
        self.n, self.symbols = n, symbols
        self.first = np.concatenate(([0], np.cumsum(np.bincount(text, minlength=symbols))))
        self.depth = max(1, int(symbols - 1).bit_length())
        self.levels, self.zeros = [], []
        for level in reversed(range(self.depth)):
            bits = (bwt >> level & 1).astype(np.uint8)
            self.levels.append(Bits(bits))
            self.zeros.append(int(n - bits.sum()))
            bwt = np.concatenate((bwt[bits == 0], bwt[bits == 1]))
        self.base = self._down(np.arange(symbols), np.zeros(symbols, np.int64))

    def _shared(self, order: np.ndarray, ranks: list[np.ndarray], n: int) -> np.ndarray:
        """Symbols (at most `limit`) that each suffix in order shares with the one before, separators apart; 0 for the first."""
        a, b = order[:-1].astype(np.int64), order[1:].astype(np.int64)
        out = np.zeros(max(0, n - 1), np.int32)
        for level in reversed(range(len(ranks))):
            x, y = a + out, b + out
            inside = (x < n) & (y < n)
            out += ((ranks[level][np.minimum(x, n - 1)] == ranks[level][np.minimum(y, n - 1)]) & inside).astype(np.int32) << level
        return np.concatenate(([0], np.minimum(out, self.limit)))[:n].astype(np.int16 if self.limit > 127 else np.int8)

    def _down(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        for level, (bits, zeros) in zip(reversed(range(self.depth)), zip(self.levels, self.zeros)):
            ones = bits.rank(at)
            at = np.where(symbol >> level & 1, zeros + ones, at - ones)
        return at

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ranges of the patterns with one symbol more in front."""
        start = self.first[symbol] - self.base[symbol]
        return start + self._down(symbol, lo), start + self._down(symbol, hi)

    def shorten(self, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Range of the first `limit` symbols of what begins at lo, and the earliest owner there."""
        group = self.group.rank(lo + 1) - 1
        return self.opens[group].astype(np.int64), self.opens[group + 1].astype(np.int64), self.earliest[group]

    def widen(self, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The next larger range of a shorter pattern, and its length: what the range's ends share with their neighbours."""
        shared = self.least[0]
        beyond = np.where(hi < self.n, shared[np.minimum(hi, self.n - 1)], 0)
        size = np.maximum(np.where(lo > 0, shared[lo], 0), beyond).astype(np.int64)
        for k in reversed(range(len(self.least))):  # on to the first place, on each side, that shares less
            low = self.least[k]
            back = lo - (1 << k)
            lo = np.where((back >= 0) & (low[np.clip(back + 1, 0, len(low) - 1)] >= size) & (lo > 0), back, lo)
            ahead = hi + (1 << k) <= self.n
            hi = np.where(ahead & (low[np.clip(hi, 0, len(low) - 1)] >= size) & (hi < self.n), hi + (1 << k), hi)
        whole = size == 0
        return np.where(whole, 0, lo), np.where(whole, self.n, hi), size

    def statistics(self, starts: np.ndarray, ends: np.ndarray, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For sequences text[start:end], streamed from their ends: matching length (at most limit) at each position of
        the text and the earliest owner of a match of full length there (or the largest integer).

        Symbols that the index doesn't have are negative or too large. Where a match can't go on it is shortened from
        its end to the longest that can.
        """
        length = np.zeros(len(text), np.int16)
        earliest = np.full(len(text), np.iinfo(np.int64).max)
        lanes = np.argsort(starts - ends, kind="stable")
        starts, at = starts[lanes], ends[lanes] - 1
        lo, hi, size = np.zeros(len(at), np.int64), np.full(len(at), self.n, np.int64), np.zeros(len(at), np.int64)
        while len(at := at[: int(np.searchsorted(-(at - starts + 1), 0, "left"))]):
            k = len(at)
            starts, lo, hi, size = starts[:k], lo[:k].copy(), hi[:k].copy(), size[:k].copy()
            symbol = text[at]
            known = (symbol > 0) & (symbol < self.symbols)
            lo[~known], hi[~known], size[~known] = 0, self.n, 0
            todo = np.flatnonzero(known)
            while len(todo):
                a, b = self.extend(symbol[todo], lo[todo], hi[todo])
                found = a < b
                done = todo[found]
                lo[done], hi[done], size[done] = a[found], b[found], size[done] + 1
                todo = todo[~found]
                hopeless = size[todo] == 0
                todo = todo[~hopeless]
                if len(todo):
                    lo[todo], hi[todo], size[todo] = self.widen(lo[todo], hi[todo])
            full = np.flatnonzero(size >= self.limit)
            if len(full):
                lo[full], hi[full], earliest[at[full]] = self.shorten(lo[full])
                size[full] = self.limit
            length[at] = size
            at = at - 1
        return length, earliest
