"""FM-index over a shard of documents, as numpy arrays: suffix array, wavelet matrix, sampled positions."""

from __future__ import annotations

import numpy as np

from hopindex.llm.common import runs


def suffix_array(rank: np.ndarray) -> np.ndarray:
    """Start positions in suffix order; every document's end must hold a value of its own.

    Prefix doubling that sorts only what is still tied. Two suffixes of equal first h symbols have
    not reached an end, so position + h never leaves the text.
    """
    n = len(rank)
    if n == 0:
        return np.zeros(0, np.int64)
    kind = np.int32 if max(n, int(rank.max()) + 1) < 1 << 31 else np.int64  # only keys need more
    rank = rank.astype(kind)
    key = rank.astype(np.int64)
    key *= int(rank.max()) + 1
    key[:-1] += rank[1:]
    order = np.argsort(key).astype(kind)
    slots, h = np.arange(n, dtype=kind), 2
    out = order.copy()
    key = key[order]
    while True:
        head = np.r_[True, key[1:] != key[:-1]]
        rank[order] = np.maximum.accumulate(np.where(head, slots, kind(0)))
        tied = ~(head & np.r_[head[1:], True])
        slots = slots[tied]
        if not len(slots):
            return out
        del key, head, tied
        order = out[slots]
        key = rank[order].astype(np.int64)
        key *= n
        key += rank[order + h]
        by = np.argsort(key).astype(kind)
        order, key = order[by], key[by]
        del by
        out[slots] = order
        h *= 2


class Bits:
    """A bit vector with rank: 64-bit words and the ones before each word."""

    def __init__(self, bits: np.ndarray):
        padded = np.zeros((len(bits) // 64 + 1) * 64, np.uint8)
        padded[: len(bits)] = bits
        self.words = np.packbits(padded, bitorder="little").view(np.uint64)
        ones = np.bitwise_count(self.words)
        self.before = np.cumsum(ones, dtype=np.int64) - ones

    def rank(self, at: np.ndarray) -> np.ndarray:
        """Ones in front of each position."""
        word, rest = at >> 6, (at & 63).astype(np.uint64)
        return self.before[word] + np.bitwise_count(self.words[word] & ((np.uint64(1) << rest) - np.uint64(1)))

    def get(self, at: np.ndarray) -> np.ndarray:
        return (self.words[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1)


class Wavelet:
    """Wavelet matrix: one bit vector per bit of the symbols, highest first."""

    def __init__(self, symbols: np.ndarray, alphabet: int):
        self.shifts = range(max(1, int(alphabet - 1).bit_length()) - 1, -1, -1)
        self.levels: list[tuple[Bits, int]] = []
        for shift in self.shifts:
            bit = (symbols >> shift) & 1
            self.levels.append((Bits(bit), int(len(bit) - bit.sum())))
            one = bit.astype(bool)
            symbols = np.concatenate([symbols[~one], symbols[one]])
        self.start = self._descend(np.zeros(alphabet, np.int64), np.arange(alphabet))

    def _descend(self, at: np.ndarray, symbols: np.ndarray) -> np.ndarray:
        for (bits, zeros), shift in zip(self.levels, self.shifts, strict=True):
            ones = bits.rank(at)
            at = np.where((symbols >> shift) & 1, zeros + ones, at - ones)
        return at

    def rank(self, symbols: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often each symbol stands in front of each position."""
        return self._descend(at, symbols) - self.start[symbols]

    def access(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The symbols at these positions and their ranks there."""
        symbol = np.zeros(len(at), np.int64)
        for bits, zeros in self.levels:
            bit, ones = bits.get(at).astype(np.int64), bits.rank(at)
            at = np.where(bit, zeros + ones, at - ones)
            symbol = symbol * 2 + bit
        return symbol, at - self.start[symbol]


class FMIndex:
    """symbols: words as 1..alphabet-1, with 0 closing every document. Every `sample`-th position and
    every first word of a document keeps its place in the text."""

    def __init__(self, symbols: np.ndarray, alphabet: int, sample: int = 8):
        n = len(symbols)
        close = symbols == 0
        ends = np.cumsum(close, dtype=symbols.dtype)
        order = suffix_array(np.where(close, ends - 1, symbols + ends[-1] if n else symbols))
        before = np.roll(symbols, 1)
        marked = np.r_[True, close[:-1]] | (np.arange(n) % sample == 0) if n else close
        self.n = n
        self.wavelet = Wavelet(before[order], alphabet)
        self.first = np.cumsum(np.bincount(symbols, minlength=alphabet)) - np.bincount(symbols, minlength=alphabet)
        self.marks = Bits(marked[order])
        self.sampled = order[marked[order]]

    def find(self, phrases: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Backward search of all phrases (rows, padded at the end): first row and row after the last."""
        low, high = np.zeros(len(phrases), np.int64), np.full(len(phrases), self.n, np.int64)
        live = np.flatnonzero(lengths > 0)
        for back in range(1, int(lengths.max(initial=0)) + 1):
            live = live[(lengths[live] >= back) & (low[live] < high[live])]
            if not len(live):
                break
            symbol = phrases[live, lengths[live] - back]
            both = self.wavelet.rank(np.r_[symbol, symbol], np.r_[low[live], high[live]])
            low[live] = self.first[symbol] + both[: len(live)]
            high[live] = self.first[symbol] + both[len(live) :]
        high[lengths <= 0] = 0
        return low, np.maximum(low, high)

    def locate(self, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(phrase, position) of every occurrence, by walking back to a sampled position."""
        which = np.repeat(np.arange(len(low)), high - low)
        row = np.repeat(low, high - low) + runs(high - low)
        place, walked = np.zeros(len(row), np.int64), 0
        live = np.arange(len(row))
        while len(live):
            at = row[live]
            done = self.marks.get(at).astype(bool)
            place[live[done]] = self.sampled[self.marks.rank(at[done])] + walked
            live = live[~done]
            symbol, rank = self.wavelet.access(row[live])
            row[live] = self.first[symbol] + rank
            walked += 1
        return which, place
