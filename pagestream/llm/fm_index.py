"""An FM-index over word ids: suffix array, wavelet matrix with block ranks, backward search, sampled positions."""

from __future__ import annotations

import numpy as np


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Order of the suffixes by prefix doubling; each round sorts only suffixes that are not told apart yet.

    A suffix's rank is the place where its group of equal prefixes begins, so ranks of settled groups stay.
    """
    n = len(symbols)
    order = np.argsort(symbols, kind="stable")
    rank = np.empty(n, dtype=np.int64)
    waiting, key, width = np.arange(n), symbols[order], 0
    while len(waiting):
        at = order[waiting]
        if width:
            ahead = at + width
            key = rank[at] * (n + 1) + np.where(ahead < n, rank[np.minimum(ahead, n - 1)] + 1, 0)
            turn = np.argsort(key)
            at, key = at[turn], key[turn]
            order[waiting] = at
        start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        lengths = np.diff(np.append(start, len(key)))
        rank[at] = np.repeat(waiting[start], lengths)
        waiting = waiting[np.repeat(lengths > 1, lengths)]
        width = max(1, 2 * width)
    return order


class Bits:
    """A bit sequence with ranks: 64 bits a word, and one count of the ones before each word."""

    def __init__(self, bits: np.ndarray) -> None:
        packed = np.zeros((len(bits) // 64 + 1) * 8, dtype=np.uint8)
        raw = np.packbits(bits, bitorder="little")
        packed[: len(raw)] = raw
        self.words = packed.view(np.uint64)
        self.before = np.concatenate([[0], np.cumsum(np.bitwise_count(self.words), dtype=np.int32)])

    def ones(self, end: np.ndarray) -> np.ndarray:
        """Ones before each position."""
        word = end >> 6
        low = self.words[word] & ((np.uint64(1) << (end & 63).astype(np.uint64)) - np.uint64(1))
        return self.before[word] + np.bitwise_count(low)


class WaveletMatrix:
    """Rank queries over a sequence of small integers, all vectorised."""

    def __init__(self, values: np.ndarray, largest: int) -> None:
        self.bits = max(1, int(largest).bit_length())
        self.levels: list[Bits] = []
        self.zeros: list[int] = []
        for level in range(self.bits - 1, -1, -1):
            bit = (values >> level) & 1 == 1
            self.levels.append(Bits(bit))
            below = values[~bit]
            self.zeros.append(len(below))
            values = np.concatenate([below, values[bit]])

    def rank(self, value: np.ndarray, end: np.ndarray) -> np.ndarray:
        """How often `value` occurs before position `end`, for arrays of both."""
        start = np.zeros_like(end)
        for k, (level, zeros) in enumerate(zip(self.levels, self.zeros, strict=True)):
            bit = (value >> (self.bits - 1 - k)) & 1 == 1
            a, b = level.ones(start), level.ones(end)
            start = np.where(bit, zeros + a, start - a)
            end = np.where(bit, zeros + b, end - b)
        return end - start


class FMIndex:
    """Index over `symbols` >= 0; 0 separates stretches and is never part of a pattern."""

    def __init__(self, symbols: np.ndarray, largest: int, sample: int = 16) -> None:
        if not len(symbols) or symbols[-1]:
            symbols = np.append(symbols, 0)
        n = len(symbols)
        # every separator is its own symbol, so no common prefix runs past a stretch
        is_gap = symbols == 0
        unique = np.where(is_gap, np.cumsum(is_gap) - 1, symbols + is_gap.sum())
        order = suffix_array(unique)
        self.last = symbols[order - 1]  # the symbol before each suffix; index -1 wraps round
        self.first = np.concatenate([[0], np.cumsum(np.bincount(symbols, minlength=largest + 1))])
        self.wavelet = WaveletMatrix(self.last, largest)
        marked = np.arange(n) % sample == 0
        marked |= np.concatenate([[True], is_gap[:-1]])  # starts of stretches, so that no walk leaves one
        self.sampled = marked[order]
        self.sampled_before = Bits(self.sampled)
        self.positions = order[self.sampled]

    def search(self, patterns: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Backward search of equally long patterns (one a row): indices that occur, and their row intervals."""
        alive = np.arange(len(patterns))
        symbol = patterns[:, -1]
        low, high = self.first[symbol], self.first[symbol + 1]
        for k in range(patterns.shape[1] - 2, -1, -1):
            there = high > low
            alive, low, high = alive[there], low[there], high[there]
            symbol = patterns[alive, k]
            low = self.first[symbol] + self.wavelet.rank(symbol, low)
            high = self.first[symbol] + self.wavelet.rank(symbol, high)
        there = high > low
        return alive[there], low[there], high[there]

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Positions of suffix rows, by walking back to a sampled one."""
        rows, steps = rows.copy(), np.zeros(len(rows), dtype=np.int64)
        walking = np.flatnonzero(~self.sampled[rows])
        while len(walking):
            symbol = self.last[rows[walking]]
            rows[walking] = self.first[symbol] + self.wavelet.rank(symbol, rows[walking])
            steps[walking] += 1
            walking = walking[~self.sampled[rows[walking]]]
        return self.positions[self.sampled_before.ones(rows)] + steps
