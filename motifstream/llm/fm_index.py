"""A compressed full-text index over word numbers: suffix order, wavelet matrix, backward search."""

from __future__ import annotations

import numpy as np


class Bits:
    """A packed bit vector with constant-time rank."""

    def __init__(self, bits: np.ndarray):
        words = np.zeros((len(bits) >> 6) + 1, np.uint64)
        packed = np.packbits(bits, bitorder="little")
        words.view(np.uint8)[: len(packed)] = packed
        self.words = words
        self.before = np.concatenate([[0], np.cumsum(np.bitwise_count(words), dtype=np.int64)]).astype(np.int32)

    def rank(self, at: np.ndarray) -> np.ndarray:
        """Ones before each position."""
        word = at >> 6
        below = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[word] + np.bitwise_count(self.words[word] & below)


class WaveletMatrix:
    """Rank of any symbol in a sequence, one bit vector for each bit of a symbol."""

    def __init__(self, symbols: np.ndarray, size: int):
        self.levels = []
        rest, first = symbols, np.zeros(size, np.int64)
        names = np.arange(size)
        for shift in range(max(1, int(size - 1).bit_length()) - 1, -1, -1):
            one = (rest >> shift) & 1 == 1
            bits, zeros = Bits(one), int(len(rest) - np.count_nonzero(one))
            self.levels.append((shift, bits, zeros))
            up = bits.rank(first)
            first = np.where((names >> shift) & 1 == 1, zeros + up, first - up)
            rest = np.concatenate([rest[~one], rest[one]])
        self.first = first

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        base = self.first[symbol]
        for shift, bits, zeros in self.levels:
            ones = bits.rank(at)
            at = np.where((symbol >> shift) & 1 == 1, zeros + ones, at - ones)
        return at - base


def _renamed(high: np.ndarray, low: np.ndarray) -> np.ndarray:
    """Ranks of pairs."""
    key = high.astype(np.int64) * (int(low.max(initial=0)) + 2) + low
    return np.unique(key, return_inverse=True)[1].astype(np.int64)


class FmIndex:
    """Counts runs of up to `depth` symbols; suffixes are ordered by that many symbols, as no longer run is asked for."""

    def __init__(self, symbols: np.ndarray, depth: int):
        if depth < 2:
            raise ValueError("depth is at least 2")
        self.depth, n = depth, len(symbols)
        self.size = int(symbols.max(initial=0)) + 1

        def later(rank, by):
            out = np.full(n, -1, np.int64)
            out[: n - by if by < n else 0] = rank[by:]
            return out

        known, rank = 1, symbols.astype(np.int64)
        ranks = {}
        for goal in sorted({max(1, depth - 1), depth}):
            while known * 2 <= goal:
                rank, known = _renamed(rank, later(rank, known) + 1), known * 2
            ranks[goal] = rank if known == goal else _renamed(rank, later(rank, goal - known) + 1)
        order = np.argsort(ranks[depth], kind="stable")
        shorter = ranks[max(1, depth - 1)][order]
        new = np.flatnonzero(np.concatenate([[True], shorter[1:] != shorter[:-1]]))
        group = np.repeat(np.arange(len(new)), np.diff(np.append(new, n)))
        #: Interval of the run one symbol shorter, for each place in suffix order.
        self.wide_lo, self.wide_hi = new[group].astype(np.int32), np.append(new[1:], n)[group].astype(np.int32)
        self.wavelet = WaveletMatrix(symbols[order - 1], self.size)
        self.less = np.concatenate([[0], np.cumsum(np.bincount(symbols, minlength=self.size))])
        self.n = n

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Intervals of the runs with one more symbol before them."""
        base = self.less[symbol]
        return base + self.wavelet.rank(symbol, lo), base + self.wavelet.rank(symbol, hi)

    def stream(self, symbols: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """For each position of the streamed sequences, how often the `depth` symbols from there stand in the index.

        The sequences are parts of the indexed text, so that a match never ends early: the matching
        statistic is the smaller of `depth` and what is left of the sequence. All sequences move one
        symbol to the left at a time; a run of full depth loses its last symbol before the next step.
        Positions with less than `depth` symbols to come give 0.
        """
        out = np.zeros(len(symbols), np.int64)
        order = np.argsort(-lengths, kind="stable")
        starts, lengths = starts[order], lengths[order]
        lo, hi = np.zeros(len(starts), np.int64), np.full(len(starts), self.n, np.int64)
        step = 0
        active = int(np.searchsorted(-lengths, 0, "left"))
        while active:
            at = starts[:active] + lengths[:active] - 1 - step
            a, b = self.extend(symbols[at], lo[:active], hi[:active])
            if step + 1 >= self.depth:
                out[at] = b - a
                b = self.wide_hi[np.maximum(b - 1, 0)].astype(np.int64)
                a = self.wide_lo[np.minimum(a, self.n - 1)].astype(np.int64)
            lo[:active], hi[:active] = a, b
            step += 1
            active = int(np.searchsorted(-lengths[:active], -step, "left"))
        return out
