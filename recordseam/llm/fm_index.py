"""A compressed full-text index: suffix order, Burrows-Wheeler transform in a wavelet matrix, backward search.

The text is a collection of pieces, each a run of symbols. All steps work on whole arrays:
many patterns are searched at once, one symbol per step.
"""

from __future__ import annotations

import numpy as np


class Bits:
    """A bit vector in 64-bit words with a running count per word."""

    def __init__(self, bits: np.ndarray):
        words = np.packbits(np.r_[bits.astype(np.uint8), np.zeros(-len(bits) % 64 + 64, np.uint8)], bitorder="little").view("<u8")
        self.words, self.before = words, np.r_[0, np.cumsum(np.bitwise_count(words), dtype=np.int64)[:-1]].astype(np.int32)

    def rank(self, at: np.ndarray) -> np.ndarray:
        """Ones before each position."""
        word = at >> 6
        mask = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[word] + np.bitwise_count(self.words[word] & mask)


class WaveletMatrix:
    def __init__(self, symbols: np.ndarray, n_symbols: int):
        self.levels, self.zeros = [], []
        for shift in range(max(1, int(n_symbols - 1).bit_length()) - 1, -1, -1):
            ones = (symbols >> shift & 1).astype(bool)
            self.levels.append((shift, Bits(ones)))
            self.zeros.append(int(len(ones) - ones.sum()))
            symbols = np.r_[symbols[~ones], symbols[ones]]
        self.base = self._down(np.zeros(n_symbols, np.int64), np.arange(n_symbols))

    def _down(self, at: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        for (shift, bits), zeros in zip(self.levels, self.zeros, strict=True):
            ones = bits.rank(at)
            at = np.where(symbol >> shift & 1, zeros + ones, at - ones)
        return at

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often each symbol stands before each position."""
        return self._down(at, symbol) - self.base[symbol]


def suffix_order(text: np.ndarray, to_end: np.ndarray, longest: int) -> tuple[np.ndarray, dict[int, np.ndarray]]:
    """Suffixes sorted up to the end of their piece, equal ones by position; and the ranks by first h symbols, by h.

    to_end: symbols up to the piece's end mark (0 at the mark itself). By doubling: ranks by h symbols of a suffix and
    of the one h later give ranks by 2h; past its end a suffix has rank 0.
    """
    rank, ranks, h = text.astype(np.int64), {}, 1
    ranks[1] = rank
    while h <= longest:
        later = np.where(to_end >= h, np.r_[rank[h:], np.zeros(h, np.int64)][: len(text)] + 1, 0) if h < len(text) else np.zeros(len(text), np.int64)
        key = rank * (len(text) + 2) + later
        order = np.argsort(key, kind="stable")
        new = np.empty_like(rank)
        new[order] = np.r_[0, np.cumsum(np.diff(key[order]) != 0)]
        rank, h = new, 2 * h
        ranks[h] = rank
        if rank[order[-1]] == len(text) - 1:
            break
    return np.argsort(rank, kind="stable"), ranks


class Index:
    """Index of weighted pieces (symbols 1, 2, ...; 0 ends each piece)."""

    def __init__(self, pieces: np.ndarray, lengths: np.ndarray, weights: np.ndarray, n_symbols: int, window: int):
        ends = np.cumsum(lengths + 1) - 1
        self.text = np.zeros(int(ends[-1]) + 1, np.int64)
        room = np.ones(len(self.text), bool)
        room[ends] = False
        self.text[room] = pieces
        self.ends, self.lengths, self.window = ends, lengths, window
        to_end = np.repeat(ends, lengths + 1) - np.arange(len(self.text))
        order, ranks = suffix_order(self.text, to_end, int(lengths.max()))
        self.wavelet = WaveletMatrix(self.text[order - 1], n_symbols)
        self.below = np.r_[0, np.cumsum(np.bincount(self.text, minlength=n_symbols))]
        self.weight = np.r_[0, np.cumsum(np.repeat(weights, lengths + 1)[order])]
        same = self._agree(order, to_end, ranks, window - 1)
        place = np.arange(len(order))
        self.first = np.maximum.accumulate(np.where(same, 0, place))
        self.last = np.r_[np.minimum.accumulate(np.where(same, len(order), place)[::-1])[::-1][1:], len(order)]

    @staticmethod
    def _agree(order: np.ndarray, to_end: np.ndarray, ranks: dict[int, np.ndarray], depth: int) -> np.ndarray:
        """Whether each suffix in order shares its first ``depth`` symbols with the one before."""
        same, done, top = to_end[order] >= depth, 0, max(ranks)
        same &= np.r_[False, same[:-1]]
        while done < depth:
            h = min(top, 1 << (depth - done).bit_length() - 1)
            part = ranks[h][np.minimum(order + done, len(order) - 1)]
            same &= np.r_[False, part[1:] == part[:-1]]
            done += h
        return same

    def step(self, low: np.ndarray, high: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Backward search: intervals of the patterns with one more symbol in front."""
        both = self.wavelet.rank(np.r_[symbol, symbol], np.r_[low, high]) + np.r_[self.below[symbol], self.below[symbol]]
        return both[: len(symbol)], both[len(symbol) :]

    def occurrences(self) -> list[np.ndarray]:
        """For each piece streamed from its end: how often (by weight) each of its windows occurs in the index.

        These are matching statistics cut at the window: after a whole window its last symbol is given up, which widens
        the interval to all suffixes that share the others, and the next symbol is put in front.
        """
        n = len(self.lengths)
        low, high = np.zeros(n, np.int64), np.full(n, len(self.text), np.int64)
        counts = np.zeros((n, max(1, int(self.lengths.max()) - self.window + 1)), np.int64)
        active = np.argsort(-self.lengths, kind="stable")
        for t in range(int(self.lengths.max())):
            active = active[: np.searchsorted(-self.lengths[active], -t, side="left")]
            lo, hi = low[active], high[active]
            if t >= self.window:
                lo, hi = self.first[lo], self.last[hi - 1]
            lo, hi = self.step(lo, hi, self.text[self.ends[active] - 1 - t])
            low[active], high[active] = lo, hi
            if t >= self.window - 1:
                counts[active, self.lengths[active] - 1 - t] = self.weight[hi] - self.weight[lo]
        return [counts[i, : max(0, m - self.window + 1)] for i, m in enumerate(self.lengths.tolist())]
