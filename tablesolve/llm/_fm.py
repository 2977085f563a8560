"""A compressed full-text index over word ids: BWT in a wavelet matrix, sampled suffixes.

Symbol 0 separates fragments: it stands for every word that no query can contain,
so no match reaches over it. All searches are vectorised over many patterns.
"""

from __future__ import annotations

import numpy as np


class WaveletMatrix:
    """Rank over a sequence of small integers, one bit vector with counts for each bit."""

    def __init__(self, seq: np.ndarray, sigma: int):
        self.n, self.sigma = len(seq), sigma
        self.depth = max(1, int(sigma - 1).bit_length())
        self.words, self.ones, self.zeros = [], [], []
        seq = seq.astype(np.int32 if sigma < 1 << 31 else np.int64)
        for level in range(self.depth - 1, -1, -1):
            bit = ((seq >> level) & 1).astype(bool)
            packed = np.packbits(bit, bitorder="little")
            word = np.zeros((len(packed) + 8) // 8 + 1, np.uint64)
            word.view(np.uint8)[: len(packed)] = packed
            count = np.zeros(len(word) + 1, np.int64)
            np.cumsum(np.bitwise_count(word), out=count[1:])
            self.words.append(word)
            self.ones.append(count)
            self.zeros.append(self.n - int(count[-1]))
            seq = np.concatenate([seq[~bit], seq[bit]])
        self.base = self._down(np.arange(sigma), np.zeros(sigma, np.int64))

    def _rank1(self, k: int, at: np.ndarray) -> np.ndarray:
        w = at >> 6
        low = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.ones[k][w] + np.bitwise_count(self.words[k][w] & low)

    def _down(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        for k in range(self.depth):
            one = self._rank1(k, at)
            at = np.where((symbol >> (self.depth - 1 - k)) & 1 == 1, self.zeros[k] + one, at - one)
        return at

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often the symbol occurs before the position."""
        return self._down(symbol, at) - self.base[symbol]

    def access(self, at: np.ndarray) -> np.ndarray:
        symbol = np.zeros(len(at), np.int64)
        for k in range(self.depth):
            bit = (self.words[k][at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1)
            one = self._rank1(k, at)
            at = np.where(bit == 1, self.zeros[k] + one, at - one)
            symbol = symbol * 2 + bit.astype(np.int64)
        return symbol


def suffix_order(seq: np.ndarray) -> np.ndarray:
    """Start positions of all suffixes in order; each 0 differs from every other 0 by its place."""
    n = len(seq)
    gap = seq == 0
    shift = max(1, int(n).bit_length())
    low = np.uint64((1 << shift) - 1)
    rank = np.where(gap, np.cumsum(gap) - 1, seq.astype(np.int64) + int(gap.sum()))

    def ranked(key: np.ndarray, bits: int, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The places by their keys, and the keys in order."""
        if bits + shift <= 64:  # the place fits beside the key: sort it without an index
            packed = (key.astype(np.uint64) << np.uint64(shift)) | own.astype(np.uint64)
            packed.sort()
            return (packed & low).astype(np.int64), packed >> np.uint64(shift)
        turn = np.argsort(key, kind="stable")
        return own[turn], key[turn]

    own, key = ranked(rank, int(rank.max()).bit_length() if n else 1, np.arange(n))
    order, slot, step = own.copy(), np.arange(n), 1
    while True:
        # a group of equal keys has the rank of its first slot; those of one suffix are settled
        fresh = np.ones(len(slot) + 1, bool)
        fresh[1:-1] = key[1:] != key[:-1]
        rank[own] = slot[np.maximum.accumulate(np.where(fresh[:-1], np.arange(len(slot)), 0))]
        slot = slot[~(fresh[:-1] & fresh[1:])]
        if not len(slot):
            return order
        own = order[slot]
        after = np.where(own + step < n, rank[np.minimum(own + step, n - 1)] + 1, 0)
        own, key = ranked((rank[own] << shift) | after, 2 * shift, own)
        order[slot] = own
        step *= 2


class FMIndex:
    """Backward search over a sequence of word ids with 0 as separator.

    every: one suffix position in so many is kept, and one at each fragment start;
    the others are found by walking back to one that is kept.
    """

    def __init__(self, seq: np.ndarray, sigma: int, every: int = 8):
        seq = np.concatenate([seq, [0]]).astype(np.int64)
        order = suffix_order(seq)
        bwt = seq[order - 1]
        self.n, self.sigma = len(seq), sigma
        self.before = np.zeros(sigma + 1, np.int64)
        np.cumsum(np.bincount(seq, minlength=sigma), out=self.before[1:])
        self.wavelet = WaveletMatrix(bwt, sigma)
        kept = (order % every == 0) | (bwt == 0)
        self.kept = np.concatenate([[0], np.cumsum(kept)])
        self.places = order[kept]

    def start(self, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.before[symbol], self.before[symbol + 1]

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Intervals of the patterns with one more word in front."""
        at = self.wavelet.rank(np.concatenate([symbol, symbol]), np.concatenate([lo, hi]))
        return self.before[symbol] + at[: len(lo)], self.before[symbol] + at[len(lo) :]

    def search(self, patterns: np.ndarray, least: int = 1) -> tuple[np.ndarray, np.ndarray]:
        """Intervals of equally long patterns, one in each row; empty if rarer than least."""
        lo, hi = self.start(patterns[:, -1])
        live = np.flatnonzero(hi - lo >= least)
        for k in range(patterns.shape[1] - 2, -1, -1):
            if not len(live):
                break
            lo[live], hi[live] = self.extend(patterns[live, k], lo[live], hi[live])
            live = live[hi[live] - lo[live] >= least]
        found = hi - lo >= least
        return np.where(found, lo, 0), np.where(found, hi, 0)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of suffix rows."""
        rows, walked = rows.copy(), np.zeros(len(rows), np.int64)
        live = np.flatnonzero(self.kept[rows + 1] == self.kept[rows])
        while len(live):
            at = rows[live]
            symbol = self.wavelet.access(at)
            rows[live] = self.before[symbol] + self.wavelet.rank(symbol, at)
            walked[live] += 1
            live = live[self.kept[rows[live] + 1] == self.kept[rows[live]]]
        return self.places[self.kept[rows]] + walked


def expand(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All rows of the intervals, and for each the interval it is from."""
    size = hi - lo
    source = np.repeat(np.arange(len(lo)), size)
    first = np.cumsum(size) - size
    return np.arange(int(size.sum())) - first[source] + lo[source], source
