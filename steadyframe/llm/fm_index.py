"""An FM-index over word symbols: suffix array, wavelet matrix, sampled positions."""

from __future__ import annotations

import numpy as np


def suffix_array(first: np.ndarray) -> np.ndarray:
    """Order of all suffixes by prefix doubling; ``first`` ranks the symbols.

    Fast when repeats are short, which distinct separators between runs see to.
    """
    n = len(first)
    rank = np.unique(first, return_inverse=True)[1].astype(np.int64)
    step = 1
    while True:
        second = np.zeros(n, dtype=np.int64)
        second[: n - step] = rank[step:] + 1
        key = rank * (n + 1) + second
        order = np.argsort(key, kind="stable")
        ordered = key[order]
        fresh = np.ones(n, dtype=np.int64)
        fresh[1:] = ordered[1:] != ordered[:-1]
        place = np.cumsum(fresh) - 1
        rank[order] = place
        step *= 2
        if place[-1] == n - 1 or step >= n:
            return order


class WaveletMatrix:
    """Ranks of any symbol of a small alphabet in bit_length(alphabet) steps, for arrays of places at once."""

    def __init__(self, symbols: np.ndarray, alphabet: int) -> None:
        self.levels = max(1, int(alphabet - 1).bit_length())
        self.ones: list[np.ndarray] = []
        self.zeros: list[int] = []
        now = symbols
        for k in range(self.levels - 1, -1, -1):
            bit = (now >> k) & 1
            count = np.zeros(len(now) + 1, dtype=np.int32)
            np.cumsum(bit, out=count[1:])
            self.ones.append(count)
            self.zeros.append(len(now) - int(count[-1]))
            now = np.concatenate([now[bit == 0], now[bit == 1]])
        symbol = np.arange(alphabet)
        self.base = self._down(symbol, np.zeros(alphabet, dtype=np.int64))

    def _down(self, symbol: np.ndarray, place: np.ndarray) -> np.ndarray:
        for k, count, zeros in zip(range(self.levels - 1, -1, -1), self.ones, self.zeros, strict=True):
            ones = count[place]
            place = np.where((symbol >> k) & 1 == 1, zeros + ones, place - ones)
        return place

    def rank(self, symbol: np.ndarray, place: np.ndarray) -> np.ndarray:
        """How often each symbol comes before each place."""
        return self._down(symbol, place) - self.base[symbol]

    def access_rank(self, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The symbol at each place and how often it comes before."""
        symbol = np.zeros(len(place), dtype=np.int64)
        for count, zeros in zip(self.ones, self.zeros, strict=True):
            ones = count[place]
            bit = count[place + 1] - ones
            symbol = symbol * 2 + bit
            place = np.where(bit == 1, zeros + ones, place - ones)
        return symbol, place - self.base[symbol]


class FmIndex:
    """Over runs of symbols 1..alphabet-1, each run closed by a 0."""

    def __init__(self, text: np.ndarray, alphabet: int, sample: int = 8) -> None:
        n = len(text)
        ends = text == 0
        n_ends = int(ends.sum())
        first = text.astype(np.int64) + n_ends
        first[ends] = np.arange(n_ends)  # separators are distinct and least
        order = suffix_array(first)
        before = np.where(order > 0, text[order - 1], 0).astype(np.int64)
        self.bwt = WaveletMatrix(before, alphabet)
        counts = np.bincount(text, minlength=alphabet)
        self.less = np.concatenate([[0], np.cumsum(counts)])[:alphabet].astype(np.int64)
        self.n = n
        # A walk back never has to cross a separator: heads of runs are sampled as well.
        sampled = (order % sample == 0) | (before == 0)
        self.sampled = sampled
        self.sample_rank = np.concatenate([[0], np.cumsum(sampled)])
        self.positions = order[sampled]

    def search(self, phrases: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Suffix ranges of all phrases at once; row i is phrases[i, :lengths[i]]."""
        lo = np.zeros(len(phrases), dtype=np.int64)
        hi = np.full(len(phrases), self.n, dtype=np.int64)
        live = np.flatnonzero(lengths > 0)
        hi[lengths == 0] = 0
        for back in range(1, phrases.shape[1] + 1 if len(phrases) else 1):
            now = live[lengths[live] >= back]
            if not len(now):
                break
            c = phrases[now, lengths[now] - back]
            both = self.bwt.rank(np.concatenate([c, c]), np.concatenate([lo[now], hi[now]]))
            lo[now] = self.less[c] + both[: len(now)]
            hi[now] = self.less[c] + both[len(now) :]
            live = live[hi[live] > lo[live]]
        return lo, hi

    def locate(self, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(phrase, text position) of every occurrence, by walks to the next sampled position."""
        sizes = np.maximum(hi - lo, 0)
        which = np.repeat(np.arange(len(lo)), sizes)
        begin = np.cumsum(sizes) - sizes
        row = np.arange(len(which)) - begin[which] + lo[which]
        out = np.zeros(len(which), dtype=np.int64)
        todo, steps = np.arange(len(which)), 0
        while len(todo):
            done = self.sampled[row]
            out[todo[done]] = self.positions[self.sample_rank[row[done]]] + steps
            todo, row = todo[~done], row[~done]
            if len(todo):
                symbol, rank = self.bwt.access_rank(row)
                row = self.less[symbol] + rank
                steps += 1
        return which, out
