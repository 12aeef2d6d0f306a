"""FM-index of integer sequences: backward search by wavelet ranks, located by sampled suffix positions."""

from __future__ import annotations

import numpy as np


class Wavelet:
    """Wavelet matrix: how often a symbol occurs before a position, for many queries at once."""

    def __init__(self, symbols: np.ndarray, sigma: int):
        self.depth = max(1, int(sigma - 1).bit_length())
        self.words, self.counts, self.zeros = [], [], []
        s = symbols
        for level in range(self.depth - 1, -1, -1):
            bit = (s >> level) & 1
            packed = np.packbits(np.append(bit, np.zeros(64 - len(bit) % 64, bit.dtype)).astype(np.uint8), bitorder="little").view(np.uint64)
            self.words.append(packed)
            self.counts.append(np.concatenate([[0], np.cumsum(np.bitwise_count(packed))]).astype(np.int64))
            self.zeros.append(int(len(bit) - bit.sum()))
            s = np.concatenate([s[bit == 0], s[bit == 1]])

    def _ones(self, k: int, at: np.ndarray) -> np.ndarray:
        low = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.counts[k][at >> 6] + np.bitwise_count(self.words[k][at >> 6] & low)

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        start = np.zeros_like(at)
        for k in range(self.depth):
            one = ((symbol >> (self.depth - 1 - k)) & 1).astype(bool)
            a, b = self._ones(k, start), self._ones(k, at)
            start = np.where(one, self.zeros[k] + a, start - a)
            at = np.where(one, self.zeros[k] + b, at - b)
        return at - start


def suffix_order(s: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Positions in order of what follows up to the end of their run, equal ones by position; ``ends`` gives each position's run end."""
    n = len(s)
    at = np.arange(n)
    rank = np.unique(s, return_inverse=True)[1].astype(np.int64) + 1
    h, longest = 1, int((ends - at).max())
    while True:
        order = np.argsort(rank, kind="stable")
        if h >= longest or len(rank) == 0:
            return order
        ahead = at + h
        second = np.where(ahead < ends, rank[np.minimum(ahead, n - 1)], 0)
        key = rank * (n + 1) + second
        rank = np.unique(key, return_inverse=True)[1].astype(np.int64) + 1
        h *= 2


class FMIndex:
    """Over a collection of runs of symbols >= 1, each ended by a 0; a match never goes beyond its run."""

    def __init__(self, runs: np.ndarray, sample: int = 16):
        n = len(runs)
        self.n, self.sigma = n, int(runs.max()) + 1 if n else 1
        first = np.concatenate([[True], runs[:-1] == 0])[:n]
        ends = np.append(np.flatnonzero(first)[1:], n)[np.cumsum(first) - 1] if n else np.empty(0, np.int64)
        order = suffix_order(runs, ends) if n else np.empty(0, np.int64)
        before = np.where(first, 0, np.roll(runs, 1)) if n else runs
        self.bwt = before[order]
        self.less = np.concatenate([[0], np.cumsum(np.bincount(runs, minlength=self.sigma))]) if n else np.zeros(2, np.int64)
        self.tree = Wavelet(self.bwt, self.sigma)
        kept = first | (np.arange(n) % sample == 0)
        self.kept = kept[order]
        self.kept_before = np.concatenate([[0], np.cumsum(self.kept)])
        self.positions = order[self.kept]

    def search(self, symbol, count: int, length: int) -> tuple[np.ndarray, np.ndarray]:
        """Row ranges of ``count`` patterns of equal length, empty where nothing matches. ``symbol(which, j)`` gives number j of the patterns ``which``."""
        lo, hi = np.zeros(count, np.int64), np.full(count, self.n, np.int64)
        live = np.arange(count)
        for j in range(length - 1, -1, -1):
            c = symbol(live, j).astype(np.int64)
            known = c < self.sigma
            hi[live[~known]] = 0
            live, c = live[known], c[known]
            if not len(live):
                break
            lo[live] = self.less[c] + self.tree.rank(c, lo[live])
            hi[live] = self.less[c] + self.tree.rank(c, hi[live])
            live = live[lo[live] < hi[live]]
        return lo, np.maximum(hi, lo)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of rows: steps back through the text until a sampled row."""
        rows, steps, out = rows.copy(), np.zeros(len(rows), np.int64), np.empty(len(rows), np.int64)
        open_ = np.arange(len(rows))
        while len(open_):
            r = rows[open_]
            done = self.kept[r]
            at = open_[done]
            out[at] = self.positions[self.kept_before[rows[at]]] + steps[at]
            open_ = open_[~done]
            r = rows[open_]
            c = self.bwt[r]
            rows[open_] = self.less[c] + self.tree.rank(c, r)
            steps[open_] += 1
        return out
