"""A word-level FM-index: wavelet-tree ranks, backward search, sampled positions."""

from __future__ import annotations

import numpy as np

#: Every so many positions of a run carry their place; run starts always do.
SAMPLE = 16


class WaveletTree:
    """Ranks over a sequence of small whole numbers, one bit level at a time, without pointers."""

    def __init__(self, values: np.ndarray, top: int):
        self.bits = max(1, int(top).bit_length())
        self.ones, self.zeros = [], []
        for level in range(self.bits - 1, -1, -1):
            bit = (values >> level & 1).astype(bool)
            self.ones.append(np.concatenate(([0], np.cumsum(bit, dtype=np.int32))))
            self.zeros.append(len(values) - int(self.ones[-1][-1]))
            values = np.concatenate((values[~bit], values[bit]))

    def rank(self, symbols: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Count each symbol before each end."""
        first, last = np.zeros_like(ends), ends
        for k, level in enumerate(range(self.bits - 1, -1, -1)):
            bit, ones = symbols >> level & 1 == 1, self.ones[k]
            first = np.where(bit, self.zeros[k] + ones[first], first - ones[first])
            last = np.where(bit, self.zeros[k] + ones[last], last - ones[last])
        return last - first


class FMIndex:
    """Index of runs of symbols from 1 on; ``text`` ends each run with a 0."""

    def __init__(self, text: np.ndarray):
        n, stops = len(text), text == 0
        order, rank = self._suffixes(text, stops)
        before = text[order - 1]
        top = int(text.max(initial=0))
        self.tree, self.last = WaveletTree(before.astype(np.int64), top), before.astype(np.int64)
        self.first = np.concatenate(([0], np.cumsum(np.bincount(text, minlength=top + 1))))
        ends = np.flatnonzero(stops)
        starts = np.concatenate(([0], ends[:-1] + 1))
        sampled = (np.arange(n) - np.repeat(starts, ends - starts + 1)) % SAMPLE == 0
        self.kept = sampled[order]
        self.nth = np.concatenate(([0], np.cumsum(self.kept, dtype=np.int64)))
        self.places = order[self.kept]

    @staticmethod
    def _suffixes(text: np.ndarray, stops: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sort all suffixes by doubling; every stop is its own symbol, so a run's length bounds the rounds."""
        n = len(text)
        rank = text.astype(np.int64) + int(stops.sum())
        rank[stops] = np.arange(int(stops.sum()))
        step = 1
        while True:
            after = np.zeros(n, np.int64)
            after[:-step] = rank[step:] + 1
            key = rank * (int(rank.max()) + 2) + after
            order = np.argsort(key, kind="stable")
            fresh = np.concatenate(([0], np.cumsum(np.diff(key[order]) != 0)))
            rank = np.empty(n, np.int64)
            rank[order] = fresh
            if fresh[-1] == n - 1 or step * 2 >= n:
                return order, rank
            step *= 2

    def search(self, phrases: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Return the row range of each phrase; ``phrases`` is right-aligned in a matrix padded by 0."""
        low, high = np.zeros(len(phrases), np.int64), np.full(len(phrases), len(self.last), np.int64)
        width, top = phrases.shape[1], len(self.first) - 2
        for back in range(1, width + 1):
            symbol = phrases[:, width - back]
            live = np.flatnonzero((lengths >= back) & (low < high))
            if not len(live):
                break
            s = symbol[live]
            known = s <= top
            low[live[~known]] = high[live[~known]] = 0
            live, s = live[known], s[known]
            low[live] = self.first[s] + self.tree.rank(s, low[live])
            high[live] = self.first[s] + self.tree.rank(s, high[live])
        return low, high

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Return each row's position, walking back to the nearest sampled one."""
        rows, out, walked = rows.copy(), np.empty(len(rows), np.int64), 0
        left = np.arange(len(rows))
        while len(left):
            done = self.kept[rows[left]]
            out[left[done]] = self.places[self.nth[rows[left[done]]]] + walked
            left = left[~done]
            symbol = self.last[rows[left]]
            rows[left] = self.first[symbol] + self.tree.rank(symbol, rows[left])
            walked += 1
        return out
