"""FM-index over integer sequences, in vectorised rows: suffix order, wavelet matrix ranks, backward search, sampled positions."""

from __future__ import annotations

import numpy as np


def suffix_order(symbols: np.ndarray) -> np.ndarray:
    """Starts of all suffixes in order, by prefix doubling. The symbols should end in a value that is unique and least."""
    n = len(symbols)
    rank = np.unique(symbols, return_inverse=True)[1].astype(np.int64)
    width = 1
    while True:
        ahead = np.zeros(n, np.int64)
        ahead[: n - width] = rank[width:] + 1
        keys = rank * (n + 1) + ahead
        order = np.argsort(keys, kind="stable")
        rank = np.empty(n, np.int64)
        rank[order] = np.r_[0, np.cumsum(np.diff(keys[order]) != 0)]
        if rank[order[-1]] == n - 1:
            return order
        width *= 2


class WaveletMatrix:
    """Ranks of symbols in a sequence, one bit plane per level."""

    def __init__(self, symbols: np.ndarray, bits: int) -> None:
        self.planes: list[tuple[np.ndarray, int]] = []
        self.bits, now = bits, symbols
        for level in reversed(range(bits)):
            ones = (now >> level) & 1
            self.planes.append((np.r_[0, np.cumsum(ones)].astype(np.int32), len(now) - int(ones.sum())))
            now = np.r_[now[ones == 0], now[ones == 1]]

    def rank(self, symbol: np.ndarray, upto: np.ndarray) -> np.ndarray:
        """How often each ``symbol`` stands before position ``upto``."""
        low, high = np.zeros_like(upto), upto
        for level, (ones, zeros) in zip(reversed(range(self.bits)), self.planes, strict=True):
            up = ((symbol >> level) & 1).astype(bool)
            a, b = ones[low], ones[high]
            low, high = np.where(up, zeros + a, low - a), np.where(up, zeros + b, high - b)
        return high - low


class FMIndex:
    """Index of runs of symbols 1, 2, ... that are divided by zeros; no match crosses a zero."""

    def __init__(self, symbols: np.ndarray, top: int, every: int = 8) -> None:
        text = np.r_[symbols.astype(np.int64), 0] if not len(symbols) or symbols[-1] else symbols.astype(np.int64)
        zero = text == 0
        ranked = text + int(zero.sum())
        ranked[zero] = np.cumsum(zero)[zero] - 1  # every zero is a symbol of its own
        order = suffix_order(np.r_[ranked[:-1], -1])
        before = text[order - 1]
        before[order == 0] = 0
        self.bwt = before
        self.below = np.r_[0, np.cumsum(np.bincount(text, minlength=top + 1))]
        self.ranks = WaveletMatrix(before, max(1, int(top).bit_length()))
        known = (order % every == 0) | (before == 0)
        self.slot, self.sampled = np.r_[0, np.cumsum(known)], order[known]
        self.known = known

    def search(self, patterns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row ranges of the suffixes that start with each pattern (one pattern a row, equal lengths)."""
        low, high = self.below[patterns[:, -1]], self.below[patterns[:, -1] + 1]
        for at in range(patterns.shape[1] - 2, -1, -1):
            live = np.flatnonzero(low < high)
            if not len(live):
                break
            symbol = patterns[live, at]
            ends = self.ranks.rank(np.r_[symbol, symbol], np.r_[low[live], high[live]])
            low[live], high[live] = self.below[symbol] + ends[: len(live)], self.below[symbol] + ends[len(live) :]
        return low, np.maximum(low, high)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of suffix rows: step back to the next sampled position."""
        rows, steps = rows.copy(), np.zeros(len(rows), np.int64)
        open_ = np.flatnonzero(~self.known[rows])
        while len(open_):
            symbol = self.bwt[rows[open_]]
            rows[open_] = self.below[symbol] + self.ranks.rank(symbol, rows[open_])
            steps[open_] += 1
            open_ = open_[~self.known[rows[open_]]]
        return self.sampled[self.slot[rows]] + steps
