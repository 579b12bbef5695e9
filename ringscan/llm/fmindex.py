"""An FM-index over word symbols: suffix order, a wavelet matrix of packed bits, vectorised backward search."""

from __future__ import annotations

import numpy as np


class Bits:
    """Packed bits with counts before each 64-bit block."""

    def __init__(self, bits: np.ndarray):
        padded = np.zeros((len(bits) // 64 + 1) * 64, np.uint8)
        padded[: len(bits)] = bits
        self.blocks = np.packbits(padded, bitorder="little").view(np.uint64)
        self.before = np.concatenate([[0], np.cumsum(np.bitwise_count(self.blocks), dtype=np.int64)[:-1]]).astype(np.int32)

    def rank(self, at: np.ndarray) -> np.ndarray:
        """Ones before each place."""
        block, bit = at >> 6, (at & 63).astype(np.uint64)
        return self.before[block] + np.bitwise_count(self.blocks[block] & ((np.uint64(1) << bit) - np.uint64(1)))


class WaveletMatrix:
    def __init__(self, symbols: np.ndarray):
        self.n, self.levels = len(symbols), []
        for shift in range(max(1, int(symbols.max(initial=0)).bit_length()) - 1, -1, -1):
            bit = (symbols >> shift) & 1
            self.levels.append((shift, Bits(bit.astype(np.uint8)), self.n - int(bit.sum())))
            symbols = np.concatenate([symbols[bit == 0], symbols[bit == 1]])

    def down(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Where each symbol's places before ``at`` end on the last level: they begin at start(symbol)."""
        for shift, bits, zeros in self.levels:
            ones = bits.rank(at)
            at = np.where((symbol >> shift) & 1, zeros + ones, at - ones)
        return at

    def start(self, symbol: np.ndarray) -> np.ndarray:
        return self.down(symbol, np.zeros(len(symbol), np.int64))


def _ranks(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Dense ranks of pairs of ranks (below 2**31, so that a pair is one number)."""
    pair = first * (int(second.max(initial=0)) + 1) + second
    order = np.argsort(pair)
    pair = pair[order]
    new = np.ones(len(first), np.int64)
    new[1:] = pair[1:] != pair[:-1]
    out = np.empty(len(first), np.int64)
    out[order] = np.cumsum(new)
    return out


class FMIndex:
    """Of one text of symbols >= 1 whose pieces end in a 0; suffixes are ordered by their first ``depth`` symbols at least."""

    def __init__(self, text: np.ndarray, weight: np.ndarray, depth: int):
        n = len(text)
        rank, by = {1: text.astype(np.int64) + 1}, 1
        shifted = lambda r, k: np.concatenate([r[k:], np.zeros(min(k, n), np.int64)])
        while by < depth:
            rank[2 * by] = _ranks(rank[by], shifted(rank[by], by))
            by *= 2
        order = np.argsort(rank[by], kind="stable")
        self.bwt = WaveletMatrix(text[order - 1])
        # suffixes with smaller first symbols, less where the symbol begins on the last level: the same for all steps
        self.offset = np.concatenate([[0], np.cumsum(np.bincount(text))[:-1]]) - self.bwt.start(np.arange(int(text.max(initial=0)) + 1))
        self.weight = np.concatenate([[0], np.cumsum(weight[order])])
        # the suffixes that share depth - 1 symbols with each: what a match shrinks to when its last symbol goes
        short, done, have = depth - 1, 0, None
        for k in sorted(rank, reverse=True):
            if done + k <= short:
                have = rank[k] if have is None else _ranks(have, shifted(rank[k], done))
                done += k
        own = have[order]
        edge = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
        group = np.cumsum(np.concatenate([[0], own[1:] != own[:-1]]))
        self.low, self.high = edge[group], np.append(edge[1:], n)[group]

    def extend(self, low: np.ndarray, high: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Backward search step: the suffixes that start with symbol and go on in [low, high)."""
        both = self.bwt.down(np.concatenate([symbol, symbol]), np.concatenate([low, high])) + np.tile(self.offset[symbol], 2)
        return both[: len(low)], both[len(low) :]

    def window_weights(self, text: np.ndarray, last: np.ndarray, windows: np.ndarray, depth: int) -> list[np.ndarray]:
        """Matching statistics, capped at depth, of streamed segments: for each segment whose last symbol is
        at ``last`` and which has that many windows, the weight of all occurrences of its windows, rightmost first."""
        low, high = np.zeros(len(last), np.int64), np.full(len(last), len(text), np.int64)
        for j in range(depth):
            low, high = self.extend(low, high, text[last - j])
        out = [self.weight[high] - self.weight[low]]
        for k in range(1, int(windows.max(initial=1))):
            todo = windows > k
            lo, hi = self.extend(self.low[low[todo]], self.high[low[todo]], text[last[todo] - depth + 1 - k])
            low[todo], high[todo] = lo, hi
            out.append(np.where(todo, self.weight[high] - self.weight[low], 0))
        return out
