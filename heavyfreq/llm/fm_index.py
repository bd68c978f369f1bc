"""A full-text index of word sequences: suffix order, wavelet-tree ranks, sampled positions.

All steps work on whole numpy arrays: many phrases are searched at once, and
all their occurrences are located at once.
"""

from __future__ import annotations

import numpy as np

U64 = np.uint64
_ONE = U64(1)


class BitRank:
    """A bit sequence with constant-time counts of ones before a position."""

    def __init__(self, bits: np.ndarray):
        n = len(bits)
        packed = np.packbits(bits, bitorder="little")
        cells = np.zeros(n // 64 + 1, dtype=U64)
        cells.view(np.uint8)[: len(packed)] = packed
        self.cells = cells
        self.before = np.concatenate(([0], np.cumsum(np.bitwise_count(cells), dtype=np.int64)))
        self.ones = int(self.before[-1])

    def rank(self, at: np.ndarray) -> np.ndarray:
        cell = at >> 6
        low = self.cells[cell] & ((_ONE << (at & 63).astype(U64)) - _ONE)
        return self.before[cell] + np.bitwise_count(low)

    def get(self, at: np.ndarray) -> np.ndarray:
        return ((self.cells[at >> 6] >> (at & 63).astype(U64)) & _ONE).astype(bool)


class WaveletTree:
    """Counts of any symbol before any position, one bit of the symbol a level."""

    def __init__(self, symbols: np.ndarray, bits: int):
        self.levels: list[tuple[int, BitRank, int]] = []
        left = symbols
        for b in range(bits - 1, -1, -1):
            on = (left >> b) & 1 == 1
            level = BitRank(on)
            self.levels.append((b, level, len(left) - level.ones))
            left = np.concatenate((left[~on], left[on]))

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often each symbol stands before its position."""
        low = np.zeros(len(at), dtype=np.int64)
        for b, level, zeros in self.levels:
            on = (symbol >> b) & 1 == 1
            r, r0 = level.rank(at), level.rank(low)
            at = np.where(on, zeros + r, at - r)
            low = np.where(on, zeros + r0, low - r0)
        return at - low

    def access_rank(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The symbol at each position, and how often it stands before it."""
        symbol, low = np.zeros(len(at), dtype=np.int64), np.zeros(len(at), dtype=np.int64)
        for b, level, zeros in self.levels:
            on = level.get(at)
            r, r0 = level.rank(at), level.rank(low)
            at = np.where(on, zeros + r, at - r)
            low = np.where(on, zeros + r0, low - r0)
            symbol |= on.astype(np.int64) << b
        return symbol, at - low


def suffix_order(text: np.ndarray) -> np.ndarray:
    """Start positions of all suffixes in order. ``text`` holds words (1 and up) and separators (0).

    No comparison goes past a separator; of suffixes equal up to one, the earlier
    separator comes first.  Ranks double the compared length each round, and only
    suffixes that still tie take part.
    """
    n = len(text)
    sep = text == 0
    seps = int(sep.sum())
    code = np.where(sep, np.cumsum(sep) - 1, text.astype(np.int64) + seps).astype(U64)
    width = max(1, int(code.max(initial=0)).bit_length() + 1)
    depth = max(1, 64 // width)
    key = np.zeros(n, dtype=U64)
    for j in range(depth):
        shifted = np.zeros(n, dtype=U64)
        shifted[: max(0, n - j)] = code[j:]
        key = (key << U64(width)) | shifted
    order = np.argsort(key, kind="stable")
    change = np.concatenate(([False], key[order][1:] != key[order][:-1]))
    # a tied group is named by the row where it begins
    head = np.maximum.accumulate(np.where(np.concatenate(([True], change[1:])), np.arange(n), 0)) if n else np.zeros(0, np.int64)
    rank = np.empty(n + 1, dtype=np.int64)
    rank[n] = -1
    rank[order] = head
    rows = np.arange(n)
    while len(rows):
        h = head[rows]
        tied = np.zeros(len(rows), dtype=bool)
        if len(rows) > 1:
            same = h[1:] == h[:-1]
            tied[1:] |= same
            tied[:-1] |= same
        rows = rows[tied]
        if not len(rows):
            break
        starts = order[rows]
        nxt = rank[np.minimum(starts + depth, n)]
        sub = np.lexsort((nxt, head[rows]))
        order[rows] = starts[sub]
        h, nxt = head[rows], nxt[sub]
        fresh = np.concatenate(([True], (h[1:] != h[:-1]) | (nxt[1:] != nxt[:-1])))
        head[rows] = np.maximum.accumulate(np.where(fresh, rows, 0))
        rank[order[rows]] = head[rows]
        depth *= 2
    return order


class FMIndex:
    """Backward search and location of phrases in a text of words and separators."""

    def __init__(self, text: np.ndarray, sample: int = 8):
        if not len(text) or text[-1] != 0:
            text = np.append(text, 0)
        order = suffix_order(text)
        last = text[order - 1]  # the word before each suffix; the text begins after a separator
        self.size = len(text)
        self.bits = max(1, int(text.max(initial=0)).bit_length())
        self.tree = WaveletTree(last, self.bits)
        self.before = np.concatenate(([0], np.cumsum(np.bincount(text, minlength=1 << self.bits))))
        # positions are kept for every sample-th word and for the first word of each stretch
        kept = (order % sample == 0) | (last == 0)
        self.kept, self.positions = BitRank(kept), order[kept]

    def search(self, phrases: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row range of each phrase (rows of a matrix of words, all of one length); empty where it does not occur."""
        m = len(phrases)
        lo, hi = np.zeros(m, dtype=np.int64), np.full(m, self.size, dtype=np.int64)
        alive = np.flatnonzero((phrases < (1 << self.bits)).all(axis=1))
        hi[np.setdiff1d(np.arange(m), alive)] = 0
        for j in range(phrases.shape[1] - 1, -1, -1):
            s = phrases[alive, j]
            lo[alive] = self.before[s] + self.tree.rank(s, lo[alive])
            hi[alive] = self.before[s] + self.tree.rank(s, hi[alive])
            alive = alive[lo[alive] < hi[alive]]
            if not len(alive):
                break
        none = np.ones(m, dtype=bool)
        none[alive] = False
        lo[none] = hi[none] = 0
        return lo, hi

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text position of each row: steps back word by word to a kept position."""
        at, steps = rows.copy(), np.zeros(len(rows), dtype=np.int64)
        open_ = np.arange(len(rows))
        out = np.empty(len(rows), dtype=np.int64)
        while len(open_):
            kept = self.kept.get(at[open_])
            done = open_[kept]
            out[done] = self.positions[self.kept.rank(at[done])] + steps[done]
            open_ = open_[~kept]
            symbol, rank = self.tree.access_rank(at[open_])
            at[open_] = self.before[symbol] + rank
            steps[open_] += 1
        return out
