"""FM-index over integer symbols with separators: backward search by wavelet ranks, location by sampled suffix positions."""

from __future__ import annotations

import numpy as np

from .wavelet import Bits, WaveletMatrix


def suffix_order(symbols: np.ndarray) -> np.ndarray:
    """Positions in suffix order.  Each 0 is a separator, smaller than every word and than the separators after it.

    Prefix doubling in which only suffixes that are still tied are sorted again; ties end at the next separator.
    """
    n = len(symbols)
    parted = np.flatnonzero(symbols == 0)
    key = symbols.astype(np.int64) + len(parted)
    key[parted] = np.arange(len(parted))
    narrow = np.int32 if n < 1 << 31 else np.int64  # three numbers a symbol are held until the end
    order = np.argsort(key, kind="stable").astype(narrow)
    rank, width = np.empty(n, narrow), 1
    fresh = np.ones(n, bool)
    fresh[1:] = key[order[1:]] != key[order[:-1]]
    del key
    first = np.maximum.accumulate(np.where(fresh, np.arange(n, dtype=narrow), narrow(0)))
    rank[order] = first  # the first place of a suffix's group
    tied = np.flatnonzero(~(fresh & np.append(fresh[1:], True)))
    while len(tied):
        at = order[tied]
        follow = rank[np.minimum(at + width, n - 1)]
        by = np.lexsort((follow, first[tied]))
        order[tied] = at = at[by]
        follow, group = follow[by], first[tied]
        new = np.ones(len(tied), bool)
        new[1:] = (follow[1:] != follow[:-1]) | (group[1:] != group[:-1])
        first[tied] = np.maximum.accumulate(np.where(new, tied, 0))
        rank[at] = first[tied]
        tied = tied[~(new & np.append(new[1:], True))]
        width *= 2
    return order.astype(np.int64)


class FmIndex:
    def __init__(self, symbols: np.ndarray, alphabet: int, sample: int = 8):
        """``symbols``: 0 separates, 1..alphabet are words; the last symbol must be 0."""
        order = suffix_order(symbols)
        before = symbols[order - 1]
        before[order == 0] = 0
        self.columns = WaveletMatrix.build(before, max(1, int(alphabet).bit_length()))
        self.below = np.concatenate([[0], np.cumsum(np.bincount(symbols, minlength=alphabet + 1))])
        kept = (order % sample == 0) | (before == 0)
        self.marks, self.places = Bits.of(kept), order[kept]

    def search(self, phrases: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Suffix ranges [lo, hi) of each phrase (padded rows), all phrases stepping backwards together."""
        lo, hi = np.zeros(len(lengths), np.int64), np.full(len(lengths), self.columns.n, np.int64)
        live = np.flatnonzero(lengths > 0)
        hi[lengths == 0] = 0
        step = 0
        while len(live):
            word = phrases[live, lengths[live] - 1 - step]
            lo[live] = self.below[word] + self.columns.rank(word, lo[live])
            hi[live] = self.below[word] + self.columns.rank(word, hi[live])
            step += 1
            live = live[(hi[live] > lo[live]) & (lengths[live] > step)]
        return lo, np.maximum(lo, hi)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of suffix rows: walk left to a sampled row, then add the steps."""
        rows, steps = rows.copy(), np.zeros(len(rows), np.int64)
        live = np.flatnonzero(self.marks.get(rows) == 0)
        while len(live):
            word = self.columns.access(rows[live])
            rows[live] = self.below[word] + self.columns.rank(word, rows[live])
            steps[live] += 1
            live = live[self.marks.get(rows[live]) == 0]
        return self.places[self.marks.rank1(rows)] + steps
