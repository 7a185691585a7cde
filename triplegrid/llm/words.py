"""Words of whole Arrow batches in numpy: bounds and 64-bit hashes, without a Python loop over words."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

PIECE = 1 << 20
_MULTIPLIER = 0x9E3779B97F4A7C15
_powers = {"n": 0}

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Bytes of words between white space; bytes of words of digits, letters and all that is not ASCII.
SPACED = np.ones(256, bool)
SPACED[[0x20, 9, 10, 11, 12, 13]] = False
ALPHANUMERIC = np.zeros(256, bool)
ALPHANUMERIC[48:58] = ALPHANUMERIC[97:123] = ALPHANUMERIC[65:91] = ALPHANUMERIC[128:] = True


@dataclass
class Words:
    """Words of documents first..first+len(bounds)-2 of a batch; document i has words bounds[i]..bounds[i+1]."""

    first: int
    bounds: np.ndarray
    hashes: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    data: np.ndarray


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit numbers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if _powers["n"] < n:
        n = max(n, PIECE)
        inverse = pow(_MULTIPLIER, -1, 1 << 64)
        for name, base in (("up", _MULTIPLIER), ("down", inverse)):
            p = np.full(n, base, np.uint64)
            p[0] = 1
            _powers[name] = np.multiply.accumulate(p)
        _powers["n"] = n
    return _powers["up"], _powers["down"]


def raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the n + 1 offsets into them; nulls are empty."""
    column = pc.cast(pc.fill_null(column, ""), pa.large_binary())
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), at


def pieces(offsets: np.ndarray, size: int = PIECE) -> Iterator[tuple[int, int]]:
    """Runs of documents of about ``size`` bytes; a longer document is a run of its own."""
    a, n = 0, len(offsets) - 1
    while a < n:
        b = int(np.searchsorted(offsets, offsets[a] + size, "right")) - 1
        b = min(n, max(a + 1, b))
        yield a, b
        a = b


def words_of(column: pa.Array, is_word: np.ndarray = SPACED) -> Iterator[Words]:
    data, offsets = raw(column)
    for a, b in pieces(offsets):
        low = LOWER[data[offsets[a] : offsets[b]]]
        at = offsets[a : b + 1] - offsets[a]
        inside = is_word[low]
        before = np.zeros(len(low) + 1, bool)
        before[1:] = inside
        before[at] = False
        starts = np.flatnonzero(inside & ~before[:-1])
        after = np.zeros(len(low) + 1, bool)
        after[:-1] = inside
        after[at] = False
        ends = np.flatnonzero(inside & ~after[1:]) + 1
        up, down = powers(len(low) + 1)
        total = np.zeros(len(low) + 1, np.uint64)
        np.cumsum((low.astype(np.uint64) + np.uint64(1)) * up[: len(low)], out=total[1:])
        hashes = mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))
        yield Words(a, np.searchsorted(starts, at), hashes, starts, ends, low)
