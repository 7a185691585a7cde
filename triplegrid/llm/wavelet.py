"""Wavelet matrix: bit planes with rank and select, vectorised over queries."""

from __future__ import annotations

import struct
from functools import cached_property

import numpy as np
import zstandard


SUPER = 10


class Bits:
    """A bit vector with constant-time rank; ``select`` searches the rank samples.

    The directory has a 64-bit sum for each 1,024 words and a 16-bit sum within them for each word: a quarter of the bits.
    """

    def __init__(self, packed: np.ndarray, n: int):
        self.words, self.n = packed, n

    @cached_property
    def sums(self) -> tuple[np.ndarray, np.ndarray]:
        """The directory, made when a rank is first asked for: building, storing and decoding need none."""
        ones = np.zeros(len(self.words) + 1, np.int64)
        np.cumsum(np.bitwise_count(self.words), out=ones[1:])
        above = ones[:: 1 << SUPER].copy()
        return above, (ones - np.repeat(above, 1 << SUPER)[: len(ones)]).astype(np.uint16)

    @classmethod
    def of(cls, flags: np.ndarray) -> Bits:
        return cls(pack(flags), len(flags))

    def upto(self, w: np.ndarray) -> np.ndarray:
        """Ones before word w."""
        above, within = self.sums
        return above[w >> SUPER] + within[w]

    def rank1(self, i: np.ndarray) -> np.ndarray:
        """Ones before position i."""
        w, r = i >> 6, (i & 63).astype(np.uint64)
        word = self.words[np.minimum(w, len(self.words) - 1)] if len(self.words) else np.zeros(len(i), np.uint64)
        return self.upto(w) + np.bitwise_count(word & ((np.uint64(1) << r) - np.uint64(1)))

    def get(self, i: np.ndarray) -> np.ndarray:
        return (self.words[i >> 6] >> (i & 63).astype(np.uint64)) & np.uint64(1)

    def select(self, k: np.ndarray, bit: int) -> np.ndarray:
        """Position of the k-th (from 0) one or zero: the last word before which there are at most k, by halving."""
        sign, per = (1, 0) if bit else (-1, 64)
        before = lambda w: per * w + sign * self.upto(w)
        w, last = np.zeros(len(k), np.int64), len(self.words)
        for step in (1 << s for s in range(max(last, 1).bit_length(), -1, -1)):
            to = np.minimum(w + step, last)
            w = np.where((w + step <= last) & (before(to) <= k), to, w)
        word = self.words[w] if bit else ~self.words[w]
        flags = np.unpackbits(np.ascontiguousarray(word).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        inside = np.argmax(np.cumsum(flags, axis=1) > (k - before(w))[:, None], axis=1)
        return w * 64 + inside

    def flags(self) -> np.ndarray:
        return np.unpackbits(self.words.view(np.uint8), bitorder="little")[: self.n].view(bool)


def pack(flags: np.ndarray) -> np.ndarray:
    packed = np.packbits(flags, bitorder="little")
    return np.pad(packed, (0, -len(packed) % 8)).view(np.uint64)


class WaveletMatrix:
    def __init__(self, n: int, planes: list[Bits], zeros: list[int]):
        self.n, self.planes, self.zeros = n, planes, zeros

    @classmethod
    def build(cls, symbols: np.ndarray, bits: int) -> WaveletMatrix:
        planes, zeros, a = [], [], symbols
        for shift in range(bits - 1, -1, -1):
            flags = (a & a.dtype.type(1 << shift)) != 0
            planes.append(Bits.of(flags))
            zeros.append(int(len(a) - np.count_nonzero(flags)))
            a = np.concatenate([a.take(np.flatnonzero(~flags)), a.take(np.flatnonzero(flags))])
        return cls(len(symbols), planes, zeros)

    def access(self, i: np.ndarray) -> np.ndarray:
        out, i = np.zeros(len(i), np.int64), np.asarray(i, np.int64)
        for plane, z in zip(self.planes, self.zeros, strict=True):
            bit = plane.get(i).astype(np.int64)
            ones = plane.rank1(i)
            i = np.where(bit == 1, z + ones, i - ones)
            out = out * 2 + bit
        return out

    def rank(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        """Occurrences of symbol before position i."""
        a, b, last = np.zeros(len(i), np.int64), np.asarray(i, np.int64), len(self.planes) - 1
        for k, (plane, z) in enumerate(zip(self.planes, self.zeros, strict=True)):
            one = (symbol >> (last - k)) & 1 == 1
            ra, rb = plane.rank1(a), plane.rank1(b)
            a, b = np.where(one, z + ra, a - ra), np.where(one, z + rb, b - rb)
        return b - a

    def count(self, symbol: np.ndarray) -> np.ndarray:
        return self.rank(symbol, np.full(len(symbol), self.n, np.int64))

    def select(self, symbol: int, k: np.ndarray) -> np.ndarray:
        """Positions of the k-th occurrences (from 0) of one symbol; k must be below its count."""
        start, last = 0, len(self.planes) - 1
        for j, (plane, z) in enumerate(zip(self.planes, self.zeros, strict=True)):
            ones = int(plane.rank1(np.array([start]))[0])
            start = z + ones if symbol >> (last - j) & 1 else start - ones
        at = np.asarray(k, np.int64) + start
        for j in range(last, -1, -1):
            one = symbol >> (last - j) & 1
            at = self.planes[j].select(at - self.zeros[j] * one, one)
        return at

    def decode(self, kind=np.uint32) -> np.ndarray:
        """All symbols: planes are undone from the last to the first."""
        a = np.zeros(self.n, kind)
        for k in range(len(self.planes) - 1, -1, -1):
            flags = self.planes[k].flags()
            out = np.empty_like(a)
            out[np.flatnonzero(~flags)] = a[: self.zeros[k]]
            out[np.flatnonzero(flags)] = a[self.zeros[k] :] | kind(1 << (len(self.planes) - 1 - k))
            a = out
        return a

    def to_bytes(self, level: int = 1) -> bytes:
        squeeze = zstandard.ZstdCompressor(level=level)
        parts = [squeeze.compress(p.words.tobytes()) for p in self.planes]
        head = struct.pack(f"<QI{2 * len(parts)}Q", self.n, len(parts), *self.zeros, *map(len, parts))
        return head + b"".join(parts)

    @classmethod
    def from_bytes(cls, blob: bytes | memoryview) -> WaveletMatrix:
        n, k = struct.unpack_from("<QI", blob)
        rest = struct.unpack_from(f"<{2 * k}Q", blob, 12)
        at, planes, grow = 12 + 16 * k, [], zstandard.ZstdDecompressor()
        for size in rest[k:]:
            planes.append(Bits(np.frombuffer(grow.decompress(blob[at : at + size]), np.uint64), n))
            at += size
        return cls(n, planes, list(rest[:k]))
