"""Elias-Fano sequences over numpy, built once and queried in batches from memory-mapped arrays.

A non-decreasing sequence is split into low bits, stored as byte planes, and high bits, stored in unary
in one bit vector with a count of ones before every 64-bit word.
"""

from __future__ import annotations

import numpy as np

_U = np.uint64


def _places_in_byte() -> np.ndarray:
    """Position of the k-th one of every byte, at byte * 8 + k."""
    out = np.zeros((256, 8), dtype=np.int64)
    for byte in range(256):
        ones = [i for i in range(8) if byte >> i & 1]
        out[byte, : len(ones)] = ones
    return out.ravel()


_IN_BYTE = _places_in_byte()
_EACH, _TOPS = _U(0x0101010101010101), _U(0x8080808080808080)


def _select_in_word(word: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Position of the one with this rank (from 0) in each word: first its byte, from the running counts of ones of
    all eight bytes at once, then its place in the byte."""
    ones = word - ((word >> _U(1)) & _U(0x5555555555555555))
    ones = (ones & _U(0x3333333333333333)) + ((ones >> _U(2)) & _U(0x3333333333333333))
    running = ((ones + (ones >> _U(4))) & _U(0x0F0F0F0F0F0F0F0F)) * _EACH
    rank = rank.astype(_U)
    shift = np.bitwise_count(((rank * _EACH) | _TOPS) - running & _TOPS).astype(_U) << _U(3)
    before = ((running << _U(8)) >> shift) & _U(255)
    return (shift + _IN_BYTE[(((word >> shift) & _U(255)) << _U(3)) + rank - before].astype(_U)).astype(np.int64)


class EliasFano:
    """arrays: [n, low bits], high words, ones and zeros before each word, then the low byte planes.

    All of them are used where they lie, in a mapped file: an opened sequence has no memory of its own."""

    def __init__(self, arrays: list[np.ndarray]):
        self.n, self.low_bits = arrays[0].tolist()
        self.words, self.ones, self.zeros = arrays[1:4]
        self.planes = arrays[4:]
        self.high_end = int(self.zeros[-1]) + 64 - int(np.bitwise_count(self.words[-1])) if len(self.words) else 0

    @staticmethod
    def arrays_of(values: np.ndarray) -> list[np.ndarray]:
        """``values``: non-decreasing non-negative integers."""
        return EliasFano.arrays_from([values], len(values), int(values[-1]) if len(values) else 0)

    @staticmethod
    def arrays_from(chunks, n: int, last: int) -> list[np.ndarray]:
        """``chunks`` of one non-decreasing sequence of n non-negative integers up to ``last``; each is packed on its own, so
        that the sequence never lies unpacked in memory."""
        ratio = (last + 1) // n if n else 1
        low_bits = min(56, max(0, ratio.bit_length() - 1))  # about two values to each high part
        size = ((last >> low_bits) + n) // 64 + 1 if n else 1
        words = np.zeros(size, dtype=_U)
        planes = [np.empty(n, dtype=np.uint8) for _ in range(-(-low_bits // 8))]
        at = 0
        for values in chunks:
            if not len(values):
                continue
            values = values.astype(_U)
            to = at + len(values)
            place = (values >> _U(low_bits)).astype(np.int64) + np.arange(at, to)
            begin, end = int(place[0]) >> 6, (int(place[-1]) >> 6) + 1
            bits = np.zeros((end - begin) * 64, dtype=np.uint8)
            bits[place - 64 * begin] = 1
            words[begin:end] |= np.packbits(bits, bitorder="little").view(_U)
            low = values & _U((1 << low_bits) - 1)
            for k, plane in enumerate(planes):
                plane[at:to] = (low >> _U(8 * k)) & _U(255)
            at = to
        ones = np.concatenate([[0], np.cumsum(np.bitwise_count(words), dtype=np.int64)[:-1]])
        zeros = np.arange(size, dtype=np.int64) * 64 - ones
        kind = np.uint32 if size < 1 << 26 else np.int64
        return [np.array([n, low_bits], dtype=np.int64), words, ones.astype(kind), zeros.astype(kind), *planes]

    @staticmethod
    def parts(low_bits: int) -> int:
        return 4 + -(-low_bits // 8)

    def _low(self, i: np.ndarray) -> np.ndarray:
        out = np.zeros(len(i), dtype=np.int64)
        for k, plane in enumerate(self.planes):
            out |= plane[i].astype(np.int64) << (8 * k)
        return out

    def _select(self, before: np.ndarray, k: np.ndarray, flip: bool) -> np.ndarray:
        word = np.searchsorted(before, k.astype(before.dtype), "right") - 1
        x = self.words[word]
        return word * 64 + _select_in_word(~x if flip else x, k - before[word])

    def access(self, i: np.ndarray) -> np.ndarray:
        """The i-th values."""
        return ((self._select(self.ones, i, False) - i) << self.low_bits) | self._low(i)

    def find(self, x: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Index of each x among the values begin..end-1, or -1."""
        out = np.full(len(x), -1, dtype=np.int64)
        high = x >> self.low_bits
        ok = np.flatnonzero((begin < end) & (high < self.high_end))
        if not len(ok):
            return out
        h, low = high[ok], x[ok] & ((1 << self.low_bits) - 1)
        lo = np.zeros(len(ok), dtype=np.int64)
        past = np.flatnonzero(h > 0)
        lo[past] = self._select(self.zeros, h[past] - 1, True) + 1 - h[past]
        hi = np.minimum(self._select(self.zeros, h, True) - h, end[ok])
        lo = np.maximum(lo, begin[ok])
        last = hi.copy()
        live = np.flatnonzero(lo < hi)
        while len(live):
            mid = (lo[live] + hi[live]) >> 1
            less = self._low(mid) < low[live]
            lo[live[less]] = mid[less] + 1
            hi[live[~less]] = mid[~less]
            live = live[lo[live] < hi[live]]
        inside = np.flatnonzero(lo < last)
        hit = inside[self._low(lo[inside]) == low[inside]]
        out[ok[hit]] = lo[hit]
        return out
