"""Elias-Fano sequences as numpy arrays over one buffer, so that they can be memory-mapped and used in place."""

from __future__ import annotations

import numpy as np

_U = np.uint64


class EliasFano:
    """A monotone sequence: ``low`` bits packed, high parts in unary; access, decoding and successor search."""

    def __init__(self, buffer: np.ndarray):
        head = np.frombuffer(buffer[:32].tobytes(), np.int64)
        self.n, self.bits, n_low, n_high = map(int, head)
        self.low = buffer[32 : 32 + n_low].view(_U)
        self.high = buffer[32 + n_low : 32 + n_low + n_high]
        # ones before each 64-bit word of the upper part
        self.size = 32 + n_low + n_high
        self._rank: np.ndarray | None = None
        self.top = int(self.access(np.array([self.n - 1]))[0]) if self.n else 0

    @staticmethod
    def encode(x: np.ndarray) -> np.ndarray:
        """Bytes of the sorted uint64 values ``x``."""
        x = x.astype(_U)
        n, top = len(x), int(x[-1]) if len(x) else 0
        bits = max(0, (top // max(n, 1)).bit_length() - 1) if n else 0
        low = np.zeros((n * bits + 63) // 64 + 1, _U)
        if bits:
            at = np.arange(n, dtype=_U) * _U(bits)
            word, off, v = (at >> _U(6)).astype(np.int64), at & _U(63), x & _U((1 << bits) - 1)
            np.bitwise_or.at(low, word, v << off)
            over = off + _U(bits) > _U(64)
            np.bitwise_or.at(low, word[over] + 1, v[over] >> (_U(64) - off[over]))
        places = (x >> _U(bits)).astype(np.int64) + np.arange(n)
        size = (int(places[-1]) + 1 if n else 0) + 63
        marks = np.zeros(size // 64 * 64 + 64, np.uint8)
        marks[places] = 1
        high = np.packbits(marks, bitorder="little")
        head = np.array([n, bits, low.nbytes, high.nbytes], np.int64)
        return np.concatenate([head.view(np.uint8), low.view(np.uint8), high])

    def _lows(self, i: np.ndarray) -> np.ndarray:
        if not self.bits:
            return np.zeros(len(i), _U)
        at = i.astype(_U) * _U(self.bits)
        word, off = (at >> _U(6)).astype(np.int64), at & _U(63)
        v = self.low[word] >> off
        over = off + _U(self.bits) > _U(64)
        v[over] |= self.low[word[over] + 1] << (_U(64) - off[over])
        return v & _U((1 << self.bits) - 1)

    def decode(self) -> np.ndarray:
        """All values, sequentially."""
        places = np.flatnonzero(np.unpackbits(self.high, bitorder="little"))[: self.n]
        i = np.arange(self.n)
        return ((places - i).astype(_U) << _U(self.bits)) | self._lows(i)

    def _place(self, j: np.ndarray, ones: bool) -> np.ndarray:
        """Bit places of the j-th ones, or zeros, of the upper part: by a directory of its words, then by halves of the word."""
        if self._rank is None:
            self._words = self.high.view(_U)
            self._rank = np.append(0, np.cumsum(np.bitwise_count(self._words), dtype=np.int64))
            self._rank0 = np.arange(len(self._rank)) * 64 - self._rank
        before = self._rank if ones else self._rank0
        word = np.searchsorted(before, j, "right") - 1
        left = (j - before[word]).astype(np.int8)
        bits = self._words[word] if ones else ~self._words[word]
        place = word * 64
        for half in (32, 16, 8, 4, 2, 1):
            have = np.bitwise_count(bits & _U((1 << half) - 1)).view(np.int8)
            go = left >= have
            left -= have * go
            step = go * np.uint8(half)
            bits >>= step
            place += step
        return place

    def access(self, i: np.ndarray) -> np.ndarray:
        """Values at the places ``i``, by select on the upper part."""
        i = np.asarray(i, np.int64)
        return ((self._place(i, True) - i).astype(_U) << _U(self.bits)) | self._lows(i)

    def _among(self, lo: np.ndarray, hi: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(successor places, whether one holds ``value``): the zeros of the upper part say where the values with the same
        high bits are; among them (few, by the choice of bits) it is a binary search by the low bits."""
        lo, hi, value = np.asarray(lo, np.int64), np.asarray(hi, np.int64), np.asarray(value).astype(_U)
        if not self.n:
            return hi.copy(), np.zeros(len(hi), bool)
        top = self.top >> self.bits
        high = (value >> _U(self.bits)).astype(np.int64)
        over = (value >> _U(self.bits)) > _U(top)
        high[over] = top
        end = self._place(high, False) - high
        begin = np.zeros(len(high), np.int64)
        some = np.flatnonzero(high)
        begin[some] = self._place(high[some] - 1, False) - (high[some] - 1)
        begin[over] = end[over]
        at, last = np.minimum(np.maximum(begin, lo), hi), np.minimum(np.maximum(end, lo), hi)
        low, stop = value & _U((1 << self.bits) - 1), last.copy()
        live = np.flatnonzero(at < stop)
        while len(live):
            mid = (at[live] + stop[live]) >> 1
            below = self._lows(mid) < low[live]
            at[live] = np.where(below, mid + 1, at[live])
            stop[live] = np.where(below, stop[live], mid)
            live = live[at[live] < stop[live]]
        same, there = np.zeros(len(at), bool), np.flatnonzero(at < last)
        same[there] = self._lows(at[there]) == low[there]
        return at, same

    def successor(self, lo: np.ndarray, hi: np.ndarray, value: np.ndarray) -> np.ndarray:
        """First place in lo .. hi-1 whose value is not below ``value`` (hi if there is none)."""
        return self._among(lo, hi, value)[0]

    def find(self, lo: np.ndarray, hi: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places, whether they hold ``value``) by successor search in lo .. hi-1; a place that holds it not is any."""
        at, same = self._among(lo, hi, value)
        return np.minimum(at, max(self.n - 1, 0)), same
