"""Elias-Fano code of a non-decreasing sequence, with a select structure.

n values up to u take n * (2 + log2(u / n)) bits: the low bits of each packed, the
high parts as unary gaps in one bit string. Select finds the i-th one through the
bit positions of each SAMPLE-th one (32-bit, kept per chunk), so no table of
64-bit offsets is needed.
"""

from __future__ import annotations

import struct

import numpy as np

SAMPLE = 256
_HEAD = struct.Struct("<QQB")


class EliasFano:
    def __init__(self, n: int, upper: int, low_bits: int, low: np.ndarray, high: np.ndarray):
        self.n, self.upper, self.low_bits, self.low, self.high = n, upper, low_bits, low, high
        counts = np.bitwise_count(high).astype(np.int64) if len(high) else np.zeros(0, np.int64)
        self._before = np.concatenate([[0], np.cumsum(counts)])
        # the byte that holds each SAMPLE-th one
        self.samples = np.searchsorted(self._before, np.arange(0, n, SAMPLE), side="right").astype(np.uint32) - np.uint32(1) if n else np.zeros(0, np.uint32)

    @classmethod
    def build(cls, values) -> EliasFano:
        v = np.asarray(values, np.uint64)
        n = len(v)
        upper = int(v[-1]) if n else 0
        low_bits = max(0, (upper // n).bit_length() - 1) if n else 0
        high = (v >> np.uint64(low_bits)).astype(np.int64) + np.arange(n)
        bits = np.zeros(int(high[-1]) + 1 if n else 0, np.uint8)
        bits[high] = 1
        low = np.zeros(0, np.uint8)
        if low_bits:
            shifts = np.arange(low_bits, dtype=np.uint64)
            low = np.packbits(((v[:, None] >> shifts) & np.uint64(1)).astype(np.uint8).ravel(), bitorder="little")
        return cls(n, upper, low_bits, low, np.packbits(bits, bitorder="little"))

    def select(self, i: int) -> int:
        """Value number i."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        at = int(self.samples[i // SAMPLE])
        left = i - int(self._before[at])
        while (here := int(self.high[at]).bit_count()) <= left:
            left -= here
            at += 1
        byte = int(self.high[at])
        for _ in range(left):
            byte &= byte - 1
        high = at * 8 + ((byte & -byte).bit_length() - 1) - i
        return (high << self.low_bits) | self._low(i)

    def _low(self, i: int) -> int:
        if not self.low_bits:
            return 0
        begin = i * self.low_bits
        chunk = int.from_bytes(self.low[begin // 8 : (begin + self.low_bits + 7) // 8].tobytes(), "little")
        return (chunk >> (begin % 8)) & ((1 << self.low_bits) - 1)

    def all(self) -> np.ndarray:
        """Every value, in order."""
        high = np.flatnonzero(np.unpackbits(self.high, bitorder="little")).astype(np.uint64) - np.arange(self.n, dtype=np.uint64)
        if not self.low_bits:
            return high
        bits = np.unpackbits(self.low, bitorder="little")[: self.n * self.low_bits].reshape(self.n, self.low_bits)
        low = (bits.astype(np.uint64) << np.arange(self.low_bits, dtype=np.uint64)).sum(axis=1, dtype=np.uint64)
        return (high << np.uint64(self.low_bits)) | low

    def to_bytes(self) -> bytes:
        return _HEAD.pack(self.n, self.upper, self.low_bits) + struct.pack("<QQ", len(self.low), len(self.high)) + self.low.tobytes() + self.high.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> EliasFano:
        n, upper, low_bits = _HEAD.unpack_from(data)
        a, b = struct.unpack_from("<QQ", data, _HEAD.size)
        raw = np.frombuffer(data, np.uint8, offset=_HEAD.size + 16)
        return cls(n, upper, low_bits, raw[:a], raw[a : a + b])
