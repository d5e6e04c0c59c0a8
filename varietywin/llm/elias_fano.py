"""Elias-Fano coding of a non-decreasing sequence, with sampled select, in numpy."""

from __future__ import annotations

import struct

import numpy as np

_HEAD = struct.Struct("<QQBxxxI")
#: Every so many set bits of the upper part, the place of one is kept.
SAMPLE = 64


class EliasFano:
    """values[i] in near-minimal space: low bits packed, high parts in unary, select by samples and popcounts.

    Empty sequences are allowed; values must be non-decreasing and not negative.
    """

    def __init__(self, n: int, top: int, width: int, low: np.ndarray, high: np.ndarray, samples: np.ndarray):
        self.n, self.top, self.width, self.low, self.high, self.samples = n, top, width, low, high, samples

    @classmethod
    def encode(cls, values: np.ndarray) -> EliasFano:
        v = np.asarray(values, np.uint64)
        n, top = len(v), int(v[-1]) if len(v) else 0
        if n and (v[1:] < v[:-1]).any():
            raise ValueError("values must not decrease")
        width = max(0, (top // n).bit_length() - 1) if n else 0
        if width:
            low = np.packbits(((v[:, None] >> np.arange(width, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8), bitorder="little")
        else:
            low = np.zeros(0, np.uint8)
        ones = (v >> np.uint64(width)).astype(np.int64) + np.arange(n)
        bits = np.zeros((int(ones[-1]) + 1 if n else 0), np.uint8)
        bits[ones] = 1
        return cls(n, top, width, low, np.packbits(bits, bitorder="little"), ones[::SAMPLE].astype("<u4"))

    def to_bytes(self) -> bytes:
        head = _HEAD.pack(self.n, self.top, self.width, len(self.high))
        return head + self.high.tobytes() + self.samples.tobytes() + self.low.tobytes()

    @classmethod
    def from_bytes(cls, raw: bytes) -> EliasFano:
        n, top, width, n_high = _HEAD.unpack_from(raw)
        at = _HEAD.size
        high = np.frombuffer(raw, np.uint8, n_high, at)
        n_samples = -(-n // SAMPLE)
        samples = np.frombuffer(raw, "<u4", n_samples, at + n_high)
        low = np.frombuffer(raw, np.uint8, -1, at + n_high + 4 * n_samples)
        return cls(n, top, width, low, high, samples)

    def select(self, i: int) -> int:
        """values[i], from the nearest sample on."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        place, left = int(self.samples[i // SAMPLE]), i % SAMPLE
        byte, skip = divmod(place, 8)
        word = int(self.high[byte]) & (0xFF << skip)
        while left >= word.bit_count():
            left -= word.bit_count()
            byte += 1
            word = int(self.high[byte])
        for _ in range(left):
            word &= word - 1
        place = 8 * byte + (word & -word).bit_length() - 1
        at, end = i * self.width, (i + 1) * self.width
        low = int.from_bytes(self.low[at >> 3 : (end + 7) >> 3].tobytes(), "little") >> (at & 7)
        return (place - i) << self.width | low & (1 << self.width) - 1

    def decode(self) -> np.ndarray:
        """All values as int64."""
        ones = np.flatnonzero(np.unpackbits(self.high, bitorder="little"))[: self.n]
        upper = (ones - np.arange(self.n)).astype(np.int64) << self.width
        if not self.width:
            return upper
        bits = np.unpackbits(self.low, count=self.n * self.width, bitorder="little").reshape(self.n, self.width)
        return upper | bits.astype(np.int64) @ (np.int64(1) << np.arange(self.width, dtype=np.int64))
