"""A wavelet matrix: succinct bit planes with rank and select over a sequence of small integers, in one compressed blob."""

from __future__ import annotations

import struct

import numpy as np
import zstandard

MAGIC = b"WMX1"


class Plane:
    """One bit plane with a count of set bits before each 64-bit word."""

    def __init__(self, packed: np.ndarray, n: int):
        padded = np.zeros((n // 64 + 1) * 8, np.uint8)
        padded[: len(packed)] = packed
        self.n, self.packed = n, packed
        self.words = padded.view(np.uint64)
        self.before = np.concatenate([[0], np.cumsum(np.bitwise_count(self.words), dtype=np.int64)])

    def bits(self) -> np.ndarray:
        return np.unpackbits(self.packed, count=self.n, bitorder="little").view(bool)

    def rank1(self, at: np.ndarray) -> np.ndarray:
        """Set bits before each position (0 to n)."""
        word, bit = at >> 6, (at & 63).astype(np.uint64)
        below = (np.uint64(1) << bit) - np.uint64(1)
        return self.before[word] + np.bitwise_count(self.words[word] & below)

    def get(self, at: np.ndarray) -> np.ndarray:
        return (self.words[at >> 6] >> (at & 63).astype(np.uint64)) & np.uint64(1)

    def select(self, k: np.ndarray, one: bool) -> np.ndarray:
        """Position of the k-th (from 0) set or clear bit."""
        count = self.before if one else np.arange(len(self.before)) * 64 - self.before
        word = np.searchsorted(count, k, "right") - 1
        left = k - count[word]
        bits = np.unpackbits(self.words[word].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little") if len(word) else np.zeros((0, 64), np.uint8)
        run = np.cumsum(bits if one else 1 - bits, axis=1)
        return word * 64 + np.argmax(run == (left + 1)[:, None], axis=1)


class WaveletMatrix:
    def __init__(self, planes: list[Plane], zeros: list[int], n: int):
        self.planes, self.zeros, self.n, self.levels = planes, zeros, n, len(planes)

    @classmethod
    def build(cls, values: np.ndarray, levels: int | None = None) -> WaveletMatrix:
        v, n = values, len(values)
        levels = levels or max(1, int(values.max()).bit_length() if n else 1)
        planes, zeros = [], []
        for level in range(levels - 1, -1, -1):
            bit = (v & v.dtype.type(1 << level)) != 0
            planes.append(Plane(np.packbits(bit, bitorder="little"), n))
            zeros.append(n - int(np.count_nonzero(bit)))
            v = np.concatenate([np.compress(~bit, v), np.compress(bit, v)])  # faster than masks
        return cls(planes, zeros, n)

    def access(self, at: np.ndarray) -> np.ndarray:
        at, out = np.asarray(at, np.int64), np.zeros(len(at), np.int64)
        for plane, z in zip(self.planes, self.zeros, strict=True):
            bit, ones = plane.get(at).astype(bool), plane.rank1(at)
            at = np.where(bit, z + ones, at - ones)
            out = out * 2 + bit
        return out

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Occurrences of each symbol before its position."""
        symbol = np.asarray(symbol, np.int64)
        return self._down(symbol, np.asarray(at, np.int64)) - self._down(symbol, np.zeros(len(symbol), np.int64))

    def _down(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        for k, (plane, z) in enumerate(zip(self.planes, self.zeros, strict=True)):
            one = (symbol >> (self.levels - 1 - k)) & 1 == 1
            ones = plane.rank1(at)
            at = np.where(one, z + ones, at - ones)
        return at

    def starts(self, symbols: np.ndarray) -> np.ndarray:
        """Where each symbol's block begins in the lowest order."""
        return self._down(np.asarray(symbols, np.int64), np.zeros(len(symbols), np.int64))

    def count(self, symbol: int) -> int:
        return int(self.rank(np.array([symbol]), np.array([self.n]))[0]) if symbol < 1 << self.levels else 0

    def locate(self, symbol: int) -> np.ndarray:
        """All positions of a symbol, in ascending order."""
        k = self.count(symbol)
        if not k:
            return np.zeros(0, np.int64)
        at = int(self.starts(np.array([symbol]))[0]) + np.arange(k)
        for j in range(self.levels - 1, -1, -1):
            one = symbol >> (self.levels - 1 - j) & 1 == 1
            at = self.planes[j].select(at - self.zeros[j] if one else at, one)
        return at

    def decode(self) -> np.ndarray:
        """The whole sequence."""
        out = np.zeros(self.n, np.uint32 if self.levels > 16 else np.uint16)
        for k in range(self.levels - 1, -1, -1):
            bit, z = self.planes[k].bits(), self.zeros[k]
            up = np.empty_like(out)
            up[np.flatnonzero(~bit)] = out[:z]
            up[np.flatnonzero(bit)] = out[z:] | out.dtype.type(1 << (self.levels - 1 - k))
            out = up
        return out

    def to_bytes(self) -> bytes:
        pack = zstandard.ZstdCompressor(level=1)
        parts = [pack.compress(p.packed.tobytes()) for p in self.planes]
        head = MAGIC + struct.pack("<QI", self.n, self.levels) + b"".join(struct.pack("<QQ", z, len(p)) for z, p in zip(self.zeros, parts, strict=True))
        return head + b"".join(parts)

    @classmethod
    def from_bytes(cls, blob: bytes) -> WaveletMatrix:
        if blob[:4] != MAGIC:
            raise ValueError("not a wavelet matrix")
        n, levels = struct.unpack_from("<QI", blob, 4)
        heads = [struct.unpack_from("<QQ", blob, 16 + 16 * k) for k in range(levels)]
        at, planes, unpack = 16 + 16 * levels, [], zstandard.ZstdDecompressor()
        for _, size in heads:
            planes.append(Plane(np.frombuffer(unpack.decompress(blob[at : at + size], max_output_size=n // 8 + 1), np.uint8), n))
            at += size
        return cls(planes, [z for z, _ in heads], n)
