"""Bit lengths, and writing and reading of bit fields without a loop over values."""

from __future__ import annotations

import numpy as np


def bit_length(a: np.ndarray) -> np.ndarray:
    """Bits of |a|: 0 for 0, else floor(log2 |a|) + 1; exact over the whole int64 range."""
    if a.dtype.kind == "f":
        return np.where(a == 0, 0, np.frexp(a)[1]).astype(np.uint8)
    size = np.abs(a).astype(np.uint64) if a.dtype.kind == "i" else a.astype(np.uint64)
    size = np.where(a == np.iinfo(np.int64).min, np.uint64(1 << 63), size) if a.dtype == np.int64 else size
    out = np.where(size == 0, 0, np.frexp(size.astype(np.float64))[1]).astype(np.int64)
    # beyond 53 bits the float may have been rounded up to the next power of two
    low = np.clip(out - 1, 0, 63).astype(np.uint64)
    return (out - ((out > 53) & ((out > 64) | (size >> low == 0)))).astype(np.uint8)


def width_for(bound: int) -> int:
    """Bits of a field that holds 0 to bound - 1."""
    return max(0, int(bound - 1).bit_length()) if bound > 1 else 0


def fixed_bits(values: np.ndarray, width: int) -> np.ndarray:
    """Each value as ``width`` bits, most significant first."""
    if width == 0 or not len(values):
        return np.empty(0, np.uint8)
    wide = np.ascontiguousarray(values.astype(">u8")).view(np.uint8).reshape(len(values), 8)
    used = -(-width // 8)
    return np.unpackbits(wide[:, 8 - used :], axis=1)[:, 8 * used - width :].ravel()


def field_bits(values: np.ndarray, widths: np.ndarray) -> np.ndarray:
    """Each value in a field of its own width."""
    widths = widths.astype(np.int64)
    total = int(widths.sum())
    if not total:
        return np.empty(0, np.uint8)
    owner = np.repeat(np.arange(len(widths)), widths)
    below = np.repeat(np.cumsum(widths), widths) - np.arange(total) - 1
    return ((values.astype(np.uint64)[owner] >> below.astype(np.uint64)) & np.uint64(1)).astype(np.uint8)


def drop_bits(widths: np.ndarray) -> np.ndarray:
    """A non-increasing width sequence after its first entry: ones for each step down, a zero for each entry."""
    if len(widths) < 2:
        return np.empty(0, np.uint8)
    drops = int(widths[0]) - widths[1:].astype(np.int64)
    out = np.ones(len(drops) + int(drops[-1]), np.uint8)
    out[np.arange(len(drops)) + drops] = 0
    return out


class Reader:
    """Reads fields from a frame; running past its end is an error."""

    def __init__(self, raw: bytes):
        self.size = 8 * len(raw)
        self.raw = np.frombuffer(raw + bytes(16), np.uint8)
        self.words = np.ndarray(shape=(len(self.raw) - 7,), dtype=">u8", buffer=self.raw.data, strides=(1,))
        self.at = 0

    def _advance(self, bits: int) -> int:
        at, self.at = self.at, self.at + bits
        if self.at > self.size:
            raise ValueError("the frame ends inside a field")
        return at

    def number(self, width: int) -> int:
        return int(self.fields(np.array([width]))[0]) if width else 0

    def fields(self, widths: np.ndarray) -> np.ndarray:
        widths = widths.astype(np.int64)
        ends = np.cumsum(widths)
        at = self._advance(int(ends[-1]) if len(ends) else 0) + ends - widths
        return self.at_places(at, widths) if len(widths) else np.empty(0, np.uint64)

    def at_places(self, at: np.ndarray, widths: np.ndarray) -> np.ndarray:
        """Fields that begin at the bits ``at``."""
        byte, shift = at >> 3, (at & 7).astype(np.uint64)
        head = self.words[byte].astype(np.uint64) << shift
        tail = self.raw[byte + 8].astype(np.uint64) >> (np.uint64(8) - shift)
        word = np.where(shift > 0, head | tail, head)
        return np.where(widths > 0, word >> (np.uint64(64) - np.maximum(widths, 1).astype(np.uint64)), np.uint64(0))

    def fixed(self, count: int, width: int) -> np.ndarray:
        return self.fields(np.full(count, width)) if width and count else np.zeros(count, np.uint64)

    def drops(self, count: int, first: int) -> np.ndarray:
        """Widths of a non-increasing sequence of ``count`` entries that begins with ``first``."""
        if count < 2:
            return np.full(count, first)
        most = count - 1 + first
        byte = self.at >> 3
        bits = np.unpackbits(self.raw[byte : byte + (most >> 3) + 2])[self.at & 7 :][:most]
        zeros = np.flatnonzero(bits == 0)[: count - 1]
        if len(zeros) < count - 1:
            raise ValueError("the widths of a frame are damaged")
        self._advance(int(zeros[-1]) + 1)
        return np.concatenate(([first], first - (zeros - np.arange(count - 1))))
