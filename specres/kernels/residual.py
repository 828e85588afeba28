"""Coding of the residual: low bits densely, high bits as ranked outliers, parted at a cut bit."""

from __future__ import annotations

import numpy as np

from specres.kernels.bits import Reader, bit_length, fixed_bits, width_for
from specres.kernels.frequency import FIRST_WIDTH, ranked_bits, read_ranked

#: A residual that is all zero has no streams.
NOTHING = -1


def cut_from_sigma(sigma: np.ndarray) -> np.ndarray:
    """The cut at twice the predicted deviation, 0 at least."""
    with np.errstate(divide="ignore"):
        return np.maximum(np.ceil(np.log2(np.maximum(sigma, 1e-300))) + 1, 0).astype(np.int64)


def partition(r: np.ndarray, cut: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Low magnitudes, signs and high parts. The sign stands on its own: a low part of 0 keeps it."""
    size = np.abs(r)
    return size & ((1 << cut) - 1), (r < 0).astype(np.int64), size >> cut


def joined(low: np.ndarray, sign: np.ndarray, high: np.ndarray, cut: int) -> np.ndarray:
    size = (high << cut) | low
    return np.where(sign > 0, -size, size)


def cost_estimate(n: int, cut: np.ndarray) -> np.ndarray:
    return n * (np.asarray(cut) + 1)


def cut_costs(r: np.ndarray) -> np.ndarray:
    """Exact bits of both streams for each cut from 0 to the widest value's bits (rows x cuts), without the count.

    Ranked packing sees only how many values exceed the cut and by how many bits, so a histogram of bit
    lengths holds all that every cut needs.
    """
    rows, n = r.shape
    b = bit_length(r)
    top = int(b.max(initial=0))
    hist = np.zeros((rows, top + 2), np.int64)
    np.add.at(hist, (np.arange(rows)[:, None], b), 1)
    lengths = np.arange(top + 2)
    count = np.cumsum(hist[:, ::-1], axis=1)[:, ::-1]  # at least this long
    total = np.cumsum((hist * lengths)[:, ::-1], axis=1)[:, ::-1]
    longest = b.max(axis=1, initial=0).astype(np.int64)
    out = np.empty((rows, top + 1), np.int64)
    for cut in range(top + 1):
        over = count[:, cut + 1]
        shortest = cut + 1 + (hist[:, cut + 1 :] > 0).argmax(axis=1)
        out[:, cut] = n * (cut + 1) + np.where(over > 0, FIRST_WIDTH + longest - shortest + over - 1 + total[:, cut + 1] - cut * over + over * width_for(n), 0)
    return out


def cut_exact(r: np.ndarray) -> np.ndarray:
    return cut_costs(r).argmin(axis=1)


def splitbit_cost(r: np.ndarray, cut: np.ndarray) -> np.ndarray:
    """Length of ``splitbit_bits`` of each row at its own cut, without writing it."""
    n = r.shape[1]
    b = bit_length(r).astype(np.int64)
    over = b > cut[:, None]
    count = over.sum(axis=1)
    shortest, longest = np.where(over, b, 99).min(axis=1, initial=99), b.max(axis=1, initial=0)
    high = np.where(over, b - cut[:, None], 0).sum(axis=1)
    outliers = np.where(count > 0, FIRST_WIDTH + longest - shortest + count - 1 + high + count * width_for(n), 0)
    return np.where(cut == NOTHING, 0, n * (cut + 1) + width_for(n + 1) + outliers)


def splitbit_bits(r: np.ndarray, cut: int) -> np.ndarray:
    if cut == NOTHING:
        return np.empty(0, np.uint8)
    low, sign, high = partition(r, cut)
    n = len(r)
    return np.concatenate((fixed_bits((sign << cut) | low, cut + 1), fixed_bits(np.array([np.count_nonzero(high)]), width_for(n + 1)), ranked_bits(high, n, signed=False)))


def read_splitbit(source: Reader, n: int, cut: int) -> np.ndarray:
    if cut == NOTHING:
        return np.zeros(n, np.int64)
    field = source.fixed(n, cut + 1).astype(np.int64)
    count = source.number(width_for(n + 1))
    high = read_ranked(source, count, n, n, signed=False)
    return joined(field & ((1 << cut) - 1), field >> cut, high, cut)


def bitpack_bits(r: np.ndarray) -> np.ndarray:
    """Every value in as many bits as the largest needs, and its sign."""
    width = int(bit_length(r).max(initial=0))
    return np.concatenate((fixed_bits(np.array([width]), FIRST_WIDTH), fixed_bits(((r < 0).astype(np.uint64) << np.uint64(width)) | np.abs(r).astype(np.uint64), width + 1) if width else np.empty(0, np.uint8)))


def read_bitpack(source: Reader, n: int) -> np.ndarray:
    width = source.number(FIRST_WIDTH)
    if not width:
        return np.zeros(n, np.int64)
    field = source.fixed(n, width + 1)
    size = (field & np.uint64((1 << width) - 1)).astype(np.int64)
    return np.where(field >> np.uint64(width) > 0, -size, size)


def bitpack_cost(r: np.ndarray) -> np.ndarray:
    width = bit_length(r).max(axis=1, initial=0).astype(np.int64)
    return FIRST_WIDTH + np.where(width > 0, r.shape[1] * (width + 1), 0)
