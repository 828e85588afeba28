"""Coding of a quantised spectrum: layered low part, sparse tail, and the index that parts them."""

from __future__ import annotations

import numpy as np

from specres.kernels.bits import Reader, bit_length, drop_bits, field_bits, fixed_bits, width_for

#: Bits of the first width of a layered sequence (widths are 0 to 64).
FIRST_WIDTH = 7
WIDTH_CODES = ("unary", "rle", "min")
#: Bits of a step down in a run-length coded width sequence.
_STEP = 7


def layered_widths(a: np.ndarray) -> np.ndarray:
    """Each position's width: the largest bit length from there on."""
    return np.maximum.accumulate(bit_length(a)[..., ::-1], axis=-1)[..., ::-1]


def width_drops(widths: np.ndarray) -> np.ndarray:
    return widths[..., :-1].astype(np.int64) - widths[..., 1:]


def _run_starts(widths: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate(([True], widths[1:] != widths[:-1])))


def width_bits(widths: np.ndarray, code: str = "unary") -> np.ndarray:
    """The width stream of one sequence after its first width."""
    if len(widths) < 2:
        return np.empty(0, np.uint8)
    if code == "unary":
        return drop_bits(widths)
    if code == "rle":
        starts = _run_starts(widths)
        runs = np.diff(np.append(starts, len(widths)))
        steps = np.append(widths[starts][:-1].astype(np.int64) - widths[starts][1:], 0)
        run = width_for(len(widths) + 1)
        return field_bits(np.stack([runs, steps], 1).ravel(), np.tile([run, _STEP], len(runs)))
    unary, rle = width_bits(widths, "unary"), width_bits(widths, "rle")
    return np.concatenate(([1], rle) if len(rle) < len(unary) else ([0], unary)).astype(np.uint8)


def read_widths(source: Reader, count: int, first: int, code: str) -> np.ndarray:
    if count < 2:
        return np.full(count, first)
    if code == "min":
        code = "rle" if source.number(1) else "unary"
    if code == "unary":
        return source.drops(count, first)
    out, width = np.empty(count, np.int64), first
    at, run = 0, width_for(count + 1)
    while at < count:
        length, step = source.number(run), source.number(_STEP)
        if not length:
            raise ValueError("the widths of a frame are damaged")
        out[at : at + length] = width
        at, width = at + length, width - step
    return out


def signed_fields(a: np.ndarray, widths: np.ndarray) -> np.ndarray:
    """Sign and magnitude of each value in width + 1 bits."""
    size = np.abs(a).astype(np.uint64)
    sign = (a < 0).astype(np.uint64)
    return field_bits(np.stack([sign, size], 1).ravel(), np.stack([np.ones_like(widths), widths], 1).ravel())


def layered_bits(a: np.ndarray, code: str = "unary", signed: bool = True) -> np.ndarray:
    if not len(a):
        return np.empty(0, np.uint8)
    w = layered_widths(a).astype(np.int64)
    payload = signed_fields(a, w) if signed else field_bits(a.astype(np.uint64), w)
    return np.concatenate((fixed_bits(w[:1], FIRST_WIDTH), width_bits(w, code), payload))


def read_layered(source: Reader, count: int, code: str = "unary", signed: bool = True) -> np.ndarray:
    if not count:
        return np.empty(0, np.int64)
    w = read_widths(source, count, source.number(FIRST_WIDTH), code)
    if not signed:
        return source.fields(w).astype(np.int64)
    got = source.fields(np.stack([np.ones_like(w), w], 1).ravel()).reshape(-1, 2)
    return np.where(got[:, 0] > 0, -got[:, 1].astype(np.int64), got[:, 1].astype(np.int64))


def width_cost(widths: np.ndarray, code: str = "unary") -> int:
    if len(widths) < 2:
        return 0
    unary = int(widths[0]) - int(widths[-1]) + len(widths) - 1
    rle = len(_run_starts(widths)) * (width_for(len(widths) + 1) + _STEP)
    return {"unary": unary, "rle": rle, "min": 1 + min(unary, rle)}[code]


def layered_cost(a: np.ndarray, code: str = "unary", signed: bool = True) -> int:
    """Bits of ``layered_bits`` without writing them."""
    if not len(a):
        return 0
    w = layered_widths(a).astype(np.int64)
    return FIRST_WIDTH + width_cost(w, code) + int(w.sum()) + signed * len(a)


def sparse_bits(a: np.ndarray, begin: int, bound: int, code: str = "unary") -> np.ndarray:
    """Positions (from ``begin`` on) and values of what isn't 0; the count is the caller's to write."""
    at = np.flatnonzero(a[begin:]) + begin
    return np.concatenate((fixed_bits(at, width_for(bound)), layered_bits(a[at], code)))


def sparse_cost(a: np.ndarray, begin: int, bound: int, code: str = "unary") -> int:
    tail = a[begin:][a[begin:] != 0]
    return len(tail) * width_for(bound) + layered_cost(tail, code)


def prefix_costs(b: np.ndarray) -> np.ndarray:
    """Layered bits of the first p values for p = 0 .. m, from bit lengths ``b`` (rows x m).

    The widths of a prefix sum up to the sum, over every width w, of the last place with a bit length of w
    or more; each of those is a running maximum.
    """
    rows, m = b.shape
    small = np.int16 if m < 1 << 15 else np.int32
    down = np.ascontiguousarray(b.T)  # running maxima along the first axis work on whole rows at once
    place = np.arange(1, m + 1, dtype=small)[:, None]
    total = np.zeros((m, rows), np.int32)
    for w in range(1, int(b.max(initial=0)) + 1):
        total += np.maximum.accumulate((down >= w) * place, axis=0)
    first = np.maximum.accumulate(down, axis=0).astype(np.int32)
    out = np.zeros((rows, m + 1), np.int32)
    out[:, 1:] = (FIRST_WIDTH + (first - down) + (2 * place.astype(np.int32) - 1) + total).T
    return out


def suffix_costs(b: np.ndarray, bound: int | None = None) -> np.ndarray:
    """Sparse bits of the values from p on for p = 0 .. m."""
    rows, m = b.shape
    index = width_for(bound or m)
    up = np.ascontiguousarray(b.T[::-1])  # from the last value back: running sums and maxima work on whole rows at once
    filled = up > 0
    width = np.maximum.accumulate(up, axis=0).astype(np.int32)
    count = np.cumsum(filled, axis=0, dtype=np.int32)
    total = np.cumsum(np.where(filled, width + (1 + index), 0), axis=0, dtype=np.int32)
    last = up[filled.argmax(axis=0), np.arange(rows)].astype(np.int32)
    out = np.zeros((rows, m + 1), np.int32)
    out[:, :-1] = np.where(count > 0, (FIRST_WIDTH - 1 - last) + width + count + total, 0)[::-1].T
    return out


def split_costs(b: np.ndarray) -> np.ndarray:
    return prefix_costs(b) + suffix_costs(b)


def best_split(b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The cheapest split of each row, the smallest on ties, and its bits."""
    total = split_costs(b)
    p = total.argmin(axis=1)
    return p, total[np.arange(len(p)), p]


def split_at(b: np.ndarray, ratio: float) -> tuple[np.ndarray, np.ndarray]:
    p = np.full(len(b), int(ratio * b.shape[1]))
    return p, split_costs(b)[:, p[0]] if len(b) else p


def ranked_order(a: np.ndarray) -> np.ndarray:
    """Places of what isn't 0, larger values first, then by place."""
    at = np.flatnonzero(a)
    return at[np.argsort(-np.abs(a[at]).astype(np.float64), kind="stable")] if len(at) else at


def ranked_bits(a: np.ndarray, bound: int, signed: bool = True) -> np.ndarray:
    """Ranked packing: explicit places, then values whose widths only fall."""
    at = ranked_order(a)
    return np.concatenate((fixed_bits(at, width_for(bound)), layered_bits(a[at], "unary", signed)))


def read_ranked(source: Reader, count: int, bound: int, size: int, signed: bool = True) -> np.ndarray:
    at = source.fixed(count, width_for(bound)).astype(np.int64)
    out = np.zeros(size, np.int64)
    out[at] = read_layered(source, count, "unary", signed)
    return out


def ranked_cost(b: np.ndarray, bound: int, signed: bool = True) -> np.ndarray:
    """Bits of ranked packing of each row, from bit lengths alone: sorted widths are their own suffix maxima."""
    filled = b > 0
    count = filled.sum(axis=1)
    top = b.max(axis=1, initial=0).astype(np.int64)
    low = np.where(filled, b, 99).min(axis=1, initial=99).astype(np.int64)
    total = b.sum(axis=1, dtype=np.int64) + count * (width_for(bound) + signed)
    return np.where(count > 0, FIRST_WIDTH + top - low + count - 1 + total, 0)


def waste_ratio(a: np.ndarray) -> np.ndarray:
    """Share of a layered sequence's payload that larger later values force on smaller earlier ones."""
    w = layered_widths(a).astype(np.int64)
    return (w - bit_length(a)).sum(axis=-1) / (w + 1).sum(axis=-1)
