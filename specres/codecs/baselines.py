"""Lossless codecs for integer blocks that the spectral codec is measured against.

Each ``*_encode`` takes blocks of one length (blocks x n, int64) and gives a payload for each; each
``*_decode`` is its inverse. Differences wrap around, so the whole int64 range is coded.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard

from specres.kernels.bits import Reader, bit_length, field_bits, fixed_bits, width_for

_WIDTH = 7
_U = np.uint64


def zigzag(a: np.ndarray) -> np.ndarray:
    return (a.astype(_U) << _U(1)) ^ (a >> 63).astype(_U)


def unzigzag(z: np.ndarray) -> np.ndarray:
    return (z >> _U(1)).astype(np.int64) ^ -(z & _U(1)).astype(np.int64)


def _delta(x: np.ndarray, order: int) -> np.ndarray:
    for _ in range(order):
        x = np.diff(x, axis=-1, prepend=np.zeros((*x.shape[:-1], 1), np.int64))
    return x


def _undelta(d: np.ndarray, order: int) -> np.ndarray:
    for _ in range(order):
        d = np.cumsum(d, axis=-1, dtype=np.int64)
    return d


def _bytes(*parts: np.ndarray) -> bytes:
    return np.packbits(np.concatenate(parts)).tobytes()


# --- grouped delta coding with zero runs

FORECASTS = {"delta": 1, "delta2": 2}
GROUP = 8


def sprintz_widths(x: np.ndarray, forecast: str = "delta", group: int = GROUP) -> np.ndarray:
    """Bits of the widest zigzagged forecast error of each group."""
    z = zigzag(_delta(x, FORECASTS[forecast]))
    pad = -z.shape[1] % group
    return bit_length(np.pad(z, ((0, 0), (0, pad))).reshape(len(x), -1, group)).max(axis=2)


def sprintz_encode(x: np.ndarray, forecast: str = "delta", group: int = GROUP, zero_runs: bool = True, entropy: str | None = None) -> list[bytes]:
    z = zigzag(_delta(x, FORECASTS[forecast]))
    grouped = np.pad(z, ((0, 0), (0, -z.shape[1] % group))).reshape(len(x), -1, group)
    widths = bit_length(grouped).max(axis=2).astype(np.int64)
    out = []
    for g, w in zip(grouped, widths, strict=True):
        fields = np.concatenate((w[:, None].astype(_U), g), axis=1)
        sizes = np.concatenate((np.full((len(w), 1), _WIDTH), np.repeat(w[:, None], group, axis=1)), axis=1)
        if zero_runs:
            zero = w == 0
            start = zero & np.concatenate(([True], ~zero[:-1]))
            run = np.arange(len(w)) - np.maximum.accumulate(np.where(start, np.arange(len(w)), 0))
            head = zero & (run % 255 == 0)
            at = np.flatnonzero(head)
            after = np.append(np.flatnonzero(~zero | head), len(w))
            fields[at, 1] = after[np.searchsorted(after, at, side="right")] - at
            sizes[at, 1] = 8
            keep = ~zero | head
            fields, sizes = fields[keep], sizes[keep]
        raw = _bytes(field_bits(fields.ravel(), sizes.ravel()))
        out.append(zstandard.compress(raw) if entropy == "zstd" else raw)
    return out


def sprintz_sizes(x: np.ndarray, forecast: str = "delta", group: int = GROUP) -> np.ndarray:
    """Bytes of ``sprintz_encode``'s payloads, without writing them: a zero run takes a header for each 255 groups."""
    w = sprintz_widths(x, forecast, group).astype(np.int64)
    place, zero = np.arange(w.shape[1]), w == 0
    since = place - np.maximum.accumulate(np.where(zero & np.concatenate((np.ones((len(w), 1), bool), ~zero[:, :-1]), axis=1), place, 0), axis=1)
    heads = zero & (since % 255 == 0)
    return -(-(np.where(zero, 0, w * group + _WIDTH) + heads * (_WIDTH + 8)).sum(axis=1) // 8)


def _sprintz_headers(raw: bytes, groups: int, group: int, zero_runs: bool) -> tuple[list[int], list[int], list[int]]:
    """Which groups have values, their widths, and at which bit their values begin: only headers are looked at one by one."""
    at, g = 0, 0
    size = 8 * len(raw)
    own, widths, begins = [], [], []
    held = raw + bytes(8)
    while g < groups:
        byte, shift = at >> 3, at & 7
        head = int.from_bytes(held[byte : byte + 3], "big")  # a width, and the number of a run behind it
        w = head >> (24 - shift - _WIDTH) & ((1 << _WIDTH) - 1)
        at += _WIDTH
        if w:
            own.append(g)
            widths.append(w)
            begins.append(at)
            at, g = at + group * w, g + 1
        elif zero_runs:
            g += head >> (24 - shift - _WIDTH - 8) & 255
            at += 8
        else:
            g += 1
        if at > size:
            raise ValueError("the frame ends inside a field")
    return own, widths, begins


def sprintz_decode(payloads: list[bytes], n: int, forecast: str = "delta", group: int = GROUP, zero_runs: bool = True, entropy: str | None = None) -> np.ndarray:
    groups = -(-n // group)
    z = np.zeros((len(payloads), groups, group), _U)
    for i, raw in enumerate(payloads):
        raw = zstandard.decompress(raw) if entropy == "zstd" else raw
        own, widths, begins = _sprintz_headers(raw, groups, group, zero_runs)
        if own:
            w = np.array(widths)[:, None]
            z[i, own] = Reader(raw).at_places(np.array(begins)[:, None] + np.arange(group) * w, np.broadcast_to(w, (len(own), group)))
    return _undelta(unzigzag(z.reshape(len(payloads), -1)[:, :n]), FORECASTS[forecast])


def sprintz_bits(x: np.ndarray, forecast: str = "delta", group: int = GROUP) -> np.ndarray:
    """Bits without zero runs: a header for each group and its values."""
    w = sprintz_widths(x, forecast, group).astype(np.int64)
    return (w * group + _WIDTH).sum(axis=1)


# --- byte planes over a base


def _planes(width: int, plane: int) -> list[tuple[int, int]]:
    """(shift, bits) of each plane from the top."""
    return [(s, min(plane, width - s)) for s in range(0, width, plane)][::-1]


def buff_encode(x: np.ndarray, plane: int = 8) -> list[bytes]:
    base = x.min(axis=1)
    out = []
    for row, low in zip(x, base, strict=True):
        off = row.astype(_U) - low.astype(_U)
        width = int(bit_length(off).max())
        parts = [fixed_bits(np.array([low]).astype(_U), 64), fixed_bits(np.array([width]), _WIDTH)]
        for shift, bits in _planes(width, plane):
            part = (off >> _U(shift)) & _U((1 << bits) - 1)
            values, counts = np.unique(part, return_counts=True)
            usual = values[counts.argmax()]
            odd = np.flatnonzero(part != usual)
            sparse = bits + width_for(len(row) + 1) + len(odd) * (bits + width_for(len(row)))
            if sparse < bits * len(row):
                parts += [np.ones(1, np.uint8), fixed_bits(np.array([usual]), bits), fixed_bits(np.array([len(odd)]), width_for(len(row) + 1)), fixed_bits(odd, width_for(len(row))), fixed_bits(part[odd], bits)]
            else:
                parts += [np.zeros(1, np.uint8), fixed_bits(part, bits)]
        out.append(_bytes(*parts))
    return out


def _read_plane(source: Reader, n: int, bits: int) -> np.ndarray:
    if not source.number(1):
        return source.fixed(n, bits)
    out = np.full(n, source.number(bits), _U)
    count = source.number(width_for(n + 1))
    at = source.fixed(count, width_for(n)).astype(np.int64)
    out[at] = source.fixed(count, bits)
    return out


def buff_decode(payloads: list[bytes], n: int, plane: int = 8) -> np.ndarray:
    out = np.empty((len(payloads), n), np.int64)
    for i, raw in enumerate(payloads):
        source = Reader(raw)
        base, width = source.fixed(1, 64)[0], source.number(_WIDTH)
        off = np.zeros(n, _U)
        for shift, bits in _planes(width, plane):
            off |= _read_plane(source, n, bits) << _U(shift)
        out[i] = (off + base).astype(np.int64)
    return out


def buff_filter(payload: bytes, n: int, literal: int, plane: int = 8) -> np.ndarray:
    """Which values are greater than ``literal``, reading planes only until every value is decided."""
    source = Reader(payload)
    base, width = int(source.fixed(1, 64).astype(np.int64)[0]), source.number(_WIDTH)
    bound = literal - base
    if bound < 0:
        return np.ones(n, bool)
    if bound >= 1 << width:
        return np.zeros(n, bool)
    greater, open_ = np.zeros(n, bool), np.ones(n, bool)
    for shift, bits in _planes(width, plane):
        part = _read_plane(source, n, bits)
        want = _U((bound >> shift) & ((1 << bits) - 1))
        greater |= open_ & (part > want)
        open_ &= part == want
        if not open_.any():
            break
    return greater


# --- hierarchy of means


def hire_levels(x: np.ndarray, fanout: int = 2) -> list[np.ndarray]:
    """From the values up to one mean for each block; means are rounded down."""
    levels = [x]
    while levels[-1].shape[1] > 1:
        last = levels[-1]
        width = last.shape[1]
        cuts = np.arange(0, width, fanout)
        sizes = np.diff(np.append(cuts, width))
        # sums of halves and rests, so that large values don't overflow
        whole = np.add.reduceat(last // fanout, cuts, axis=1)
        rest = np.add.reduceat(last % fanout, cuts, axis=1)
        mean = np.where(sizes == fanout, whole + rest // fanout, last[:, cuts])
        levels.append(mean)
    return levels


def hire_encode(x: np.ndarray, fanout: int = 2, level: int = 3) -> list[bytes]:
    levels = hire_levels(x, fanout)
    parts = [levels[-1]]
    for fine, coarse in zip(levels[-2::-1], levels[:0:-1], strict=True):
        parts.append(fine - np.repeat(coarse, fanout, axis=1)[:, : fine.shape[1]])
    flat = np.concatenate(parts, axis=1).astype("<i8")
    packer = zstandard.ZstdCompressor(level=level)
    return [packer.compress(row.tobytes()) for row in flat]


def hire_decode(payloads: list[bytes], n: int, fanout: int = 2, level: int = 3, max_error: int | None = None) -> np.ndarray:
    sizes = [n]
    while sizes[-1] > 1:
        sizes.append(-(-sizes[-1] // fanout))
    flat = np.stack([np.frombuffer(zstandard.decompress(p), "<i8") for p in payloads]).astype(np.int64)
    at, now = 1, flat[:, :1]
    for size in sizes[-2::-1]:
        step = flat[:, at : at + size]
        if max_error is not None and np.abs(flat[:, at:]).max(initial=0) * len(sizes) <= max_error:
            return np.repeat(now, -(-n // now.shape[1]), axis=1)[:, :n]
        now = np.repeat(now, fanout, axis=1)[:, :size] + step
        at += size
    return now


# --- best reference in a window (stand-in)

_CLASS = 4


def window_ref_encode(x: np.ndarray, window: int = 128) -> list[bytes]:
    rows, n = x.shape
    u = x.astype(_U)
    best, ref = np.full((rows, n), 65, np.int64), np.zeros((rows, n), np.int64)
    for back in range(1, min(window, n - 1) + 1):
        size = bit_length(u[:, back:] ^ u[:, :-back]).astype(np.int64)
        better = size < best[:, back:]
        best[:, back:][better] = size[better]
        ref[:, back:][better] = back
    index = width_for(window + 1)
    rest = np.where(ref > 0, u ^ np.take_along_axis(u, np.arange(n) - ref, axis=1), u)
    size = np.where(ref > 0, best, 64)
    group = -(-size // 4)  # sixteen classes of remainders; none for an exact repeat
    out = []
    for r, g, v in zip(ref, group, rest, strict=True):
        fields = np.stack([(g > 0).astype(_U), r.astype(_U), np.maximum(g - 1, 0).astype(_U), v], 1)
        sizes = np.stack([np.ones(n, np.int64), np.full(n, index), np.where(g > 0, _CLASS, 0), 4 * g], 1)
        out.append(_bytes(field_bits(fields.ravel(), sizes.ravel())))
    return out


def window_ref_sizes(x: np.ndarray, window: int = 128) -> np.ndarray:
    """Bytes of ``window_ref_encode``'s payloads, without writing them: the least remainder has the least bits too."""
    rows, n = x.shape
    low, high = int(x.min(initial=0)), int(x.max(initial=0))
    u = x.astype(next((t for t in (np.uint8, np.uint16, np.uint32) if low >= 0 and high <= np.iinfo(t).max), _U))
    least = np.full((rows, n), np.iinfo(u.dtype).max, u.dtype)
    for back in range(1, min(window, n - 1) + 1):
        np.minimum(least[:, back:], u[:, back:] ^ u[:, :-back], out=least[:, back:])
    size = bit_length(least).astype(np.int64)
    size[:, 0] = 64  # nothing to refer to
    group = -(-size // 4)
    return -(-(n * (1 + width_for(window + 1)) + np.where(group > 0, _CLASS + 4 * group, 0).sum(axis=1)) // 8)


def window_ref_decode(payloads: list[bytes], n: int, window: int = 128) -> np.ndarray:
    index = width_for(window + 1)
    out = np.empty((len(payloads), n), np.int64)
    mask = (1 << 64) - 1
    for i, raw in enumerate(payloads):
        whole, left = int.from_bytes(raw, "big"), 8 * len(raw)
        bits = bin((1 << left) | whole)[3:]
        at, values = 0, []
        for k in range(n):
            more = bits[at] == "1"
            back = int(bits[at + 1 : at + 1 + index] or "0", 2)
            at += 1 + index
            rest = 0
            if more:
                size = 4 * (int(bits[at : at + _CLASS], 2) + 1)
                rest = int(bits[at + _CLASS : at + _CLASS + size], 2)
                at += _CLASS + size
            values.append((values[k - back] if back else 0) ^ rest)
        out[i] = np.array([v & mask for v in values], _U).astype(np.int64)
    return out


# --- frames of minimum deltas (stand-in)


def incumbent_frames(x: np.ndarray, frame: int = 1024, order: int = 1) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each frame of a block (columns of x): least delta and bits of the widest excess over it."""
    out = []
    for at in range(0, x.shape[1], frame):
        d = _delta(x[:, at : at + frame], order)[:, order:]
        low = d.min(axis=1, initial=0) if not d.shape[1] else d.min(axis=1)
        out.append((low, bit_length(d.astype(_U) - low.astype(_U)[:, None]).max(axis=1, initial=0)))
    return out


def incumbent_encode(x: np.ndarray, frame: int = 1024, order: int = 1) -> list[bytes]:
    parts: list[list[np.ndarray]] = [[] for _ in x]
    for at in range(0, x.shape[1], frame):
        piece = x[:, at : at + frame]
        d = _delta(piece, order)
        for i in range(len(x)):
            head, rest = d[i, :order], d[i, order:]
            low = rest.min() if len(rest) else np.int64(0)
            off = rest.astype(_U) - low.astype(_U)
            width = int(bit_length(off).max(initial=0))
            parts[i] += [fixed_bits(head.astype(_U), 64), fixed_bits(np.array([low]).astype(_U), 64), fixed_bits(np.array([width]), 8), fixed_bits(off, width)]
    return [_bytes(*p) for p in parts]


def incumbent_sizes(x: np.ndarray, frame: int = 1024, order: int = 1) -> np.ndarray:
    """Bytes of ``incumbent_encode``'s payloads, without writing them."""
    bits = np.zeros(len(x), np.int64)
    for at, (_, width) in zip(range(0, x.shape[1], frame), incumbent_frames(x, frame, order), strict=True):
        size = min(frame, x.shape[1] - at)
        bits += 64 * min(order, size) + 64 + 8 + width.astype(np.int64) * max(0, size - order)
    return -(-bits // 8)


def incumbent_decode(payloads: list[bytes], n: int, frame: int = 1024, order: int = 1) -> np.ndarray:
    out = np.empty((len(payloads), n), np.int64)
    for i, raw in enumerate(payloads):
        source = Reader(raw)
        for at in range(0, n, frame):
            size = min(frame, n - at)
            head = source.fixed(min(order, size), 64).astype(np.int64)
            low, width = source.fixed(1, 64)[0], source.number(8)
            rest = (source.fixed(max(0, size - order), width) + low).astype(np.int64)
            out[i, at : at + size] = _undelta(np.concatenate((head, rest)), order)
    return out


# --- general compressors over the raw values


def general_encode(x: np.ndarray, name: str = "zstd", level: int = 3) -> list[bytes]:
    if name == "zstd":
        packer = zstandard.ZstdCompressor(level=level)
        return [packer.compress(row.tobytes()) for row in x.astype("<i8")]
    codec = pa.Codec(name)
    return [codec.compress(row.tobytes(), asbytes=True) for row in x.astype("<i8")]


def general_decode(payloads: list[bytes], n: int, name: str = "zstd", level: int = 3) -> np.ndarray:
    if name == "zstd":
        raw = [zstandard.decompress(p) for p in payloads]
    else:
        codec = pa.Codec(name)
        raw = [codec.decompress(p, 8 * n, asbytes=True) for p in payloads]
    return np.stack([np.frombuffer(r, "<i8") for r in raw]).astype(np.int64)


def raw_encode(x: np.ndarray) -> list[bytes]:
    return [row.tobytes() for row in x.astype("<i8")]


def raw_decode(payloads: list[bytes], n: int) -> np.ndarray:
    return np.stack([np.frombuffer(p, "<i8") for p in payloads]).astype(np.int64)


# --- lossy truncation, which shows what the residual repairs


def truncation_error(x: np.ndarray, keep: int) -> np.ndarray:
    """Largest absolute error of each block when only its first ``keep`` coefficients stay."""
    f = np.fft.rfft(x.astype(np.float64), axis=1)
    f[:, keep:] = 0
    return np.abs(np.rint(np.fft.irfft(f, x.shape[1], axis=1)) - x).max(axis=1)
