"""Self-contained frames: header, frequency streams, residual streams, whole bytes at the end.

Header (fixed size): version, codec, flags, n, level, splits, cut, checksum of the values. The codec byte says
how the rest is read; codec 0 is plain 64-bit values, the way out when a block can't be coded or gains nothing.
"""

from __future__ import annotations

import struct
import zlib
from dataclasses import dataclass, replace

import numpy as np

from specres.kernels import frequency as fq
from specres.kernels import residual as rs
from specres.kernels import search as se
from specres.kernels import spectral as sp
from specres.kernels.bits import Reader, fixed_bits, width_for

HEADER = struct.Struct("<BBBIbHHbI")
FRAME_VERSION, RAW, SPECTRAL = 1, 0, 1
#: Blocks that are worked on at once.
SLICE = 128
_LIMIT = 1 << 62


@dataclass(frozen=True)
class EncodeOptions:
    codec: str = "specres"
    betas: tuple[int, ...] | None = None
    beta: str | int = "auto"
    split: str | float = "auto"
    cut: str | int = "model"
    width_code: str = "unary"
    freq_coder: str = "layered"
    resid_coder: str = "splitbit"
    search: str = "exhaustive"
    objective: str = "model"
    idft: str = "float"
    verify: bool = True
    codec_options: tuple[tuple[str, object], ...] = ()

    def but(self, **changes) -> EncodeOptions:
        return replace(self, **changes)


@dataclass
class Frame:
    payload: bytes
    beta: int = 0
    p_re: int = 0
    p_im: int = 0
    cut: int = 0
    bits_freq: int = 0
    bits_resid: int = 0
    bits_est: int = 0


def raw_frame(x: np.ndarray) -> Frame:
    values = x.astype("<i8").tobytes()
    return Frame(HEADER.pack(FRAME_VERSION, RAW, 0, len(x), 0, 0, 0, 0, zlib.crc32(values)) + values, bits_resid=64 * len(x), bits_est=64 * len(x))


def _component_bits(q: np.ndarray, p: int, code: str, coder: str) -> np.ndarray:
    m = len(q)
    if coder == "ranked":
        return np.concatenate((fixed_bits(np.array([np.count_nonzero(q)]), width_for(m + 1)), fq.ranked_bits(q, m)))
    count = fixed_bits(np.array([np.count_nonzero(q[p:])]), width_for(m + 1))
    return np.concatenate((fq.layered_bits(q[:p], code), count, fq.sparse_bits(q, p, m, code)))


def _read_component(source: Reader, m: int, p: int, code: str, coder: str) -> np.ndarray:
    if coder == "ranked":
        return fq.read_ranked(source, source.number(width_for(m + 1)), m, m)
    out = np.zeros(m, np.int64)
    out[:p] = fq.read_layered(source, p, code)
    count = source.number(width_for(m + 1))
    at = source.fixed(count, width_for(m)).astype(np.int64)
    out[at] = fq.read_layered(source, count, code)
    return out


def choose(f: np.ndarray, n: int, o: EncodeOptions) -> se.Choice:
    """Parameters of each block under the options, from the spectrum alone."""
    preset = o.cut if isinstance(o.cut, int) else None
    coder = "layered" if o.freq_coder == "auto" else o.freq_coder
    if o.beta == "auto":
        return se.search(f, n, o.betas, o.split, coder, preset, o.search)
    return se.level_costs(f, n, int(o.beta), o.split, coder, preset)


def _cuts(r: np.ndarray, model: np.ndarray, o: EncodeOptions) -> np.ndarray:
    cut = rs.cut_exact(r) if o.cut == "exact" else model
    return np.where((r != 0).any(axis=1), np.minimum(cut, 61), rs.NOTHING)


def actual_bits(x: np.ndarray, f: np.ndarray, beta, o: EncodeOptions) -> np.ndarray:
    """Frequency and residual bits as they would be written at given levels, without writing them."""
    n, m = x.shape[1], f.shape[1]
    got = se.level_costs(f, n, beta, o.split, "layered" if o.freq_coder == "auto" else o.freq_coder)
    _, _, r = sp.decompose(x, got.beta)
    costs = rs.cut_costs(r)
    cut = np.minimum(costs.argmin(axis=1) if o.cut == "exact" else np.maximum(got.cut, 0), costs.shape[1] - 1)
    exact = costs[np.arange(len(x)), cut] + (np.maximum(got.cut - cut, 0) * n if o.cut != "exact" else 0)
    return got.bits_freq + 2 * width_for(m + 1) + np.where((r != 0).any(axis=1), exact + width_for(n + 1), 0)


def encode_spectral(x: np.ndarray, o: EncodeOptions) -> list[Frame]:
    """Frames of blocks of one length (blocks x n)."""
    out: list[Frame] = []
    for at in range(0, len(x), SLICE):
        out += _encode_slice(x[at : at + SLICE], o)
    return out


def _fits(q_re: np.ndarray, q_im: np.ndarray, r: np.ndarray) -> np.ndarray:
    """The blocks whose numbers a spectral frame can hold."""
    return (np.abs(q_re) < _LIMIT).all(axis=1) & (np.abs(q_im) < _LIMIT).all(axis=1) & (np.abs(r) < _LIMIT).all(axis=1) & (np.abs(r) >= 0).all(axis=1) & (q_re.shape[1] < 1 << 16)


def _encode_slice(x: np.ndarray, o: EncodeOptions) -> list[Frame]:
    n = x.shape[1]
    f = sp.dft(x)
    if o.objective == "actual" and o.beta == "auto":
        betas = list(o.betas or se.beta_range(f))
        totals = np.stack([actual_bits(x, f, b, o) for b in betas], 1)
        chosen = se.level_costs(f, n, np.asarray(betas)[totals.argmin(axis=1)], o.split)
    else:
        chosen = choose(f, n, o)
    version = sp.FIXED if o.idft == "fixed" else sp.FLOAT
    q_re, q_im, r = sp.decompose(x, chosen.beta, version)
    fits = _fits(q_re, q_im, r)
    q_re, q_im = q_re.astype(np.int64), q_im.astype(np.int64)
    cuts = _cuts(r, chosen.cut, o)
    frames = []
    for i in range(len(x)):
        if not fits[i]:
            frames.append(raw_frame(x[i]))
            continue
        coder = o.freq_coder
        parts = [_component_bits(q, int(p[i]), o.width_code, "layered" if coder == "auto" else coder) for q, p in ((q_re[i], chosen.p_re), (q_im[i], chosen.p_im))]
        if coder == "auto":
            ranked = [_component_bits(q, 0, "unary", "ranked") for q in (q_re[i], q_im[i])]
            coder = "ranked" if sum(map(len, ranked)) < sum(map(len, parts)) else "layered"
            parts = ranked if coder == "ranked" else parts
        tail = rs.bitpack_bits(r[i]) if o.resid_coder == "bitpack" else rs.splitbit_bits(r[i], int(cuts[i]))
        flags = fq.WIDTH_CODES.index(o.width_code) | (coder == "ranked") << 2 | (o.resid_coder == "bitpack") << 3 | version << 4
        head = HEADER.pack(FRAME_VERSION, SPECTRAL, flags, n, int(chosen.beta[i]), int(chosen.p_re[i]), int(chosen.p_im[i]), int(cuts[i]), zlib.crc32(x[i].tobytes()))
        body = np.packbits(np.concatenate((*parts, tail))).tobytes()
        if len(body) >= 8 * n:
            frames.append(raw_frame(x[i]))
        else:
            frames.append(Frame(head + body, int(chosen.beta[i]), int(chosen.p_re[i]), int(chosen.p_im[i]), int(cuts[i]), sum(map(len, parts)), len(tail), int(chosen.bits[i])))
    if o.verify:
        back = decode_spectral([g.payload for g in frames], n, check=False)
        for i in np.flatnonzero((back != x).any(axis=1)):
            frames[i] = raw_frame(x[i])
    return frames


def spectral_sizes(x: np.ndarray, o: EncodeOptions) -> np.ndarray:
    """Bytes of ``encode_spectral``'s payloads, without writing them; for frames that aren't verified."""
    if o.verify or o.but(codec="specres") != EncodeOptions(verify=False):
        return np.array([len(f.payload) for f in encode_spectral(x, o)], np.int64)
    n = x.shape[1]
    m = sp.bins(n)
    out = []
    for at in range(0, len(x), SLICE):
        own = x[at : at + SLICE]
        chosen = choose(sp.dft(own), n, o)
        q_re, q_im, r = sp.decompose(own, chosen.beta)
        body = -(-(chosen.bits_freq + 2 * width_for(m + 1) + rs.splitbit_cost(r, _cuts(r, chosen.cut, o))) // 8)
        out.append(HEADER.size + np.where(_fits(q_re, q_im, r) & (body < 8 * n), body, 8 * n))
    return np.concatenate(out) if out else np.empty(0, np.int64)


def decode_spectral(payloads: list[bytes], n: int, check: bool = True) -> np.ndarray:
    """Values of frames of one block length; a damaged frame raises ValueError."""
    m = sp.bins(n)
    rows = len(payloads)
    q_re, q_im = np.zeros((rows, m)), np.zeros((rows, m))
    r, beta, sums, raw = np.zeros((rows, n), np.int64), np.zeros(rows, np.int64), [], []
    versions = np.full(rows, sp.FLOAT)
    for i, payload in enumerate(payloads):
        if len(payload) < HEADER.size:
            raise ValueError("the frame is shorter than its header")
        version, codec, flags, length, level, p_re, p_im, cut, crc = HEADER.unpack_from(payload)
        if version != FRAME_VERSION or length != n:
            raise ValueError("the frame's header is damaged")
        sums.append(crc)
        if codec == RAW:
            if len(payload) != HEADER.size + 8 * n:
                raise ValueError("the frame's length is wrong")
            r[i] = np.frombuffer(payload, "<i8", n, HEADER.size)
            raw.append(i)
            continue
        versions[i] = flags >> 4
        source = Reader(payload[HEADER.size :])
        code, coder = fq.WIDTH_CODES[flags & 3], "ranked" if flags & 4 else "layered"
        q_re[i] = _read_component(source, m, p_re, code, coder)
        q_im[i] = _read_component(source, m, p_im, code, coder)
        r[i] = rs.read_bitpack(source, n) if flags & 8 else rs.read_splitbit(source, n, cut)
        beta[i] = level
    out = np.empty((rows, n), np.int64)
    for version in np.unique(versions):
        own = versions == version
        out[own] = sp.recompose(q_re[own], q_im[own], r[own], beta[own], n, int(version))
    if raw:
        out[raw] = r[raw]
    if check:
        for i, crc in enumerate(sums):
            if zlib.crc32(out[i].astype("<i8").tobytes()) != crc:
                raise ValueError("the decoded values don't match the frame's checksum")
    return out
