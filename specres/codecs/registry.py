"""Codec names, and batches of blocks to frames and back."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np

from specres.codecs import baselines as bl
from specres.kernels.frame import EncodeOptions, Frame, decode_spectral, encode_spectral, spectral_sizes


@dataclass(frozen=True)
class Codec:
    """``changes`` set options of the spectral codec; other codecs have functions of their own. ``sizes`` gives the bytes of
    payloads without writing them."""

    name: str
    encode: Callable[..., list[bytes]] | None = None
    decode: Callable[..., np.ndarray] | None = None
    fixed: dict[str, object] = field(default_factory=dict)
    changes: dict[str, object] = field(default_factory=dict)
    sizes: Callable[..., np.ndarray] | None = None

    @property
    def spectral(self) -> bool:
        return self.encode is None


CODECS: dict[str, Codec] = {
    c.name: c
    for c in (
        Codec("specres"),
        Codec("specres_exact", changes={"cut": "exact"}),
        Codec("ranked", changes={"freq_coder": "ranked"}),
        Codec("bitpack", changes={"resid_coder": "bitpack"}),
        Codec("auto_coder", changes={"freq_coder": "auto"}),
        Codec("layered_only", changes={"split": 1.0}),
        Codec("sparse_only", changes={"split": 0.0}),
        Codec("sprintz", bl.sprintz_encode, bl.sprintz_decode, sizes=bl.sprintz_sizes),
        Codec("sprintz_delta2", bl.sprintz_encode, bl.sprintz_decode, {"forecast": "delta2"}),
        Codec("sprintz_entropy", bl.sprintz_encode, bl.sprintz_decode, {"entropy": "zstd"}),
        Codec("buff", bl.buff_encode, bl.buff_decode),
        Codec("hire", bl.hire_encode, bl.hire_decode),
        Codec("window_ref", bl.window_ref_encode, bl.window_ref_decode, sizes=bl.window_ref_sizes),
        Codec("previous_ref", bl.window_ref_encode, bl.window_ref_decode, {"window": 1}),
        Codec("incumbent_delta", bl.incumbent_encode, bl.incumbent_decode, sizes=bl.incumbent_sizes),
        Codec("incumbent_delta2", bl.incumbent_encode, bl.incumbent_decode, {"order": 2}),
        Codec("lz4", bl.general_encode, bl.general_decode, {"name": "lz4_raw"}),
        Codec("zstd", bl.general_encode, bl.general_decode),
        Codec("raw", bl.raw_encode, bl.raw_decode),
    )
}


def options_for(name: str, **changes) -> EncodeOptions:
    if name not in CODECS:
        raise ValueError(f"no codec is named {name!r}; there are {', '.join(CODECS)}")
    return EncodeOptions(codec=name, **{**CODECS[name].changes, **changes})


def encode_batch(x: np.ndarray, o: EncodeOptions) -> list[Frame]:
    codec = CODECS[o.codec]
    if codec.spectral:
        return encode_spectral(x, o.but(**codec.changes) if o.codec != "specres" else o)
    return [Frame(p, bits_resid=8 * len(p), bits_est=8 * len(p)) for p in codec.encode(x, **{**codec.fixed, **dict(o.codec_options)})]


def size_batch(x: np.ndarray, o: EncodeOptions) -> np.ndarray:
    """Bytes of ``encode_batch``'s payloads, without writing them where the codec can tell."""
    codec = CODECS[o.codec]
    if codec.spectral:
        return spectral_sizes(x, o.but(**codec.changes) if o.codec != "specres" else o)
    if codec.sizes and not o.codec_options:
        return codec.sizes(x, **codec.fixed)
    return np.array([len(f.payload) for f in encode_batch(x, o)], np.int64)


def decode_batch(payloads: list[bytes], n: int, name: str, codec_options: tuple[tuple[str, object], ...] = ()) -> np.ndarray:
    codec = CODECS[name]
    if codec.spectral:
        return decode_spectral(payloads, n)
    return codec.decode(payloads, n, **{**codec.fixed, **dict(codec_options)})
