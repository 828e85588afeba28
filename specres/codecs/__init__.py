"""Codecs by name: the spectral-residual codec, its ablations, and what it is compared with.

``window_ref`` and ``incumbent_delta`` stand in for two methods whose names and details the reference
doesn't give; they follow the roles that it describes and claim no more.
"""

from __future__ import annotations

from specres.codecs.registry import CODECS, Codec, decode_batch, encode_batch, options_for, size_batch

__all__ = ["CODECS", "Codec", "decode_batch", "encode_batch", "options_for", "size_batch"]
