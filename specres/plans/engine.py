"""Blocks to frames and back, in one narrow stage each."""

from __future__ import annotations

import time
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from specres.codecs import decode_batch, encode_batch
from specres.kernels.frame import EncodeOptions

#: Bits of a frame's columns beside its payload: block number, n, digits and six zone statistics.
ROW_BITS = 64 + 32 + 8 + 6 * 64

FRAME_SCHEMA = (
    "series_id string, block_no long, pos0 long, codec string, n int, k tinyint, t_min long, t_max long, v_min long, v_max long, v_sum decimal(38,0), "
    "beta int, p_re int, p_im int, cut int, bits_header int, bits_freq long, bits_resid long, bits_est long, bits_raw long, bits_total long, nulls array<int>, payload binary, crc long, kernel_s double"
)
_FRAME_ARROW = pa.schema(
    [("series_id", pa.string()), ("block_no", pa.int64()), ("pos0", pa.int64()), ("codec", pa.string()), ("n", pa.int32()), ("k", pa.int8()), ("t_min", pa.int64()), ("t_max", pa.int64()), ("v_min", pa.int64()), ("v_max", pa.int64()), ("v_sum", pa.decimal128(38, 0))]
    + [(c, pa.int32()) for c in ("beta", "p_re", "p_im", "cut", "bits_header")]
    + [(c, pa.int64()) for c in ("bits_freq", "bits_resid", "bits_est", "bits_raw", "bits_total")]
    + [("nulls", pa.list_(pa.int32())), ("payload", pa.binary()), ("crc", pa.int64()), ("kernel_s", pa.float64())]
)


def by_length(values: pa.ListArray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows of equal length as 2-D arrays: (row numbers, values)."""
    offsets = values.offsets.to_numpy()
    flat = values.values.to_numpy(zero_copy_only=False)
    sizes = np.diff(offsets)
    for n in np.unique(sizes):
        rows = np.flatnonzero(sizes == n)
        if n:
            yield rows, flat[offsets[rows][:, None] + np.arange(n)]


def _sums(x: np.ndarray) -> list[int]:
    """Exact sums: high and low halves can't overflow."""
    high, low = (x >> 32).sum(axis=1), (x & 0xFFFFFFFF).sum(axis=1)
    return [(int(h) << 32) + int(w) for h, w in zip(high, low, strict=True)]


def encode_blocks(blocks: DataFrame, options: EncodeOptions, codecs: tuple[EncodeOptions, ...] = (), charge_stats: bool = False, with_payload: bool = True) -> DataFrame:
    """Frames of ``blocks``; with ``codecs`` a frame for each block and codec, all from one read of the blocks.

    ``charge_stats`` adds the frame row's own columns to the bits; payloads are left out for measuring only.
    """
    many = codecs or (options,)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from decimal import Decimal

        for batch in batches:
            values = batch.column("v")
            for rows, x in by_length(values):
                n = x.shape[1]
                at = pa.array(rows)
                fixed = [batch.column(c).take(at) for c in ("series_id", "block_no", "pos0")]
                nulls = batch.column("nulls").take(at)
                missing = np.array([0 if x is None else len(x) for x in nulls.to_pylist()])
                sums = pa.array([Decimal(s) for s in _sums(x)], pa.decimal128(38, 0))
                crc = pa.array([zlib.crc32(r.tobytes()) for r in np.ascontiguousarray(x)], pa.int64())
                for o in many:
                    began = time.perf_counter()
                    frames = encode_batch(x, o)
                    spent = (time.perf_counter() - began) / len(x)
                    size = np.array([8 * len(f.payload) for f in frames]) + 32 * missing + (ROW_BITS if charge_stats else 0)
                    freq, resid = np.array([f.bits_freq for f in frames]), np.array([f.bits_resid for f in frames])
                    yield pa.RecordBatch.from_arrays(
                        [
                            *fixed, pa.array([o.codec] * len(x)), pa.array(np.full(len(x), n, np.int32)), batch.column("k").take(at).cast(pa.int8()), batch.column("t_min").take(at), batch.column("t_max").take(at),
                            pa.array(x.min(axis=1)), pa.array(x.max(axis=1)), sums,
                            *[pa.array([getattr(f, c) for f in frames], pa.int32()) for c in ("beta", "p_re", "p_im", "cut")], pa.array((size - freq - resid).astype(np.int32)),
                            pa.array(freq), pa.array(resid), pa.array([f.bits_est for f in frames], pa.int64()), pa.array(np.full(len(x), 64 * n)), pa.array(size), nulls,
                            pa.array([f.payload if with_payload else None for f in frames], pa.binary()), crc, pa.array(np.full(len(x), spent)),
                        ],
                        schema=_FRAME_ARROW,
                    )

    if "nulls" not in blocks.columns:
        blocks = blocks.withColumn("nulls", F.array().cast("array<int>"))
    return blocks.select("series_id", "block_no", "pos0", "k", "t_min", "t_max", "v", "nulls").mapInArrow(run, FRAME_SCHEMA)


def decode_frames(frames: DataFrame, options: EncodeOptions | None = None) -> DataFrame:
    """``series_id, block_no, pos0, codec, k, v, kernel_s``: each frame's values as an array. A damaged frame fails the job."""
    extra = options.codec_options if options else ()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            groups: dict[tuple[str, int], list[int]] = {}
            for i, key in enumerate(zip(batch.column("codec").to_pylist(), batch.column("n").to_pylist(), strict=True)):
                groups.setdefault(key, []).append(i)
            for (codec, n), rows in groups.items():
                at = pa.array(rows)
                began = time.perf_counter()
                x = decode_batch([p.as_py() for p in batch.column("payload").take(at)], n, codec, extra)
                spent = (time.perf_counter() - began) / len(rows)
                for values, crc in zip(x, batch.column("crc").take(at).to_pylist(), strict=True):
                    if zlib.crc32(np.ascontiguousarray(values).tobytes()) != crc:
                        raise ValueError("the decoded values don't match the frame's checksum")
                holes = np.zeros(x.shape, bool)
                for i, gone in enumerate(batch.column("nulls").take(at).to_pylist()):
                    holes[i, gone or []] = True
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, n, dtype=np.int32)), pa.array(x.ravel(), mask=holes.ravel()))
                yield pa.RecordBatch.from_arrays([*[batch.column(c).take(at) for c in ("series_id", "block_no", "pos0", "codec", "k")], lists, pa.array(np.full(len(rows), spent))], names=["series_id", "block_no", "pos0", "codec", "k", "v", "kernel_s"])

    if "nulls" not in frames.columns:
        frames = frames.withColumn("nulls", F.array().cast("array<int>"))
    return frames.select("series_id", "block_no", "pos0", "codec", "n", "k", "nulls", "payload", "crc").mapInArrow(run, "series_id string, block_no long, pos0 long, codec string, k tinyint, v array<long>, kernel_s double")


def decode_blocks(frames: DataFrame, options: EncodeOptions | None = None) -> DataFrame:
    """``series_id, pos, v`` (and ``block_no, k``) of every value of the frames."""
    opened = decode_frames(frames, options).select("series_id", "block_no", "pos0", "k", F.posexplode("v").alias("i", "v"))
    return opened.select("series_id", "block_no", (F.col("pos0") + F.col("i")).alias("pos"), "v", "k")
