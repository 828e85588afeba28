"""The codec as SQL functions: encode and decode arrays, bits and ratios, frames to rows."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, DoubleType, IntegerType, LongType, StructType

from specres.kernels.frame import HEADER, EncodeOptions, decode_spectral, encode_spectral
from specres.kernels.spectral import dft

_DEFAULT = EncodeOptions()


def _frame(values) -> bytes | None:
    if values is None:
        return None
    x = np.asarray(values, np.int64)
    return encode_spectral(x[None, :], _DEFAULT)[0].payload if len(x) else b""


def _values(payload: bytes | None):
    if payload is None:
        return None
    return decode_spectral([payload], HEADER.unpack_from(payload)[3])[0] if len(payload) else np.empty(0, np.int64)


@F.pandas_udf(BinaryType())
def specres_encode(v: pd.Series) -> pd.Series:
    return v.map(_frame, na_action="ignore")


@F.pandas_udf(ArrayType(LongType()))
def specres_decode(b: pd.Series) -> pd.Series:
    return b.map(_values, na_action="ignore")


@F.pandas_udf(LongType())
def specres_bits(v: pd.Series) -> pd.Series:
    return v.map(lambda x: 8 * len(_frame(x)), na_action="ignore")


@F.pandas_udf(DoubleType())
def specres_ratio(v: pd.Series) -> float:
    """Ratio of a group's values, in the order in which they arrive, as blocks of 2048."""
    x = v.dropna().to_numpy(np.int64)
    size = sum(8 * len(_frame(x[at : at + 2048])) for at in range(0, len(x), 2048))
    return 64.0 * len(x) / size if size else float("nan")


@F.udtf(returnType=StructType().add("pos", LongType()).add("v", LongType()))
class SpecresUnpack:
    """The values of one frame as rows."""

    def eval(self, payload: bytes):
        values = _values(payload)
        if values is not None:
            for i, v in enumerate(values.tolist()):
                yield i, v


@F.udtf(returnType=StructType().add("j", IntegerType()).add("re", DoubleType()).add("im", DoubleType()))
class SpectrumOf:
    """The stored bins of an array of values."""

    def eval(self, v: list):
        if v:
            for j, c in enumerate(dft(np.asarray(v, np.int64)).tolist()):
                yield j, c.real, c.imag


def register_functions(spark: SparkSession) -> None:
    for f in (specres_encode, specres_decode, specres_bits, specres_ratio):
        spark.udf.register(f.__name__, f)
    spark.udtf.register("specres_unpack", SpecresUnpack)
    spark.udtf.register("spectrum_of", SpectrumOf)
