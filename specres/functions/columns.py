"""Expressions of the codec's arithmetic; all stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def quantize(x: Column | str, beta: Column | int) -> Column:
    """Steps of 2**beta, half to even."""
    return F.rint(_c(x) / F.pow(F.lit(2.0), F.lit(beta) if isinstance(beta, int) else beta)).cast("long")


def dequantize(q: Column | str, beta: Column | int) -> Column:
    return _c(q) * F.pow(F.lit(2.0), F.lit(beta) if isinstance(beta, int) else beta)


def quant_error(x: Column | str, beta: Column | int) -> Column:
    return _c(x) - dequantize(quantize(x, beta), beta)


def bit_length(a: Column | str) -> Column:
    """Bits of |a|, without floating point."""
    size = F.abs(_c(a))
    return F.when(size == 0, 0).otherwise(F.length(F.bin(size)))


def zigzag(a: Column | str) -> Column:
    return F.shiftleft(_c(a), 1).bitwiseXOR(F.shiftright(_c(a), 63))


def low_part(r: Column | str, cut: Column) -> Column:
    return F.abs(_c(r)).bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), cut.cast("int")) - 1)


def high_part(r: Column | str, cut: Column) -> Column:
    """Exact over the whole range, as no division is."""
    return F.call_function("shiftrightunsigned", F.abs(_c(r)), cut.cast("int"))


def cut_from_sigma(sigma: Column | str) -> Column:
    """Twice the predicted deviation in bits, 0 at least."""
    s = _c(sigma)
    return F.when(s <= 0, 0).otherwise(F.greatest(F.ceil(F.log2(s)) + 1, F.lit(0))).cast("int")


def residual_cost(n: Column | str, cut: Column | str) -> Column:
    return _c(n) * (_c(cut) + 1)


def geo_mean(ratio: Column | str) -> Column:
    return F.exp(F.avg(F.ln(_c(ratio))))
