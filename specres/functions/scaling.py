"""Floats to exact integers by their decimal digits, and back."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MOST_DIGITS = 9


def scaled(x: Column | str, k: int) -> Column:
    x = F.col(x) if isinstance(x, str) else x
    return F.rint(x * F.lit(float(10**k))).cast("long")


def _exact(x: Column, k: int) -> Column:
    ten = F.lit(float(10**k))
    small = F.abs(x) < F.lit(9.0e18 / 10**k)
    return F.when(small, F.rint(x * ten) / ten == x).otherwise(F.lit(False))


def decimal_digits(df: DataFrame, column: str, most: int = MOST_DIGITS) -> int | None:
    """The fewest decimal digits that hold every value exactly, in one pass; None if no number up to ``most`` does."""
    x = F.col(column)
    got = df.where(x.isNotNull()).agg(*[F.min(_exact(x, k).cast("int")).alias(f"k{k}") for k in range(most + 1)]).first()
    return next((k for k in range(most + 1) if got[k] in (1, None)), None)


def scale_to_int(df: DataFrame, column: str, k: int | str = "auto", into: str = "v") -> DataFrame:
    """``df`` with the exact integers of ``column`` in ``into`` and their digits in ``k``.

    What doesn't fit (NaN, infinities, -0.0, more digits) is null in ``into`` and keeps its bits in ``exception``.
    """
    digits = decimal_digits(df, column) if k == "auto" else int(k)
    digits = 0 if digits is None else digits
    x = F.col(column)
    fits = _exact(x, digits) & ~F.isnan(x) & (x.cast("string") != "-0.0")
    return df.withColumn(into, F.when(fits, scaled(x, digits))).withColumn("k", F.lit(digits).cast("tinyint")).withColumn("exception", F.when(~F.coalesce(fits, F.lit(True)), x))


def unscale(df: DataFrame, value: str = "v", k: str = "k", into: str = "x", exception: str | None = None) -> DataFrame:
    back = F.col(value) / F.pow(F.lit(10.0), F.col(k))
    return df.withColumn(into, F.coalesce(F.col(exception), back) if exception else back)
