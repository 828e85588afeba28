"""Joins, windows and aggregates that a user of decoded series needs beside Spark's own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BROADCAST_BYTES = 64 << 20


def estimated_bytes(df: DataFrame) -> int:
    """The optimizer's estimate of a frame's size."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def broadcast_if_small(df: DataFrame, limit: int = BROADCAST_BYTES) -> DataFrame:
    """A broadcast hint where the estimate allows it; beyond the limit the join shuffles."""
    return F.broadcast(df) if estimated_bytes(df) <= limit else df


def join_hash(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(right.hint("shuffle_hash"), on, how)


def join_merge(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(right.hint("merge"), on, how)


def join_broadcast(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(broadcast_if_small(right), on, how)


def join_theta(left: DataFrame, right: DataFrame, condition: Column, how: str = "inner") -> DataFrame:
    """Any condition; the right side has to be small enough to broadcast."""
    if estimated_bytes(right) > BROADCAST_BYTES:
        raise ValueError("a theta join needs a small right side; use join_interval for ranges")
    return left.join(F.broadcast(right), condition, how)


def join_interval(points: DataFrame, intervals: DataFrame, at: str, low: str, high: str, bucket: int, on: tuple[str, ...] = ()) -> DataFrame:
    """Points with the intervals (low to high, inclusive) that hold them: an equi-join on buckets of the axis, then a check."""
    cut = intervals.withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(low) / bucket), F.floor(F.col(high) / bucket))))
    keyed = points.withColumn("_bucket", F.floor(F.col(at) / bucket))
    return keyed.join(cut, ["_bucket", *on]).where(F.col(at).between(F.col(low), F.col(high))).drop("_bucket")


def join_asof(left: DataFrame, right: DataFrame, by: tuple[str, ...], on: str, take: tuple[str, ...], prefix: str = "prev_", tolerance: int | None = None) -> DataFrame:
    """Each left row with the latest right row at or before it: one sort of both sides, no pairing."""
    packed = F.struct(F.col(on).alias("_on"), *[F.col(c) for c in take])
    cols = left.columns
    mine = left.withColumn("_right", F.lit(None).cast(right.select(packed.alias("x")).schema["x"].dataType)).withColumn("_side", F.lit(1))
    blank = [F.lit(None).cast(left.schema[c].dataType).alias(c) for c in cols if c not in (*by, on)]
    theirs = right.select(*by, on, *blank, packed.alias("_right"), F.lit(0).alias("_side"))
    so_far = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    met = mine.unionByName(theirs).withColumn("_last", F.last("_right", ignorenulls=True).over(so_far)).where("_side = 1")
    if tolerance is not None:
        met = met.withColumn("_last", F.when(F.col(on) - F.col("_last._on") <= tolerance, F.col("_last")))
    return met.select(*cols, *[F.col(f"_last.{c}").alias(prefix + c) for c in take], F.col("_last._on").alias(prefix + on))


def bucket_agg(rows: DataFrame, at: str, unit: str, *aggs: Column, by: tuple[str, ...] = ()) -> DataFrame:
    """Aggregates for each calendar bucket of a timestamp."""
    return rows.groupBy(*by, F.date_trunc(unit, at).alias("bucket")).agg(*aggs)


def moving_agg(rows: DataFrame, by: tuple[str, ...], order: str, value: str, back: int, fn=F.sum, into: str = "moving") -> DataFrame:
    """An aggregate of each row and up to ``back`` rows before it."""
    return rows.withColumn(into, fn(value).over(Window.partitionBy(*by).orderBy(order).rowsBetween(-back, 0)))


def fill_gaps(rows: DataFrame, by: str, at: str, value: str, step: int = 1, method: str = "null") -> DataFrame:
    """Every step between a series' first and last place. Missing values: null, zero, last, or linear."""
    ends = rows.groupBy(by).agg(F.min(at).alias("_lo"), F.max(at).alias("_hi"))
    grid = ends.select(by, F.explode(F.sequence("_lo", "_hi", F.lit(step).cast("long"))).alias(at))
    full = grid.join(rows, [by, at], "left")
    if method == "zero":
        return full.withColumn(value, F.coalesce(value, F.lit(0)))
    if method in ("last", "linear"):
        known = F.when(F.col(value).isNotNull(), F.struct(F.col(at).alias("a"), F.col(value).alias("v")))
        order = Window.partitionBy(by).orderBy(at)
        before = F.last(known, ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0))
        after = F.first(known, ignorenulls=True).over(order.rowsBetween(0, Window.unboundedFollowing))
        full = full.withColumn("_b", before).withColumn("_a", after)
        share = (F.col(at) - F.col("_b.a")) / F.when(F.col("_a.a") > F.col("_b.a"), F.col("_a.a") - F.col("_b.a")).otherwise(1)
        filled = F.col("_b.v") if method == "last" else F.col("_b.v") + (F.col("_a.v") - F.col("_b.v")) * share
        return full.withColumn(value, filled).drop("_a", "_b")
    return full


def top_k_per_group(df: DataFrame, by: tuple[str, ...], k: int, *order) -> DataFrame:
    return df.withColumn("_rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("_rank") <= k).drop("_rank")


def digest(df: DataFrame) -> DataFrame:
    """An order-insensitive digest of all rows and their number."""
    return df.agg(F.coalesce(F.sum(F.xxhash64(*df.columns).cast("decimal(38,0)")), F.lit(0)).alias("digest"), F.count("*").alias("cnt"))
