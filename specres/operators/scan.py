"""Scans that decode only the frames a predicate can touch, and aggregates that decode none."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from specres.plans.engine import decode_blocks


def prune(frames: DataFrame, series: list[str] | None = None, t_range: tuple[int, int] | None = None, v_range: tuple[int, int] | None = None, pos_range: tuple[int, int] | None = None) -> DataFrame:
    """Frames whose zones overlap the inclusive ranges; the comparisons are pushed to the Parquet footers."""
    if series is not None:
        frames = frames.where(F.col("series_id").isin(series))
    if t_range is not None:
        frames = frames.where((F.col("t_min") <= t_range[1]) & (F.col("t_max") >= t_range[0]))
    if v_range is not None:
        frames = frames.where((F.col("v_min") <= v_range[1]) & (F.col("v_max") >= v_range[0]))
    if pos_range is not None:
        frames = frames.where((F.col("pos0") <= pos_range[1]) & (F.col("pos0") + F.col("n") > pos_range[0]))
    return frames


def scan_frames(frames: DataFrame, series: list[str] | None = None, v_range: tuple[int, int] | None = None, pos_range: tuple[int, int] | None = None, t_range: tuple[int, int] | None = None, exact: bool = True) -> DataFrame:
    """Decoded rows of the touched frames; ``exact`` filters them by value and place as well (a frame has no single times)."""
    rows = decode_blocks(prune(frames, series, t_range, v_range, pos_range))
    if exact and v_range is not None:
        rows = rows.where(F.col("v").between(*v_range))
    if exact and pos_range is not None:
        rows = rows.where(F.col("pos").between(*pos_range))
    return rows


def meta_aggregate(frames: DataFrame, *by: str) -> DataFrame:
    """Count, sum, least and largest value from the frames' columns; payloads aren't read."""
    return frames.groupBy(*by).agg(F.sum("n").cast("long").alias("cnt"), F.sum("v_sum").cast("long").alias("total"), F.min("v_min").alias("least"), F.max("v_max").alias("most"))
