"""Frame tables as plain Parquet: partitioned by workload or codec, sorted for zone pruning."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def write_frames(frames: DataFrame, path: str, partition_by: tuple[str, ...] = ("codec",), mode: str = "errorifexists", compression: str = "uncompressed") -> None:
    """Frames in order of series and time; payloads are compressed already, so the file isn't by default."""
    ordered = frames.repartitionByRange(*partition_by, "series_id", "t_min", "block_no").sortWithinPartitions(*partition_by, "series_id", "t_min", "block_no")
    ordered.write.mode(mode).option("compression", compression).partitionBy(*partition_by).parquet(path)


def read_frames(spark: SparkSession, path: str) -> DataFrame:
    """Frames of a path; filters on series, times and values reach the Parquet row groups."""
    return spark.read.parquet(path)
