"""Rows to ordered series, series to blocks."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from specres.sources.tables import stage

BLOCK = 2048


@dataclass(frozen=True)
class SeriesSpec:
    """How a table becomes series: ``value`` must be integral; ``order_by`` should be a total order."""

    series_by: Column | str
    order_by: tuple[str, ...]
    value: Column | str
    n: int = BLOCK
    k: int = 0
    mode: str = "rank"
    time: Column | str | None = None


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def two_pass_rank(df: DataFrame, series: str, order_by: tuple[str, ...], into: str = "pos") -> DataFrame:
    """Each row's place (from 0) in its series without a task that sees a whole series.

    Rows are range-partitioned and sorted once and written; the numbers of rows for each (partition, series)
    give the offsets. Long series simply span partitions.
    """
    keys = [series, *order_by]
    dealt = df.repartitionByRange(*keys).sortWithinPartitions(*keys)
    numbered = stage(dealt.withColumn("_at", F.monotonically_increasing_id()), "ranked")
    part = F.shiftright("_at", 33)
    heads = numbered.groupBy(F.col(series), part.alias("_part")).agg(F.min("_at").alias("_first"), F.count("*").alias("_n"))
    before = Window.partitionBy(series).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    offsets = heads.select(F.col(series).alias("_series"), "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"), "_first")
    placed = numbered.withColumn("_part", part)
    met = placed.join(offsets, placed[series].eqNullSafe(offsets["_series"]) & (placed["_part"] == offsets["_part"]))
    return met.select(*[placed[c] for c in df.columns], (F.col("_before") + F.col("_at") - F.col("_first")).alias(into))


def to_rows(df: DataFrame, spec: SeriesSpec) -> DataFrame:
    """``series_id, pos, t, v`` of every row."""
    base = df.select(_c(spec.series_by).cast("string").alias("series_id"), *[F.col(c).alias(f"_o{i}") for i, c in enumerate(spec.order_by)], _c(spec.value).cast("long").alias("v"), (_c(spec.time) if spec.time is not None else F.lit(None)).cast("long").alias("t"))
    order = tuple(f"_o{i}" for i in range(len(spec.order_by)))
    return two_pass_rank(base, "series_id", order).select("series_id", "pos", "t", "v")


def rows_to_blocks(rows: DataFrame, n: int = BLOCK, k: int = 0) -> DataFrame:
    """Blocks of up to ``n`` consecutive values: ``series_id, block_no, pos0, n, k, t_min, t_max, v, nulls``.

    Missing values are stored as 0 and listed in ``nulls`` by their place in the block.
    """
    if "t" not in rows.columns:
        rows = rows.withColumn("t", F.lit(None).cast("long"))
    grouped = rows.groupBy("series_id", F.floor(F.col("pos") / n).cast("long").alias("block_no")).agg(F.sort_array(F.collect_list(F.struct("pos", "v"))).alias("p"), F.min("t").alias("t_min"), F.max("t").alias("t_max"))
    missing = F.filter(F.transform("p", lambda x, i: F.when(x["v"].isNull(), i)), lambda i: i.isNotNull())
    return grouped.select("series_id", "block_no", F.col("p")[0]["pos"].alias("pos0"), F.size("p").alias("n"), F.lit(k).cast("tinyint").alias("k"), "t_min", "t_max", F.transform("p", lambda x: F.coalesce(x["v"], F.lit(0).cast("long"))).alias("v"), missing.alias("nulls"))


_CHUNKS = "series_id string, block_no long, pos0 long, n int, t_min long, t_max long, v array<long>, nulls array<int>"


def _chunks(n: int):
    """Blocks of a partition's sorted rows; ``pos0`` counts from the series' first row in the partition."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, number, place = TaskContext.get().partitionId(), 0, 0
        series, times, values = None, None, None
        out: list[list] = [[] for _ in range(8)]

        def leave(t: pa.Array, v: pa.Array) -> None:
            nonlocal number, place
            ends = pc.min_max(t).as_py()
            row = (series, part << 32 | number, place, len(v), ends["min"], ends["max"], v.fill_null(0).to_numpy(zero_copy_only=False), np.flatnonzero(v.is_null().to_numpy(zero_copy_only=False)))
            for column, x in zip(out, row, strict=True):
                column.append(x)
            number, place = number + 1, place + len(v)

        def made() -> pa.RecordBatch:
            kinds = (pa.string(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int32()))
            batch = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=[x.split()[0] for x in _CHUNKS.split(", ")])
            for column in out:
                column.clear()
            return batch

        for batch in batches:
            code = batch.column("series_id").dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False)
            begin = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1]))) if len(code) else []
            for a, b in zip(begin, [*begin[1:], len(code)], strict=True):
                name = batch.column("series_id")[int(a)].as_py()
                t, v = batch.column("t").slice(a, b - a), batch.column("v").slice(a, b - a)
                if values is not None and name == series:
                    t, v = pa.concat_arrays([times, t]), pa.concat_arrays([values, v])
                else:
                    if values is not None and len(values):
                        leave(times, values)
                    series, place = name, 0
                whole = len(v) // n * n
                for at in range(0, whole, n):
                    leave(t.slice(at, n), v.slice(at, n))
                times, values = t.slice(whole), v.slice(whole)
            if out[0]:
                yield made()
        if values is not None and len(values):
            leave(times, values)
            yield made()

    return run


def to_blocks(df: DataFrame, spec: SeriesSpec) -> DataFrame:
    """Blocks of a table. ``mode`` "rank" cuts every series at multiples of n; "rows" cuts where a partition of
    the sorted rows ends as well: one shuffle, blocks are written, and counts of (partition, series) give their places."""
    if spec.mode == "rank":
        return rows_to_blocks(to_rows(df, spec), spec.n, spec.k)
    base = df.select(_c(spec.series_by).cast("string").alias("series_id"), *[F.col(c).alias(f"_o{i}") for i, c in enumerate(spec.order_by)], (_c(spec.time) if spec.time is not None else F.lit(None)).cast("long").alias("t"), _c(spec.value).cast("long").alias("v"))
    keys = ["series_id", *[f"_o{i}" for i in range(len(spec.order_by))]]
    dealt = base.repartitionByRange(*keys).sortWithinPartitions(*keys).select("series_id", "t", "v")
    made = stage(dealt.mapInArrow(_chunks(spec.n), _CHUNKS), "row-blocks")
    part = F.shiftright("block_no", 32)
    counts = made.groupBy(F.col("series_id").alias("_series"), part.alias("_part")).agg(F.sum("n").alias("_n"))
    before = Window.partitionBy("_series").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    bases = counts.select("_series", "_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    met = made.join(bases, made["series_id"].eqNullSafe(bases["_series"]) & (part == bases["_part"]))
    return met.withColumn("pos0", F.col("pos0") + F.col("_base")).drop("_series", "_part", "_base").withColumn("k", F.lit(spec.k).cast("tinyint"))
