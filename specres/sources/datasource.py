"""``spark.read.format("specres")`` and ``df.write.format("specres")`` over folders that all machines mount.

Files are Parquet with a frame for each row. Reading plans one partition for each file; pushed comparisons on
series and values skip row groups and frames by their zones, and Spark filters the decoded rows again.
On object stores use ``specres.sources.frames`` with ``decode_blocks`` instead: there Spark itself reads.
"""

from __future__ import annotations

import contextlib
import itertools
import os
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.dataset as ds
import pyarrow.parquet as pq
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual, WriterCommitMessage
from pyspark.sql.types import StructType

from specres.codecs import decode_batch, encode_batch, options_for

_FILE = pa.schema(
    [("series_id", pa.string()), ("pos0", pa.int64()), ("n", pa.int32()), ("v_min", pa.int64()), ("v_max", pa.int64()), ("codec", pa.string()), ("nulls", pa.list_(pa.int32())), ("crc", pa.int64()), ("payload", pa.binary())]
)
#: Frames that are encoded, written and read at once.
_AT_ONCE = 128


class SpectralReader(DataSourceReader):
    def __init__(self, path: str):
        self.path, self.filters = path, []

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:  # noqa: N802
        for f in filters:
            if isinstance(f, EqualTo | GreaterThan | GreaterThanOrEqual | LessThan | LessThanOrEqual) and f.attribute in (("series_id",), ("v",)):
                self.filters.append((type(f).__name__, f.attribute[0], f.value))
            yield f  # the rows are filtered again by Spark

    def partitions(self) -> list[InputPartition]:
        names = sorted(x for x in os.listdir(self.path) if x.endswith(".parquet"))
        return [InputPartition(os.path.join(self.path, x)) for x in names]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        keep = pc.scalar(True)
        for kind, column, value in self.filters:
            if column == "series_id" and kind == "EqualTo":
                keep = keep & (pc.field("series_id") == value)
            elif column == "v":
                if kind in ("EqualTo", "GreaterThan", "GreaterThanOrEqual"):
                    keep = keep & (pc.field("v_max") >= value)
                if kind in ("EqualTo", "LessThan", "LessThanOrEqual"):
                    keep = keep & (pc.field("v_min") <= value)
        for batch in ds.dataset(partition.value, schema=_FILE, format="parquet").to_batches(filter=keep, batch_size=_AT_ONCE):
            alike: dict[tuple[str, int], list[dict]] = {}
            for row in batch.to_pylist():
                alike.setdefault((row["codec"], row["n"]), []).append(row)
            for (codec, n), rows in alike.items():
                x = np.ascontiguousarray(decode_batch([r["payload"] for r in rows], n, codec))
                gone = np.zeros(x.shape, bool)
                for i, row in enumerate(rows):
                    if zlib.crc32(x[i].tobytes()) != row["crc"]:
                        raise ValueError("the decoded values don't match the frame's checksum")
                    gone[i, row["nulls"] or []] = True
                at = np.repeat(np.arange(len(rows)), n)
                pos = np.array([r["pos0"] for r in rows])[at] + np.tile(np.arange(n), len(rows))
                yield pa.RecordBatch.from_arrays([pa.array([r["series_id"] for r in rows], pa.string()).take(pa.array(at)), pa.array(pos), pa.array(x.ravel(), mask=gone.ravel())], names=["series_id", "pos", "v"])


class SpectralWriter(DataSourceWriter):
    """Rows have to come sorted by series and place within a partition; a block ends where they don't go on. Missing
    values are stored as 0 and listed by their place in the block."""

    def __init__(self, path: str, codec: str, n: int, overwrite: bool):
        self.path, self.codec, self.n, self.overwrite = path, codec, n, overwrite

    def _blocks(self, rows) -> Iterator[tuple[str, int, list[int]]]:
        series, begin, held = None, 0, []
        for row in rows:
            if held and (row["series_id"] != series or row["pos"] != begin + len(held) or len(held) == self.n):
                yield series, begin, held
                held = []
            if not held:
                series, begin = row["series_id"], row["pos"]
            held.append(row["v"])
        if held:
            yield series, begin, held

    def _frames(self, some: list[tuple[str, int, list]]) -> list[dict]:
        options, out = options_for(self.codec), []
        for n in sorted({len(held) for _, _, held in some}):
            alike = [x for x in some if len(x[2]) == n]
            x = np.array([[0 if v is None else v for v in held] for _, _, held in alike], np.int64)
            for (series, begin, held), values, frame in zip(alike, x, encode_batch(x, options), strict=True):
                known = [v for v in held if v is not None]
                out.append({"series_id": series, "pos0": begin, "n": n, "v_min": min(known, default=None), "v_max": max(known, default=None), "codec": self.codec, "nulls": [i for i, v in enumerate(held) if v is None], "crc": zlib.crc32(values.tobytes()), "payload": frame.payload})
        return out

    def write(self, iterator) -> WriterCommitMessage:
        message = WriterCommitMessage()
        message.name = None
        blocks, file = self._blocks(iterator), None
        try:
            while some := list(itertools.islice(blocks, _AT_ONCE)):
                if file is None:
                    os.makedirs(self.path, exist_ok=True)
                    message.name = f"part-{uuid.uuid4().hex}.parquet"
                    file = pq.ParquetWriter(os.path.join(self.path, "." + message.name), _FILE)
                file.write_table(pa.Table.from_pylist(self._frames(some), schema=_FILE))
        finally:
            if file is not None:
                file.close()
        return message

    def commit(self, messages) -> None:
        os.makedirs(self.path, exist_ok=True)
        if self.overwrite:
            for x in os.listdir(self.path):
                if x.endswith(".parquet") and not x.startswith("."):
                    os.remove(os.path.join(self.path, x))
        for m in messages:
            if m is not None and m.name:
                os.rename(os.path.join(self.path, "." + m.name), os.path.join(self.path, m.name))

    def abort(self, messages) -> None:
        for m in messages:
            if m is not None and m.name:
                with contextlib.suppress(FileNotFoundError):
                    os.remove(os.path.join(self.path, "." + m.name))


class SpectralSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "specres"

    def schema(self) -> str:
        return "series_id string, pos long, v long"

    def reader(self, schema: StructType) -> DataSourceReader:
        return SpectralReader(self.options["path"])

    def writer(self, schema: StructType, overwrite: bool) -> DataSourceWriter:
        return SpectralWriter(self.options["path"], self.options.get("codec", "specres"), int(self.options.get("n", 2048)), overwrite)


def register_source(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(SpectralSource)
