"""What the operators of this subpackage share: table access, staging, empty-safe columns."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Staged tables of this driver process, removed when it ends.
_STAGED: list[tuple[SparkSession, str]] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder that the cluster names. Only where Spark runs in one process may it be a local one of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("specres.scratch.dir", None)
    if not named and not (spark.sparkContext.master == "local" or spark.sparkContext.master.startswith("local[")):
        raise ValueError("spark.checkpoint.dir has to name a folder that all machines share")
    if not named:
        named = tempfile.mkdtemp(prefix="specres-scratch-")
        spark.conf.set("specres.scratch.dir", named)
    return named


def stage(df: DataFrame, tag: str, compression: str = "zstd") -> DataFrame:
    """Write ``df`` as Parquet in the shared scratch folder and read it back, which cuts the lineage.

    Unlike a local checkpoint the files outlive any executor.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/specres-llm/{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", compression).parquet(path)
    if not _STAGED:
        atexit.register(_drop_staged)
    _STAGED.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def _drop_staged() -> None:
    while _STAGED:
        spark, path = _STAGED.pop()
        try:
            jvm = spark.sparkContext._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # noqa: BLE001  the JVM may be gone already
            return


def id_and_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns an operator reads, under fixed names; a null text counts as empty."""
    return docs.select(docs[id_col].cast("long").alias("doc_id"), F.coalesce(docs[text_col].cast("string"), F.lit("")).alias("text"))


def utf8(column: pa.Array) -> list[bytes]:
    """The UTF-8 bytes of a string column, null as empty."""
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


#: What a worker process keeps between tasks, by the name of the work that it is kept for, and how to drop it.
_KEPT: dict[str, Callable[[], None]] = {}


def keep_between_tasks(name: str, drop: Callable[[], None]) -> None:
    _KEPT[name] = drop


def in_arrow(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch | None]], schema: str, keeps: str = "") -> DataFrame:
    """``mapInArrow`` of a per-batch function; ``make`` runs once in each task.

    A worker that goes on to other work drops what it kept for the work before.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for name in [x for x in _KEPT if x != keeps]:
            _KEPT.pop(name)()
        one = make()
        for batch in batches:
            out = one(batch)
            if out is not None and out.num_rows:
                yield out

    return df.mapInArrow(run, schema)


def shuffle_parts(df: DataFrame) -> int:
    return max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions", "200")))


#: No more keys than this can each have over 1 / HOT_KEYS of all rows.
HOT_KEYS = 4096


def split_join(rows: DataFrame, facts: DataFrame, keys: list[str]) -> DataFrame:
    """``rows`` with the facts of their key. ``facts`` has a row for each key, with the number of its rows as ``members``.

    A key with over 1 / HOT_KEYS of all rows would fill a task of the shuffled join; there are at most HOT_KEYS of
    these, whatever the data, so their facts are broadcast and their rows stay where they are.
    """
    limit = max(rows.count() // HOT_KEYS, 64)
    hot = F.broadcast(facts.where(F.col("members") > limit))
    warm = facts.where(F.col("members") <= limit)
    return rows.join(hot, keys).unionByName(rows.join(hot.select(*keys), keys, "left_anti").join(warm, keys))
