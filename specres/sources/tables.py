"""The given tables, other file formats, and staging in the shared folder."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
_STAGED: list[tuple[SparkSession, str]] = []


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table, pruned to ``columns`` if any are named."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def load_file(spark: SparkSession, path: str, kind: str, schema: str | None = None, **options) -> DataFrame:
    """CSV, JSON, ORC or Parquet by one call; text formats need a schema to be read in one pass."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def parse_props(events: DataFrame, schema: str = "k long") -> DataFrame:
    """The JSON text in ``props`` as columns."""
    return events.withColumn("_p", F.from_json("props", schema)).select(*events.columns, "_p.*")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder that the cluster names. Only where Spark runs in one process may it be a local one of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("specres.scratch.dir", None)
    if not named and not (spark.sparkContext.master == "local" or spark.sparkContext.master.startswith("local[")):
        raise ValueError("spark.checkpoint.dir has to name a folder that all machines share")
    if not named:
        named = tempfile.mkdtemp(prefix="specres-scratch-")
        spark.conf.set("specres.scratch.dir", named)
    return named


def stage(df: DataFrame, tag: str) -> DataFrame:
    """``df`` written to the shared folder and read back: evaluated once, and safe from lost executors."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/specres/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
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
