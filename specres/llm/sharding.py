"""Sharding by a two-pass external shuffle.

Pass one scatters whole records uniformly over memory-sized buckets by a seeded hash. Pass two shuffles
each bucket in memory (Fisher-Yates, seeded by the bucket), numbers its records and writes them. Offsets of the
buckets turn that into one random order of all records; record number g goes to shard g mod n at
slot g div n, which is the law ``rows``: the shards' counts are at most one apart.

Defined results: a null text has size 1 (no bytes plus 1); rows with a null or repeated identifier
are told apart by a hash of their text; rows that are equal in both keep any order among themselves, and where there are very
many of them they are spread by the places at which they are read; an empty table
gives no rows; other columns travel with the record and never decide.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from specres.llm.common import HOT_KEYS, in_arrow, shuffle_parts, stage, utf8

SHARDS = 16
#: Records are scattered so that a bucket's records take about so many bytes.
BUCKET_BYTES = 8 << 20
#: Buckets whose counts are summed up together.
GROUP = 1024
#: Bytes of a record beside its payload.
RECORD_BYTES = 64


def _measured():
    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        raw = utf8(batch.column("text"))
        own = pa.array([len(x) + 1 for x in raw], pa.int64()), pa.array([zlib.crc32(x) for x in raw], pa.int64())
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), *own, batch.column("_bucket"), batch.column("_pos")], names=["doc_id", "size", "text_crc32", "_bucket", "_pos"])

    return one


def _shuffler(seed: int, names: list[str]):
    def one(bucket: pa.Table) -> pa.Table:
        number = bucket.column("_bucket")[0].as_py()
        in_order = np.argsort(bucket.column("_order").to_numpy(), kind="stable")
        np.random.default_rng([seed, number]).shuffle(in_order)  # Fisher-Yates
        out = bucket.select([*names, "_bucket"]).take(pa.array(in_order))
        return out.append_column("_pos", pa.array(np.arange(len(in_order), dtype=np.int64)))

    return one


def two_pass_shuffle(records: DataFrame, order: Column, record_bytes: int, rows: int, seed: int = 17, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """All records in buckets (``_bucket``), each shuffled and numbered (``_pos``) and written; ``order`` is a seeded hash of a record."""
    buckets = max(2 * shuffle_parts(records), -(-rows * record_bytes // bucket_bytes))
    names = records.columns
    keyed = records.withColumn("_order", order)
    # equal records would share a bucket: where that are many, of which there is a bounded number, their places are hashed too
    many = max(rows // HOT_KEYS, 1000)
    hot = F.broadcast(keyed.groupBy("_order").agg(F.count("*").alias("_n")).where(F.col("_n") > many).select("_order", F.lit(True).alias("_hot")))
    place = F.when(F.col("_hot"), F.monotonically_increasing_id()).otherwise(F.lit(0))
    numbered = keyed.join(hot, "_order", "left").withColumn("_bucket", F.pmod(F.xxhash64(F.lit(seed + 1), "_order", place), F.lit(buckets)).cast("int"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in records.schema) + ", _bucket int, _pos long"
    return stage(numbered.select(*names, "_order", "_bucket").groupBy("_bucket").applyInArrow(_shuffler(seed, names), schema), "shuffled")


def with_positions(shuffled: DataFrame) -> DataFrame:
    """``position`` (from 0) in the one random order that the buckets in a row make, from counts of buckets and of groups of them."""
    sizes = shuffled.groupBy("_bucket").agg(F.count("*").alias("_n")).withColumn("_group", F.floor(F.col("_bucket") / GROUP))
    back = Window.unboundedPreceding, -1
    groups = sizes.groupBy("_group").agg(F.sum("_n").alias("_n")).select("_group", F.coalesce(F.sum("_n").over(Window.orderBy("_group").rowsBetween(*back)), F.lit(0)).alias("_base"))
    inside = F.coalesce(F.sum("_n").over(Window.partitionBy("_group").orderBy("_bucket").rowsBetween(*back)), F.lit(0))
    offsets = sizes.select("_bucket", "_group", inside.alias("_own")).join(groups, "_group").select("_bucket", (F.col("_base") + F.col("_own")).alias("_from"))
    return shuffled.join(offsets, "_bucket").withColumn("position", F.col("_from") + F.col("_pos")).drop("_bucket", "_pos", "_from")


def _mean_and_count(docs: DataFrame, text_col: str) -> tuple[int, int]:
    got = docs.agg(F.coalesce(F.avg(F.octet_length(text_col)), F.lit(0)) + RECORD_BYTES, F.count("*")).first()
    return int(got[0]), int(got[1])


def assign_shards(docs: DataFrame, shards: int = SHARDS, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """``doc_id, size, text_crc32, law, shard, slot, grown_shard`` of every record; the records themselves take both passes."""
    pair = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"))
    shuffled = two_pass_shuffle(pair, F.xxhash64(F.lit(seed), "doc_id", "text"), *_mean_and_count(pair, "text"), seed, bucket_bytes)
    placed = with_positions(stage(in_arrow(shuffled, _measured, "doc_id long, size long, text_crc32 long, _bucket int, _pos long"), "measured"))
    return placed.select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"),
        F.pmod("position", F.lit(shards)).cast("int").alias("shard"),
        F.floor(F.col("position") / F.lit(shards)).cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, seed: int = 17) -> None:
    """Whole records into ``path/shard=k``, each shard in slot order; the records themselves take both passes."""
    keyed = docs.select(F.struct(*docs.columns).alias("record"))
    order = F.xxhash64(F.lit(seed), F.col("record.doc_id").cast("long"), F.col("record.text").cast("string"))
    placed = with_positions(two_pass_shuffle(keyed, order, *_mean_and_count(docs, "text"), seed, 128 << 20))
    out = placed.withColumn("shard", F.pmod("position", F.lit(shards)).cast("int")).withColumn("slot", F.floor(F.col("position") / shards))
    dealt = out.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot")
    names = [c for c in docs.columns if c not in ("shard", "slot")]
    dealt.select(*[F.col("record").getField(c).alias(c) for c in names], "shard", "slot").write.partitionBy("shard").parquet(path)
