"""From raw documents to token ids, in stages that each read what the one before wrote."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession

from specres.llm import bpe, exact_dedup, mixing, near_dedup, toxicity
from specres.llm.common import stage, table


BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def small_batches(step):
    """A stage whose Python workers get a thousand texts at a time, so that executors of many stages stay small.

    Spark reads the setting when the result is written, so it outlives the call; ``run`` puts back what was set before.
    """

    @functools.wraps(step)
    def run_step(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        spark.conf.set(BATCH, "1000")
        return step(spark, docs, sf_dir)

    return run_step


@small_batches
def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model rejects go; the model learns from ``labels`` outside the held-out fold."""
    return toxicity.drop_toxic(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


@small_batches
def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts that are equal but for the case of A-Z, the row with the least identifier stays."""
    return exact_dedup.drop_exact_copies(docs)


@small_batches
def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by the similarity of their five-word shingles, one stays."""
    return near_dedup.drop_near_copies(docs)


@small_batches
def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    return mixing.mixed_documents(docs)


@small_batches
def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of the ids and of the decoded bytes."""
    return bpe.encode_documents(docs)


STAGES = [("toxicity", drop_toxic), ("exact_dedup", drop_copies), ("near_dedup", drop_near_copies), ("mixing", mix_sources), ("bpe", encode)]

#: Training and the mix's schedule can't be said in SQL; tests hold both dedup stages against brute force and run() against its stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    before = spark.conf.get(BATCH)
    docs = table(spark, sf_dir, "documents")
    try:
        for name, step in STAGES:
            docs = stage(step(spark, docs, sf_dir), name)
    finally:
        spark.conf.set(BATCH, before)
    return docs
