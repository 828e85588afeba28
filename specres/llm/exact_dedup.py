"""Exact de-duplication by sorting the content.

Sampled splitters range-partition the normalised bytes, each partition is sorted externally so that
equal texts become neighbours, and full comparisons of neighbours cut the order into runs of equal
texts. The order is completed by the identifier, so splitters may fall inside a group of copies: a
group of any size spreads over partitions. The at most two runs at a partition's ends are then
compared with those of other partitions, again by their whole text.

Defined results: a null text counts as empty and empty texts are equal to each other; a null
identifier is never kept while its group has another; of repeated rows with one identifier exactly
one is kept; an empty table gives an empty result; other columns of the input are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from specres.llm.common import id_and_text, in_arrow, shuffle_parts, stage, utf8

#: Leading bytes that the splitters see; the digest and the identifier order what shares them.
SPLIT_BYTES = 32
_KEYED = "doc_id long, lead binary, digest binary, norm binary"
_RUNS = "doc_id long, digest binary, part int, run int, pick_id long, run_size long, local_pick boolean, edge_text binary"


def lower_ascii(raw: bytes) -> bytes:
    """Lower-case A-Z only: ``bytes.lower`` leaves every byte of a multi-byte character alone."""
    return raw.lower()


def _keyed():
    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        norm = [lower_ascii(x) for x in utf8(batch.column("text"))]
        return pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), pa.array([x[:SPLIT_BYTES] for x in norm], pa.binary()), pa.array([hashlib.sha256(x).digest() for x in norm], pa.binary()), pa.array(norm, pa.binary())],
            names=["doc_id", "lead", "digest", "norm"],
        )

    return one


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows in content order in, rows with their run's size and pick out. Only identifiers of one run are held."""
    part, run, first = TaskContext.get().partitionId(), 0, True
    norm: bytes | None = None
    digest, ids = b"", []
    out: list[list] = [[] for _ in range(8)]

    def close(last: bool) -> None:
        n = len(ids)
        for col, values in zip(out, (ids, [digest] * n, [part] * n, [run] * n, [ids[-1]] * n, [n] * n, [False] * (n - 1) + [True], [None] * (n - 1) + [norm if first or last else None]), strict=True):
            col.extend(values)

    def flush() -> pa.RecordBatch:
        types = (pa.int64(), pa.binary(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.bool_(), pa.binary())
        names = [x.split()[0] for x in _RUNS.split(", ")]
        batch = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types, strict=True)], names=names)
        for col in out:
            col.clear()
        return batch

    for batch in batches:
        for doc, dig, text in zip(batch.column("doc_id").to_pylist(), batch.column("digest").to_pylist(), batch.column("norm").to_pylist(), strict=True):
            if norm is None or text != norm:
                if norm is not None:
                    close(False)
                    run, first = run + 1, False
                norm, digest, ids = text, dig, []
            ids.append(doc)
        if len(out[0]) >= 20_000:
            yield flush()
    if norm is not None:
        close(True)
        yield flush()


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "smallest", partitions: int | None = None) -> DataFrame:
    """One row per input row: ``doc_id, keep_id, group_size, kept, text_sha256``; ``keep``: smallest or largest."""
    if keep not in ("smallest", "largest"):
        raise ValueError(f"keep must be smallest or largest, not {keep!r}")
    keyed = in_arrow(id_and_text(docs, id_col, text_col), _keyed, _KEYED)
    by_id = F.col("doc_id").asc_nulls_first() if keep == "largest" else F.col("doc_id").desc_nulls_first()
    dealt = keyed.repartitionByRange(partitions or shuffle_parts(docs), F.col("lead"), F.col("digest"), by_id)
    runs = stage(dealt.sortWithinPartitions(F.col("lead"), F.col("digest"), F.col("norm"), by_id).mapInArrow(_runs, _RUNS), "exact-runs")
    edges = runs.where(F.col("edge_text").isNotNull()).select("edge_text", "part", "run", "run_size", "pick_id")
    rank = F.struct(F.col("pick_id").isNotNull().alias("known"), (F.col("pick_id") if keep == "largest" else -F.col("pick_id")).alias("rank_id"), F.col("part"))
    whole = edges.groupBy("edge_text").agg(F.max(rank).alias("best"), F.sum("run_size").alias("whole_size"), F.collect_list(F.struct("part", "run")).alias("pieces"))
    best_id = F.col("best")["rank_id"] if keep == "largest" else -F.col("best")["rank_id"]
    # at most two rows for each partition, whatever the data
    stitched = whole.select(F.explode("pieces").alias("piece"), best_id.alias("whole_pick"), F.col("best")["part"].alias("whole_part"), "whole_size").select("piece.part", "piece.run", "whole_pick", "whole_part", "whole_size")
    joined = runs.drop("edge_text").join(F.broadcast(stitched), ["part", "run"], "left")
    at_edge = F.col("whole_size").isNotNull()
    return joined.select(
        "doc_id",
        F.when(at_edge, F.col("whole_pick")).otherwise(F.col("pick_id")).alias("keep_id"),
        F.when(at_edge, F.col("whole_size")).otherwise(F.col("run_size")).alias("group_size"),
        (F.col("local_pick") & F.when(at_edge, F.col("part") == F.col("whole_part")).otherwise(F.lit(True))).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def lowered(text):
    """``lower_ascii`` as a column: a text of one byte to a code point takes the fast way."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, upper, upper.lower()))


def drop_exact_copies(docs: DataFrame, keep: str = "smallest") -> DataFrame:
    """The rows of ``docs`` that stay, all columns as they are; of fully repeated rows one stays."""
    order = F.coalesce(F.col("doc_id").cast("long"), F.lit((1 << 63) - 1))
    stay = exact_groups(docs, keep=keep).where("kept").select(order.alias("ord"), F.col("text_sha256").alias("sha"))
    digest = F.sha2(lowered(F.coalesce(docs["text"], F.lit(""))).cast("binary"), 256)
    kept = docs.select(F.struct(*docs.columns).alias("record"), order.alias("ord"), digest.alias("sha")).join(stay, ["ord", "sha"], "left_semi")
    once = Window.partitionBy("ord", "sha").orderBy("ord", "sha")  # served by the join's partitioning
    return kept.withColumn("copy", F.row_number().over(once)).where("copy = 1").select(*[F.col("record").getField(c).alias(c) for c in docs.columns])


OP7_SQL = """
WITH t AS (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS norm FROM documents)
SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size, doc_id = max(doc_id) OVER g AS kept, sha256(norm) AS text_sha256
FROM t WINDOW g AS (PARTITION BY norm)
"""
