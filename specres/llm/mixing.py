"""Mixing sources to target weights by a low-discrepancy schedule.

Each source's documents, in a seeded shuffled order and repeated as often as needed, form one stream of words
that ends at the source's target and is cut into blocks of equal length, the last one shorter. Slot t of the
mix falls at the golden-ratio point frac(t * phi). The points in order of size are shared out by the sources'
numbers of blocks, so that every source gets a slot for each of its blocks, however small its target, and every
prefix of the mix is near its weights. A slot's rank among its source's slots says which block it takes:
slots and blocks meet in an equi-join on (source, rank).

Targets: all words are shared out by weight; a source's target stops at ``max_epochs`` times its words
and the excess is shared again by weight until none is above. The mix takes the whole number of words that
is nearest to the target.

Defined results: a null text has no words and none of it is taken; a null source is a source of its own,
last in the order; repeated rows are mixed as rows of their own; sources without words get target 0; an
empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from specres.llm.common import in_arrow, stage, utf8

MAX_EPOCHS = 3
#: The mix is cut into about so many slots, and at most one more for each source, whatever its size.
SLOTS = 1 << 20
GOLDEN = 0.6180339887498949
#: Documents of a source are summed up by so many hash ranges before their offsets are taken.
_RANGES = 4096


def _sized():
    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        # bytes.split() splits at exactly 0x20 and 0x09-0x0D
        sizes = pa.array([len(x.split()) for x in utf8(batch.column("text"))], pa.int64())
        return pa.RecordBatch.from_arrays([batch.column("row_id"), batch.column("doc_id"), batch.column("source"), sizes], names=["row_id", "doc_id", "source", "size"])

    return one


def _row_key(seed: int, doc_id, text, source):
    """A hash that orders a source's documents and finds a row again."""
    return F.xxhash64(F.lit(seed), doc_id, text, source.isNull(), source)


def water_fill(sizes: list[int], weights: list[float], max_epochs: int = MAX_EPOCHS) -> list[float]:
    """Targets that share sum(sizes) by weight, none above ``max_epochs`` times its size."""
    total, caps = float(sum(sizes)), [float(max_epochs * s) for s in sizes]
    target, open_ = [0.0] * len(sizes), set(range(len(sizes)))
    left = total
    while open_:
        share = sum(weights[i] for i in open_)
        over = {i for i in open_ if left * weights[i] / share > caps[i]}
        if not over:
            for i in open_:
                target[i] = left * weights[i] / share
            break
        for i in over:
            target[i] = caps[i]
        left -= sum(caps[i] for i in over)
        open_ -= over
    return target


def _in_order(sources: list[str | None]) -> list[str | None]:
    return sorted((s for s in sources if s is not None)) + [None] * (None in sources)


def _points(ids: np.ndarray) -> np.ndarray:
    return (ids * GOLDEN) % 1.0


def mix_schedule(spark, blocks: list[int]) -> DataFrame:
    """``source_no, rank, slot``: slot t of the mix takes block ``rank`` of that source's stream."""
    slots = sum(blocks)
    edges = np.append(np.sort(_points(np.arange(slots))), np.inf)[np.cumsum(blocks, dtype=np.int64)]

    def owned():
        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            owner = np.searchsorted(edges, _points(batch.column("slot").to_numpy()), side="right")
            return pa.RecordBatch.from_arrays([batch.column("slot"), pa.array(owner.astype(np.int32))], names=["slot", "source_no"])

        return one

    own = Window.partitionBy("source_no").orderBy("slot")  # a row for each slot at most, whatever the data
    return in_arrow(spark.range(slots).withColumnRenamed("id", "slot"), owned, "slot long, source_no int").withColumn("rank", F.row_number().over(own).cast("long") - 1)


def mix_pieces(docs: DataFrame, weights=(1.0, 2.0, 3.0), max_epochs: int = MAX_EPOCHS, seed: int = 29, slots: int = SLOTS, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> tuple[DataFrame, DataFrame]:
    """The sized documents (``row_id, doc_id, source, size, source_size, target``) and what the mix takes of them:
    ``row_id, epoch, slot, from_word, n_words``, a row for each piece of a document in a slot."""
    spark = docs.sparkSession
    pair = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"), docs[source_col].cast("string").alias("source"))
    keyed = pair.select(_row_key(seed, F.col("doc_id"), F.col("text"), F.col("source")).alias("row_id"), "*")
    sized = stage(in_arrow(keyed, _sized, "row_id long, doc_id long, source string, size long"), "sized")
    found = {r["source"]: int(r["n"]) for r in sized.groupBy("source").agg(F.sum("size").alias("n")).collect()}  # a row for each source
    names = _in_order(list(found))
    sizes = [found[s] for s in names]
    targets = water_fill(sizes, [float(weights[i % len(weights)]) for i in range(len(names))], max_epochs)
    words = [round(t) for t in targets]
    facts = spark.createDataFrame([(s, i, sizes[i], targets[i], words[i]) for i, s in enumerate(names)], "src string, source_no int, source_size long, target double, words long")
    known = sized.join(F.broadcast(facts), sized["source"].eqNullSafe(facts["src"])).drop("src")
    block = max(1, -(-sum(sizes) // slots))
    # where each document begins in its source's shuffled order: sums of hash ranges, then within a range
    ranged = known.withColumn("range", F.shiftrightunsigned("row_id", 52).cast("int"))
    sums = ranged.groupBy("source_no", "range").agg(F.sum("size").alias("sum"))
    before = Window.partitionBy("source_no").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)  # _RANGES rows at most
    starts = sums.select("source_no", "range", F.coalesce(F.sum("sum").over(before), F.lit(0)).alias("base"))
    inside = Window.partitionBy("source_no", "range").orderBy("row_id", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = ranged.withColumn("own", F.coalesce(F.sum("size").over(inside), F.lit(0))).withColumn("copy_no", F.row_number().over(Window.partitionBy("source_no", "range", "row_id").orderBy("doc_id", "size")))
    placed = placed.join(starts, ["source_no", "range"]).withColumn("offset", F.col("base") + F.col("own")).drop("base", "own")
    # the stream of a source: rounds of its order up to the words it is to give; blocks that a piece of a document falls in
    rounds = placed.where(F.col("size") > 0).withColumn("epoch", F.explode(F.sequence(F.lit(0), F.lit(max_epochs - 1))))
    rounds = rounds.withColumn("begin", F.col("epoch") * F.col("source_size") + F.col("offset")).where(F.col("begin") < F.col("words"))
    rounds = rounds.withColumn("stop", F.least(F.col("begin") + F.col("size"), F.col("words")))
    cut = rounds.withColumn("rank", F.explode(F.sequence(F.floor(F.col("begin") / block), F.floor((F.col("stop") - 1) / block))))
    schedule = mix_schedule(spark, [-(-w // block) for w in words])
    lo = F.greatest(F.col("begin"), F.col("rank") * block)
    hi = F.least(F.col("stop"), (F.col("rank") + 1) * block)
    pieces = cut.join(schedule, ["source_no", "rank"]).select("row_id", "doc_id", "source_no", "copy_no", "epoch", "slot", (lo - F.col("begin")).alias("from_word"), (hi - lo).alias("n_words"))
    return placed, pieces


def mix(docs: DataFrame, weights=(1.0, 2.0, 3.0), max_epochs: int = MAX_EPOCHS, **names) -> DataFrame:
    """``doc_id, size, source_size, target, taken`` for every document, plus its ``source_no``."""
    placed, pieces = mix_pieces(docs, weights, max_epochs, **names)
    key = ["source_no", "row_id", "copy_no"]
    took = pieces.groupBy(*key).agg(F.sum("n_words").alias("taken"))
    return placed.join(took, key, "left").select("doc_id", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), "source_no")


def mixed_documents(docs: DataFrame, weights=(1.0, 2.0, 3.0), max_epochs: int = MAX_EPOCHS, seed: int = 29) -> DataFrame:
    """The documents as the mix has them: a row for each epoch in which a document is taken, its text whole,
    or cut to the words that are taken where the stream ends inside it. The columns are those of ``docs``."""
    placed, pieces = mix_pieces(docs, weights, max_epochs, seed)
    runs = pieces.groupBy("row_id", "copy_no", "epoch").agg(F.min("from_word").alias("from_word"), F.sum("n_words").alias("n_words"))
    sizes = placed.select("row_id", "copy_no", "size")
    whole = runs.join(sizes, ["row_id", "copy_no"]).select("row_id", "copy_no", F.struct("from_word", "n_words", (F.col("n_words") == F.col("size")).alias("whole")).alias("take"))
    takes = whole.select(F.col("row_id").alias("own_row"), F.col("copy_no").alias("own_copy"), "take")
    row = _row_key(seed, docs["doc_id"].cast("long"), docs["text"].cast("string"), docs["source"].cast("string"))
    keyed = docs.select(F.struct(*docs.columns).alias("record"), row.alias("row"), docs["text"].cast("string").alias("text"))
    numbered = keyed.withColumn("copy", F.row_number().over(Window.partitionBy("row").orderBy("row")))
    # as a difference the copy's number is no join key, so the window's partitioning serves the join too
    joined = numbered.join(takes, (F.col("row") == F.col("own_row")) & ((F.col("copy") - F.col("own_copy")) == 0))
    words = F.slice(F.split(F.trim(F.regexp_replace("text", r"[\x20\x09-\x0D]+", " ")), " "), (F.col("take.from_word") + 1).cast("int"), F.col("take.n_words").cast("int"))
    text = F.when(F.col("take.whole"), F.col("text")).otherwise(F.array_join(words, " "))
    out = joined.select("record", text.alias("text"))
    made = {"text": F.col("text")}
    if "n_chars" in docs.columns:
        made["n_chars"] = F.length("text").cast(docs.schema["n_chars"].dataType)
    return out.select(*[made.get(c, F.col("record").getField(c)).alias(c) for c in docs.columns])
