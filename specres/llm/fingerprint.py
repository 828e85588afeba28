"""SimHash fingerprints and Hamming search, in DataFrame functions only.

Terms are pairs of neighbouring words (the last word alone is a term too); a term's weight is how often
it occurs. Each of 64 bits of a term's hash votes with the term's weight; a bit of the fingerprint is set
where the set votes outweigh the others. Votes are counted two bits to a long (bits j and j + 32 in its two
halves), so a document takes 32 sums; the sums are made in the task that reads the document.

The next document in descending order of the identifiers comes from one window over ranges of the
identifier: splitters at its approximate quantiles, and a copy of the first document of the next range as
the last row of each range. No range outgrows a task, and no row is shuffled twice.

``within_radius`` finds all fingerprints within a Hamming radius of those asked for: the 64 bits are cut into
blocks, two fingerprints within the radius differ in ``radius`` of them at most, and for each choice of the other blocks a
permuted table has these in front, as the join key. Six blocks and radius 3 make 20 tables with keys of 31 to 33
bits, so that chance meetings stay few beside billions of fingerprints. Equal fingerprints are one class;
classes are joined, not copies. The rows whose identifier is divisible by ``every`` are the stated queries of
``edited_fingerprints``: ``within`` is the number of other rows within the radius of theirs, null for the rest.

Defined results: a null text counts as empty; a text without words has fingerprint 0; likeness is
1 - distance / 64; a document that is alone is its own next; null identifiers come last; repeated rows keep
an order by text; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import itertools
import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from specres.llm.common import id_and_text, shuffle_parts, split_join, stage

BITS = 64
_HALVES = 0x0000000100000001


def words_array(text: Column) -> Column:
    """Words ``[^\\x20\\x09-\\x0D]+``, which splitting leaves with an empty one at the ends at most."""
    return F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")


def term_hashes(words: Column) -> Column:
    return F.zip_with(words, F.slice(words, 2, F.greatest(F.size(words), F.lit(1))), lambda a, b: F.xxhash64(a, b))


def vote_sums(hash_col: str = "term") -> list[Column]:
    """32 sums; sum j counts the terms with bit j in its low and those with bit j + 32 in its high half."""
    return [F.sum(F.shiftrightunsigned(F.col(hash_col), j).bitwiseAND(F.lit(_HALVES))).alias(f"votes{j}") for j in range(32)]


def fingerprint_of(total: str = "terms") -> Column:
    """The signed majority of each bit, as one long."""
    out = F.lit(0).cast("long")
    for j in range(32):
        low = F.col(f"votes{j}").bitwiseAND(F.lit(0xFFFFFFFF))
        high = F.shiftrightunsigned(F.col(f"votes{j}"), 32)
        for bit, count in ((j, low), (j + 32, high)):
            mask = (1 << bit) - (1 << 64) * (bit == 63)
            out = out.bitwiseOR(F.when(2 * count > F.col(total), F.lit(mask).cast("long")).otherwise(F.lit(0).cast("long")))
    return out


def likeness(a: Column, b: Column) -> Column:
    return F.lit(1.0) - F.bit_count(a.bitwiseXOR(b)) / F.lit(float(BITS))


def _hex(fp: str) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def simhash(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, simhash`` (a long) for every row; repeated rows share one group."""
    pair = id_and_text(docs, id_col, text_col)
    keyed = pair.select("doc_id", F.xxhash64("text").alias("text_key"), F.explode_outer(term_hashes(words_array(F.col("text")))).alias("term"))
    voted = keyed.groupBy("doc_id", "text_key").agg(F.count("term").alias("terms"), *vote_sums())
    return voted.select("doc_id", fingerprint_of().alias("simhash"))


def _ranges(ids: DataFrame, parts: int) -> tuple[list[int], list[tuple[int, int]]]:
    """Splitters of the identifiers, and for each range (numbered from the largest identifiers) its first identifier."""
    points = [i / parts for i in range(1, parts)]
    got = ids.agg(F.percentile_approx("doc_id", points, 10_000).alias("at")).first()["at"] if points else None
    splits = sorted(set(got or []), reverse=True)
    firsts = ids.withColumn("range", _range_of(splits)).groupBy("range").agg(F.max("doc_id").alias("first")).collect()  # a row for each range
    return splits, sorted((r["range"], r["first"]) for r in firsts)


def _range_of(splits: list[int]) -> Column:
    """How many of the falling ``splits`` lie above the identifier; null counts as the least.

    Every so many splitters are looked at first, and then those between two of them: twice the root of their number.
    """
    if not splits:
        return F.lit(0)
    step = math.isqrt(len(splits)) + 1
    above = lambda s: F.col("doc_id").isNull() | (s > F.col("doc_id"))
    coarse = F.size(F.filter(F.lit(splits[step - 1 :: step]).cast("array<bigint>"), above)) * step
    return (coarse + F.size(F.filter(F.slice(F.lit(splits).cast("array<bigint>"), coarse + 1, F.lit(step)), above))).cast("int")


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", ranges: int | None = None, radius: int = 3, every: int = 50) -> DataFrame:
    """``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, within`` of every row."""
    spark = docs.sparkSession
    base = id_and_text(docs, id_col, text_col)
    splits, firsts = _ranges(base.select("doc_id"), ranges or 4 * shuffle_parts(docs))
    rows = base.withColumn("range", _range_of(splits)).withColumn("borrowed", F.lit(False))
    if firsts:
        # the first document of a range also ends the range before it; the first of all ends the last
        lent = [(firsts[i][1], firsts[i - 1][0]) for i in range(len(firsts))]
        ends = spark.createDataFrame(lent, "first_id long, into int").coalesce(1)
        copies = base.join(F.broadcast(ends), base["doc_id"].eqNullSafe(ends["first_id"])).select("doc_id", "text", F.col("into").alias("range"), F.lit(True).alias("borrowed"))
        rows = rows.unionByName(copies)
    order = Window.partitionBy("range").orderBy("borrowed", F.col("doc_id").desc_nulls_last(), "text")
    following = rows.select("*", F.row_number().over(order).alias("place"), F.coalesce(F.lead("text").over(order), F.lit("")).alias("next_text"))
    n_chars = F.length("text")
    half = F.floor(F.length("text") / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), F.col("n_chars") - F.col("half")), F.substring(F.col("next_text"), F.lit(1), F.col("half")))
    both = (
        following.withColumn("n_chars", n_chars).withColumn("half", half)
        .select("range", "place", "borrowed", "doc_id", "n_chars", "text", F.when(F.col("borrowed"), F.lit("")).otherwise(edited).alias("edited"))
        .select("range", "place", "borrowed", "doc_id", "n_chars", F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"), F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("text").alias("t")), F.struct(F.lit(1).alias("side"), F.col("edited").alias("t")))).alias("one"))
        .select("range", "place", "borrowed", "doc_id", "n_chars", "edited_sha256", "one.side", F.explode_outer(term_hashes(words_array(F.col("one.t")))).alias("term"))
    )
    # all that a row carries is a key: text among the aggregates would have the terms sorted instead of hashed
    voted = both.groupBy("range", "place", "side", "borrowed", "doc_id", "n_chars", "edited_sha256").agg(F.count("term").alias("terms"), *vote_sums())
    prints = voted.select("range", "place", "side", "borrowed", "doc_id", "n_chars", "edited_sha256", fingerprint_of().alias("fp"))
    sides = prints.groupBy("range", "place", "borrowed", "doc_id", "n_chars", "edited_sha256").agg(
        F.max(F.when(F.col("side") == 0, F.col("fp"))).alias("fp"), F.max(F.when(F.col("side") == 1, F.col("fp"))).alias("edited_fp"),
    )
    near = sides.withColumn("next_fp", F.lead("fp").over(Window.partitionBy("range").orderBy("place")))
    done = near.where(~F.col("borrowed")).select("doc_id", "n_chars", "edited_sha256", "fp", "edited_fp", "next_fp")
    return _with_hits(stage(done, "prints"), radius, every).select(
        "doc_id", F.col("n_chars").cast("long").alias("n_chars"), "edited_sha256", _hex("fp").alias("fingerprint"), _hex("edited_fp").alias("edited_fingerprint"),
        likeness(F.col("fp"), F.col("edited_fp")).alias("near_edited"), likeness(F.col("fp"), F.col("next_fp")).alias("near_next"),
        "within",
    )


def _block_masks(radius: int, blocks: int) -> list[int]:
    """For each choice of blocks - radius blocks the bits of these."""
    edges = [BITS * i // blocks for i in range(blocks + 1)]
    of_block = [(1 << b) - (1 << a) for a, b in itertools.pairwise(edges)]
    masks = [sum(of_block[i] for i in chosen) for chosen in itertools.combinations(range(blocks), blocks - radius)]
    return [m - (1 << BITS) if m >> (BITS - 1) else m for m in masks]


def within_radius(prints: DataFrame, queries: DataFrame, radius: int = 3, blocks: int | None = None) -> DataFrame:
    """``query_simhash, simhash, distance`` of all classes of fingerprints within ``radius`` of a class of queries.

    Both inputs have a column ``simhash``. Block tables are joined on (table, its front blocks); a pair is given by the
    first of the tables in which it meets.
    """
    blocks = radius + 3 if blocks is None else blocks
    if not 0 <= radius < blocks <= BITS:
        raise ValueError("the radius has to be less than the number of blocks")
    masks = [F.lit(m).cast("long") for m in _block_masks(radius, blocks)]

    def tables(df: DataFrame, name: str) -> DataFrame:
        fronts = F.array(*[F.struct(F.lit(i).alias("table"), F.col("simhash").bitwiseAND(m).alias("front")) for i, m in enumerate(masks)])
        return df.select("simhash").distinct().select(F.col("simhash").alias(name), F.explode(fronts).alias("b")).select(name, "b.table", "b.front")

    met = tables(prints, "simhash").join(tables(queries, "query_simhash"), ["table", "front"])
    differ = F.col("simhash").bitwiseXOR(F.col("query_simhash"))
    near = met.withColumn("distance", F.bit_count(differ)).where(F.col("distance") <= radius)
    first = F.coalesce(*[F.when(differ.bitwiseAND(m) == 0, i) for i, m in enumerate(masks)])
    return near.where(F.col("table") == first).select("query_simhash", "simhash", "distance")


def _with_hits(prints: DataFrame, radius: int, every: int) -> DataFrame:
    """``within`` of the rows whose identifier is divisible by ``every``."""
    asked = F.coalesce(F.col("doc_id") % every == 0, F.lit(False))
    queries = prints.where(asked)
    classes = prints.groupBy(F.col("fp").alias("simhash")).agg(F.count("*").alias("rows"))
    wanted = queries.groupBy(F.col("fp").alias("simhash")).agg(F.count("*").alias("members"))
    found = within_radius(classes, wanted, radius).join(classes, "simhash").groupBy("query_simhash").agg((F.sum("rows") - 1).alias("within"))
    hits = stage(found.join(wanted, found["query_simhash"] == wanted["simhash"]).select(F.col("simhash").alias("fp"), "within", "members"), "hits")
    return split_join(queries, hits, ["fp"]).drop("members").unionByName(prints.where(~asked).withColumn("within", F.lit(None).cast("long")))
