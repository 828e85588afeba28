"""Substring de-duplication over words by seed and extend.

Seeds are winnowed anchors: each window of ``span`` words is owned by the least hash of its ``gram``-word
grams, so two documents that share a window share its seed. From a seed the match is extended both ways
over all windows that the seed owns: where the whole extent is the same text as in a document with a
smaller identifier, one comparison of extents settles all its windows; where documents share a seed but not
the extent, the extents are compared window by window. Runs of covered windows merge to maximal repeats.

Extents and windows are compared by 64-bit hashes among those of one seed, itself a hash of 20 of their words: texts that
differ would have to agree in both. Seeds, extents and windows are aggregated before they are shuffled. The rows
of a key that very many share (a passage of a large part of all documents) meet its facts by a broadcast, of
which there is a bounded number, so such a passage is no hot task.

Defined results: a null text counts as empty; a document with fewer than ``span`` words keeps all of
them; a null identifier is larger than any other; rows that repeat an identifier are not compared with each
other; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from specres.llm.common import id_and_text, in_arrow, split_join, stage, utf8
from specres.llm.winnow import Hashed, merge_ranges, runs, sliding_min

SPAN = 50
GRAM = 20
LAST = (1 << 63) - 1
_REMEMBERED = 300_000


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) >= _REMEMBERED:
            self.clear()
        got = self[word] = xxhash.xxh3_64_intdigest(word)
        return got

    def array(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def ordered(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows with the key that the passes join on: the identifier's order and a hash of the text."""
    pair = id_and_text(docs, id_col, text_col)
    return pair.select("doc_id", F.coalesce("doc_id", F.lit(LAST)).alias("ord"), F.xxhash64("text").alias("tkey"), "text")


def _extents(span: int, gram: int):
    def make():
        hashes = WordHashes()

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            parts: list[tuple] = []
            for i, raw in enumerate(utf8(batch.column("text"))):
                words = raw.split()
                if len(words) < span:
                    continue
                h = Hashed(hashes.array(words))
                seeds = sliding_min(h.grams(gram), span - gram + 1)
                lo, hi = runs(seeds)
                parts.append((np.full(len(lo), i), seeds[lo], h.slices(lo, hi + span), lo, hi))
            if not parts:
                return None
            row, seed, extent, lo, hi = (np.concatenate(x) for x in zip(*parts, strict=True))
            at = pa.array(row)
            return pa.RecordBatch.from_arrays(
                [pa.array(seed.view(np.int64)), pa.array(extent.view(np.int64)), batch.column("ord").take(at), batch.column("tkey").take(at), pa.array(lo.astype(np.int32)), pa.array(hi.astype(np.int32))],
                names=["seed", "extent", "ord", "tkey", "lo", "hi"],
            )

        return one

    return make


def _windows(span: int):
    def make():
        hashes = WordHashes()

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            parts = []
            for i, (raw, need) in enumerate(zip(utf8(batch.column("text")), batch.column("need").to_pylist(), strict=True)):
                got = Hashed(hashes.array(raw.split())).grams(span)
                at = np.concatenate([np.arange(x["lo"], x["hi"] + 1) for x in need])
                seed = np.repeat([x["seed"] for x in need], [x["hi"] - x["lo"] + 1 for x in need])
                parts.append((np.full(len(at), i), seed, got[at], at))
            if not parts:
                return None
            row, seed, window, at = (np.concatenate(x) for x in zip(*parts, strict=True))
            rows = pa.array(row)
            return pa.RecordBatch.from_arrays([pa.array(seed), pa.array(window.view(np.int64)), batch.column("ord").take(rows), batch.column("tkey").take(rows), pa.array(at.astype(np.int32))], names=["seed", "window", "ord", "tkey", "lo"])

        return one

    return make


def covered_windows(keyed: DataFrame, span: int = SPAN, gram: int = GRAM) -> DataFrame:
    """``ord, tkey, lo, hi``: runs of windows that also start in a document with a smaller identifier."""
    extents = stage(in_arrow(keyed.select("ord", "tkey", "text"), _extents(span, gram), "seed long, extent long, ord long, tkey long, lo int, hi int"), "extents")
    facts = extents.groupBy("seed").agg(F.min("ord").alias("first"), F.max("ord").alias("last"), F.min("extent").alias("e0"), F.max("extent").alias("e1"), F.count("*").alias("members"))
    shared = stage(facts.where("first < last").select("seed", "first", (F.col("e0") != F.col("e1")).alias("mixed"), "members"), "shared-seeds")
    met = stage(split_join(extents, shared, ["seed"]).drop("members"), "met-seeds")
    alike = met.where("not mixed and ord > first").select("ord", "tkey", "lo", "hi")
    unlike = met.where("mixed").select("seed", "extent", "ord", "tkey", "lo", "hi")
    owner = stage(unlike.groupBy("seed", "extent").agg(F.min("ord").alias("owner"), F.count("*").alias("members")), "owners")
    owned = split_join(unlike, owner, ["seed", "extent"])
    copied = owned.where("ord > owner").select("ord", "tkey", "lo", "hi")
    need = owned.where("ord = owner").groupBy("ord", "tkey").agg(F.collect_list(F.struct("lo", "hi", "seed")).alias("need"))  # no more than the document has
    windows = stage(in_arrow(keyed.select("ord", "tkey", "text").join(need, ["ord", "tkey"]), _windows(span), "seed long, window long, ord long, tkey long, lo int"), "windows")
    least = windows.groupBy("seed", "window").agg(F.min("ord").alias("least"), F.max("ord").alias("most"), F.count("*").alias("members")).where("least < most").select("seed", "window", "least", "members")
    single = split_join(windows, stage(least, "least"), ["seed", "window"]).where("ord > least").select("ord", "tkey", "lo", F.col("lo").alias("hi"))
    return alike.unionByName(copied).unionByName(single)


def _kept(span: int):
    def one_task():
        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            counts, removed, digests = [], [], []
            for raw, covered in zip(utf8(batch.column("text")), batch.column("covered").to_pylist(), strict=True):
                words = raw.split()
                counts.append(len(words))
                gone = 0
                if covered:
                    low, high = merge_ranges(np.array([x["lo"] for x in covered]), np.array([x["hi"] for x in covered]) + span)
                    gone = int((high - low).sum())
                    for a, b in zip(low[::-1].tolist(), high[::-1].tolist(), strict=True):
                        del words[a:b]
                removed.append(gone)
                digests.append(hashlib.sha256(b" ".join(words)).hexdigest())
            return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(counts, pa.int64()), pa.array(removed, pa.int64()), pa.array(digests, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

        return one

    return one_task


def remove_passages(docs: DataFrame, span: int = SPAN, gram: int = GRAM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_words, n_removed, kept_sha256`` of every document."""
    keyed = ordered(docs, id_col, text_col)
    covered = covered_windows(keyed, span, gram).groupBy("ord", "tkey").agg(F.collect_list(F.struct("lo", "hi")).alias("covered"))
    return in_arrow(keyed.join(covered, ["ord", "tkey"], "left").select("doc_id", "text", "covered"), _kept(span), "doc_id long, n_words long, n_removed long, kept_sha256 string")
