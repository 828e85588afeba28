"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic documents are the positives, any other text is unlabelled. A document's features are its distinct
words and the beginnings that 1, 2 or 4 of these share, which join the inflected forms of a word. A logistic model over the
features that tell the two sides apart is trained in numpy on the class-prior-corrected risk
``prior * R+(positives) + max(0, R-(unlabelled) - prior * R-(positives))``: where the corrected negative
part falls below zero, the step goes against it, so that the model doesn't fit the positives that hide
in the unlabelled text.

The model is fitted on bounded samples (``max_positive``, ``max_unlabelled`` documents, those of the
smallest seeded hash); scoring covers every row. The features are counted and chosen in Spark: the driver gets those
of the sampled documents that are chosen, no others.

Defined results: a null text counts as empty and gets the score of a text without words; a null
identifier is not held out; repeated rows get equal scores; without labelled toxic rows every score is
the prior (0 without labels); an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from specres.llm.common import id_and_text, in_arrow, stage, utf8

THRESHOLD = 0.3
#: Features of a model, and how many standard errors their shares in the two samples have to differ by.
FEATURES, TELLING = 512, 3.5
#: Bytes that are no part of a word: ASCII white space, punctuation and digits.
_BLANKS = bytes(c for c in range(128) if not (65 <= c <= 90 or 97 <= c <= 122))
_TO_SPACE = bytes.maketrans(_BLANKS, b" " * len(_BLANKS))
#: Bytes of a word's beginnings, and how many words of a document have to share one.
BEGINNINGS, SHARED = (4, 5, 6), (1, 2, 4)
_REMEMBERED = 300_000


def words_of(raw: bytes) -> set[bytes]:
    return set(raw.lower().translate(_TO_SPACE).split())


def _beginnings(word: bytes) -> list[bytes]:
    return [word[:n] for n in BEGINNINGS if len(word) > n]


def _shared(beginning: bytes, words: int) -> int:
    """The feature that so many words of a document have this beginning; no word has a space."""
    return xxhash.xxh3_64_intdigest(b"%b %d" % (beginning, words))


def hashed(raw: bytes) -> np.ndarray:
    """Hashes of a text's features."""
    words = words_of(raw)
    found = [xxhash.xxh3_64_intdigest(w) for w in words]
    for beginning, n in Counter(b for w in words for b in _beginnings(w)).items():
        found += [_shared(beginning, level) for level in SHARED if level <= n]
    return np.unique(np.array(found, np.uint64))


@dataclass
class ToxicityModel:
    """Weights of feature hashes; a text's score is the logistic of their sum."""

    bias: float
    weights: dict[int, float] = field(default_factory=dict)

    def scorer(self):
        memo: dict[bytes, tuple[float, tuple[bytes, ...]]] = {}
        levels: dict[bytes, list[tuple[int, float]]] = {}

        def weighed(beginning: bytes) -> list[tuple[int, float]]:
            if beginning not in levels:
                levels[beginning] = [(n, w) for n in SHARED if (w := self.weights.get(_shared(beginning, n)))]
            return levels[beginning]

        def known(word: bytes) -> tuple[float, tuple[bytes, ...]]:
            """A word's weight, and those of its beginnings that have weights."""
            got = memo.get(word)
            if got is None:
                if len(memo) >= _REMEMBERED:
                    memo.clear()
                    levels.clear()
                got = memo[word] = self.weights.get(xxhash.xxh3_64_intdigest(word), 0.0), tuple(b for b in _beginnings(word) if weighed(b))
            return got

        def score(raw: bytes) -> float:
            terms, begun = [self.bias], Counter()
            for own, beginnings in map(known, words_of(raw)):
                if own:
                    terms.append(own)
                for b in beginnings:
                    begun[b] += 1
            terms += [w for b, n in begun.items() for level, w in weighed(b) if level <= n]
            z = math.fsum(terms)
            return 1 / (1 + math.exp(-max(-40.0, min(40.0, z))))

        return score


def _bounded(prior: float) -> float:
    return min(max(prior, 1e-4), 0.99)


def _sigmoid(s: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(s, -40, 40)))


def risk_gradients(p: np.ndarray, u: np.ndarray, w: np.ndarray, prior: float) -> tuple[np.ndarray, np.ndarray, float]:
    """Gradients of the risk's positive part and of its corrected negative part, and the value of the latter,
    for the rows ``p`` of positives and ``u`` of unlabelled documents."""
    at_p, at_u = p @ w, u @ w
    negative = np.logaddexp(0, at_u).mean() - prior * np.logaddexp(0, at_p).mean()
    of_positive = prior * (p.T @ (_sigmoid(at_p) - 1)) / len(p)
    of_negative = (u.T @ _sigmoid(at_u)) / len(u) - prior * (p.T @ _sigmoid(at_p)) / len(p)
    return of_positive, of_negative, float(negative)


def fit(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, features: int = FEATURES, steps: int = 400, rate: float = 0.05, decay: float = 1e-4) -> ToxicityModel:
    """The model of two lists of documents, each an array of distinct feature hashes."""
    prior = _bounded(prior)
    if not positive or not unlabelled:
        return ToxicityModel(math.log(prior / (1 - prior)) if positive or unlabelled else -40.0)
    n_p, n_u = len(positive), len(unlabelled)
    keys, where = np.unique(np.concatenate([*positive, *unlabelled]), return_inverse=True)
    rows = np.repeat(np.arange(n_p + n_u), [len(x) for x in (*positive, *unlabelled)])
    in_p = np.bincount(where[rows < n_p], minlength=len(keys)) / n_p
    in_u = np.bincount(where[rows >= n_p], minlength=len(keys)) / n_u
    mean = prior * in_p + (1 - prior) * in_u
    z = (in_p - in_u) / np.sqrt(mean * (1 - mean) * (1 / n_p + 1 / n_u) + 1e-9 + 1 / (n_p + n_u) ** 2)
    chosen = np.argsort(-np.abs(z), kind="stable")[:features]
    chosen = chosen[np.abs(z[chosen]) > TELLING]
    column = np.full(len(keys), -1)
    column[chosen] = np.arange(len(chosen))
    hit = column[where] >= 0
    x = np.zeros((n_p + n_u, len(chosen) + 1), np.float32)
    x[rows[hit], column[where[hit]]] = 1
    x[:, -1] = 1
    p, u = x[:n_p], x[n_p:]
    w = np.zeros(x.shape[1], np.float32)
    w[-1] = math.log(prior / (1 - prior))
    first = second = np.zeros_like(w)
    for step in range(1, steps + 1):
        of_positive, of_negative, negative = risk_gradients(p, u, w, prior)
        g = -of_negative if negative < 0 else of_positive + of_negative
        g = g + decay * np.append(w[:-1], 0)
        first, second = 0.9 * first + 0.1 * g, 0.999 * second + 0.001 * g * g
        w = w - rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    # the mean score of the unlabelled text is to be the class prior
    low, high, free = -40.0, 40.0, u[:, :-1] @ w[:-1]
    for _ in range(60):
        bias = (low + high) / 2
        low, high = (low, bias) if _sigmoid(free + bias).mean() > prior else (bias, high)
    return ToxicityModel(float(bias), {int(keys[c]): float(w[i]) for i, c in enumerate(chosen)})


def held_out(doc_id: str = "doc_id"):
    """The fold whose labels are never read: crc32 of the identifier's digits, mod 4, is 2."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def _counted():
    """Features of a batch, with the numbers of positive and of unlabelled documents that have them."""

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = [hashed(x) for x in utf8(batch.column("text"))]
        keys, where = np.unique(np.concatenate([np.empty(0, np.uint64), *found]), return_inverse=True)
        of_positive = np.repeat(batch.column("positive").to_numpy(zero_copy_only=False), [len(x) for x in found])
        counts = [np.bincount(where[side], minlength=len(keys)) for side in (of_positive, ~of_positive)]
        return pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), *[pa.array(n, pa.int64()) for n in counts]], names=["feature", "n_p", "n_u"])

    return one


def _held(chosen: list[int]):
    """Those of a document's features that are chosen."""

    def make():
        wanted = np.array(chosen, np.int64).view(np.uint64)

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [np.intersect1d(hashed(x), wanted, assume_unique=True).tobytes() for x in utf8(batch.column("text"))]
            return pa.RecordBatch.from_arrays([batch.column("positive"), pa.array(found, pa.binary())], names=["positive", "features"])

        return one

    return make


def _telling(sample: DataFrame, prior: float, features: int) -> list[int]:
    """The features whose shares in the two samples differ most, in standard errors."""
    size = {r["positive"]: r["count"] for r in sample.groupBy("positive").count().collect()}
    n_p, n_u = size.get(True, 0), size.get(False, 0)
    if not n_p or not n_u:
        return []
    counts = in_arrow(sample, _counted, "feature long, n_p long, n_u long").groupBy("feature").agg((F.sum("n_p") / n_p).alias("in_p"), (F.sum("n_u") / n_u).alias("in_u"))
    mean = F.lit(prior) * F.col("in_p") + F.lit(1 - prior) * F.col("in_u")
    z = (F.col("in_p") - F.col("in_u")) / F.sqrt(mean * (1 - mean) * (1 / n_p + 1 / n_u) + 1e-9 + 1 / (n_p + n_u) ** 2)
    told = counts.select("feature", F.abs(z).alias("z")).where(F.col("z") > TELLING)
    return [r["feature"] for r in told.orderBy(F.desc("z"), "feature").limit(features).collect()]


def train(docs: DataFrame, labels: DataFrame, max_positive: int = 2000, max_unlabelled: int = 6000, seed: int = 5) -> ToxicityModel:
    """The model of ``docs`` with ``labels(doc_id, toxic)``; labels of the held-out fold are not read."""
    spark = docs.sparkSession
    open_ = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where(~held_out() & F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    prior = open_.agg(F.avg("toxic")).first()[0] or 0.0
    order = F.xxhash64(F.lit(seed), "doc_id")
    positives = [r[0] for r in open_.where("toxic = 1").select("doc_id").distinct().orderBy(order, "doc_id").limit(max_positive).collect()]
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where(F.col("doc_id").isNotNull() & ~held_out())
    unlabelled = [r[0] for r in ids.orderBy(order, "doc_id").limit(max_unlabelled).collect()]
    wanted = spark.createDataFrame([(i, True) for i in positives] + [(i, False) for i in unlabelled], "doc_id long, positive boolean")
    picked = id_and_text(docs).join(F.broadcast(wanted), "doc_id").select("positive", "text")  # two bounded samples
    picked = stage(picked, "toxicity-sample")
    chosen = _telling(picked, _bounded(prior), FEATURES)
    sample = sorted((bool(r["positive"]), bytes(r["features"])) for r in in_arrow(picked, _held(chosen), "positive boolean, features binary").collect())
    lists = {side: [np.frombuffer(w, np.uint64) for s, w in sample if s is side] for side in (True, False)}
    return fit(lists[True], lists[False], prior)


def _scored(model: ToxicityModel, threshold: float):
    def make():
        score = model.scorer()

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            got = np.array([score(x) for x in utf8(batch.column("text"))])
            return pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(got, pa.float64()), pa.array((got >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

        return one

    return make


def score(docs: DataFrame, model: ToxicityModel, threshold: float = THRESHOLD) -> DataFrame:
    """``doc_id, held_out, score, predicted`` of every row. No shuffle."""
    pair = id_and_text(docs).select("doc_id", held_out().alias("held_out"), "text")
    return in_arrow(pair, _scored(model, threshold), "doc_id long, held_out boolean, score double, predicted int")


def _clean(model: ToxicityModel, threshold: float, text_at: int):
    def make():
        score = model.scorer()

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            return batch.filter(pa.array([score(x) < threshold for x in utf8(batch.column(text_at))], pa.bool_()))

        return one

    return make


def drop_toxic(docs: DataFrame, model: ToxicityModel, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs``, all columns as they are, whose score is below the threshold."""
    return in_arrow(docs, _clean(model, threshold, docs.columns.index("text")), docs.schema)
