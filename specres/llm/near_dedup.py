"""MinHash near-duplicate detection: one-permutation hashing, optimal densification, banded buckets, stars.

A document's shingles are hashed once; the hash range is cut into bins and each bin keeps its least hash.
An empty bin borrows from the first occupied one in a random probe order of its own, so that the bins of
small sets stay as good as independent. Bands of bins are the bucket keys. Equal sets are one class and take
part once. Each bucket sends star-shaped candidate edges, from its hub to its members, never all pairs;
candidates are confirmed on the full sets, and confirmed links are merged to components by alternating
star contractions, all as shuffled joins and aggregates.

A star tests members against the hub only, so a bucket may stay open: it holds several components. Exact bounds rule
out most of its members: shingles that no other such member has are in no intersection, and what two have in common is known in
part from what each has in common with the hub. What a link needs beyond that has to be among the shingles that both have and the
hub has not, or, where none has to, among those that only one of member and hub has, so that both have one of them among their rarest.
Pairs of different components that such a one brings together are compared at once, exactly, where no more than ``FEW`` of its members are outside
the component that most are of; who shares one with more goes on. These are dealt into finer buckets, by tables of longer bands from hashings of their own (``FINER``), which
send stars in turn, from hubs chosen anew; what stays open there goes on to the next, finer tables. Members that
are unlike soon share no bucket any more, so that the number of pairs grows with the rows and not with
their square. Buckets of the finest tables that are still open send stars from four times as many hubs each time,
until nothing in them is left to compare, so that nothing is dropped there. A pair of similarity 0.8
shares no bucket of the first tables with a probability of 1e-7. Only pairs whose buckets stay open need the finer ones too, whose
tables a pair of similarity 0.8 misses with probabilities of 0.001 and 0.003, one of 0.85 with less than 1e-7.

Defined results: a null or blank text has no shingles, no links and is its own component; with fewer words
than a shingle has, the whole sequence is one shingle; a null identifier is larger than any other; rows with
one identifier, or with none, are rows of their own, told apart by a hash of their texts: of a component
the row with the least (identifier, hash) is kept, and rows that are equal in both share its result; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from specres.llm.common import in_arrow, split_join, stage, utf8
from specres.llm.passages import LAST, WordHashes, ordered
from specres.llm.winnow import Hashed, mixed

ROWS, BANDS = 5, 40
#: Rows and tables of the finer buckets that open ones are dealt into.
FINER = ((15, 192), (20, 512))
#: A shingle brings its members together in pairs if no more than this are outside the component that most of them are of.
FEW = 5
#: Tables that one hashing of a finer level gives.
_EACH = 8


def shingle_set(raw: bytes, size: int, hashes: WordHashes) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a text."""
    words = raw.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    h = Hashed(hashes.array(words))
    return np.unique(h.grams(size)) if len(words) >= size else h.slices(np.array([0]), np.array([len(words)]))


class Signer:
    """Bucket keys of a shingle set."""

    def __init__(self, rows: int = ROWS, bands: int = BANDS, seed: int = 11):
        self.rows, self.bands, self.bins = rows, bands, rows * bands
        rng = np.random.default_rng(seed)
        self.probes = rng.permuted(np.tile(np.arange(self.bins), (self.bins, 1)), axis=1)  # [empty bin, other bin] -> turn
        self.factors = rng.integers(1, 1 << 63, (bands, rows), np.uint64) * np.uint64(2) + np.uint64(1)
        self.salts = rng.integers(1, 1 << 63, bands, np.uint64)

    def keys(self, shingles: np.ndarray) -> np.ndarray:
        bins = ((shingles >> np.uint64(32)) * np.uint64(self.bins)) >> np.uint64(32)
        first = np.flatnonzero(np.concatenate(([True], bins[1:] != bins[:-1])))  # sorted: the first of a bin is its least
        full = bins[first].astype(np.int64)
        least = np.empty(self.bins, np.uint64)
        least[full] = shingles[first]
        empty = np.ones(self.bins, bool)
        empty[full] = False
        empty = np.flatnonzero(empty)
        if len(empty):
            least[empty] = least[full[self.probes[np.ix_(empty, full)].argmin(axis=1)]]
        return mixed((least.reshape(self.bands, self.rows) * self.factors).sum(axis=1, dtype=np.uint64) + self.salts)


def _signed(size: int, rows: int, bands: int):
    def make():
        signer, hashes = Signer(rows, bands), WordHashes()

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            counts, a, b, keys = [], [], [], []
            for raw in utf8(batch.column("text")):
                s = shingle_set(raw, size, hashes)
                counts.append(len(s))
                a.append(int(s.sum(dtype=np.uint64)) - (1 << 63))
                b.append(int(mixed(s ^ np.uint64(0xA5A5A5A5DEADBEEF)).sum(dtype=np.uint64)) - (1 << 63))
                keys.append(signer.keys(s).view(np.int64) if len(s) else None)
            return pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("ord"), batch.column("tkey"), pa.array(counts, pa.int64()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(keys, pa.list_(pa.int64()))],
                names=["doc_id", "ord", "tkey", "n_shingles", "set_a", "set_b", "keys"],
            )

        return one

    return make


def _sets(size: int):
    def make():
        hashes = WordHashes()

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([batch.column("node"), batch.column("n"), pa.array([shingle_set(x, size, hashes).tobytes() for x in utf8(batch.column("text"))], pa.binary())], names=["node", "n", "shingles"])

        return one

    return make


def _finer(rows: int, tables: int):
    """Bucket keys by longer bands, from hashings of their own."""

    def make():
        signers = [Signer(rows, _EACH, 1000 * rows + i) for i in range(tables // _EACH)]
        salts = np.random.default_rng(rows).integers(1, 1 << 63, len(signers), np.uint64)

        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            keys = []
            for raw in batch.column("shingles").to_pylist():
                s = np.frombuffer(raw, np.uint64)
                keys.append(np.concatenate([x.keys(np.sort(mixed(s ^ salt))) for x, salt in zip(signers, salts, strict=True)]).view(np.int64))
            return pa.RecordBatch.from_arrays([batch.column("node"), batch.column("n"), pa.array(keys, pa.list_(pa.int64()))], names=["node", "n", "keys"])

        return one

    return make


def _common():
    """Sizes of two sets and of what they have in common."""

    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        na, nb, common = [], [], []
        for x, y in zip(batch.column("sa").to_pylist(), batch.column("sb").to_pylist(), strict=True):
            both = np.concatenate((np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)))
            both.sort(kind="stable")
            na.append(len(x) // 8)
            nb.append(len(y) // 8)
            common.append(int((both[1:] == both[:-1]).sum()))
        return pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), *[pa.array(c, pa.int64()) for c in (na, nb, common)]], names=["a", "b", "na", "nb", "common"])

    return one


def _beside(either: bool):
    """How much of a member is its hub's, and the rest; with ``either`` also what it lacks of the hub."""

    def make():
        def one(batch: pa.RecordBatch) -> pa.RecordBatch:
            inside, extra = [], []
            for x, y in zip(batch.column("sa").to_pylist(), batch.column("sb").to_pylist(), strict=True):
                hub, own = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                beside = np.setdiff1d(own, hub, assume_unique=True)
                inside.append(len(own) - len(beside))
                extra.append((np.setxor1d(own, hub, assume_unique=True) if either else beside).view(np.int64))
            lacks = np.array([len(x) // 8 for x in batch.column("sa").to_pylist()], np.int64) - np.array(inside, np.int64)
            return pa.RecordBatch.from_arrays(
                [*[batch.column(c) for c in ("hub", "node", "n")], pa.array(inside, pa.int64()), pa.array(lacks), pa.array(extra, pa.list_(pa.int64()))],
                names=["hub", "node", "n", "inside", "lacks", "extra"],
            )

        return one

    return make


def _opened():
    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        raw = batch.column("shingles").to_pylist()
        at = pa.array(np.repeat(np.arange(len(raw)), [len(x) // 8 for x in raw]))
        return pa.RecordBatch.from_arrays([batch.column("node").take(at), pa.array(np.frombuffer(b"".join(raw), np.int64))], names=["node", "shingle"])

    return one


def components(links: DataFrame, tag: str = "components") -> DataFrame:
    """``node, component`` of every node of ``links(a, b)``: the least node it is connected with.

    Alternating star contractions, each written to the shared folder; the number of rounds grows with
    the logarithm of the longest path.
    """
    edges = stage(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), tag)
    before = None
    while True:
        now = edges.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0))).first()
        if now == before or not now[0]:
            break
        before = now
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        hung = large.join(low, "a")
        small = hung.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b")))
        edges = stage(small.distinct(), tag)
    labels = edges.groupBy("a").agg(F.min("b").alias("component")).select(F.col("a").alias("node"), "component")
    return labels.unionByName(labels.select(F.col("component").alias("node"), "component").distinct())


def _merged(labels: DataFrame, links: DataFrame) -> DataFrame:
    """``labels`` (node, component) once the ends of ``links(a, b)`` are of one component."""
    if links.isEmpty():
        return labels
    a, b = (labels.select(F.col("node").alias(x), F.col("component").alias(f"c{x}")) for x in "ab")
    moved = components(links.join(a, "a").join(b, "b").select(F.col("ca").alias("a"), F.col("cb").alias("b")))
    return stage(labels.join(moved.select(F.col("node").alias("component"), F.col("component").alias("to")), "component", "left").select("node", F.coalesce("to", "component").alias("component")), "labels")


def _open(buckets: DataFrame, labels: DataFrame, least: int = 3) -> DataFrame:
    """Rows of the buckets, with components, that have ``least`` members (of two the star is all) and several components."""
    held = stage(buckets.join(labels, "node"), "held")
    state = held.groupBy("key").agg(F.count("*").alias("members"), F.min("component").alias("c0"), F.max("component").alias("c1")).where(f"members >= {least} and c0 < c1")
    return split_join(held, stage(state.select("key", "members"), "open-keys"), ["key"]).drop("members")


def _usable(members: DataFrame) -> DataFrame:
    """``node, usable``: how many shingles of a member (node, n, shingles) others have too; its own are in no intersection."""
    held = in_arrow(members.select("node", "shingles"), _opened, "node long, shingle long").groupBy("shingle").agg(F.min("node").alias("node"), F.max("node").alias("other"))
    lonely = held.where("node = other").groupBy("node").agg(F.count("*").alias("lonely"))
    return members.join(lonely, "node", "left").select("node", (F.col("n") - F.coalesce("lonely", F.lit(0))).alias("usable"))


def _hopeful(open_: DataFrame, labels: DataFrame, sets: DataFrame, tested: DataFrame, percent: int) -> DataFrame:
    """``hub, node, n``: the nodes of open buckets that can still have a link there, by exact bounds.

    The hub was compared with all others. Of two others the intersection is at most what either shares with the hub, plus
    the lesser of what they have beside it, without shingles that are theirs alone; whether that is enough depends on
    the sizes that the others have.
    """
    usable = _usable(sets.join(open_.select("node").distinct(), "node", "left_semi"))
    with_hub = tested.select("a", "b", "common")
    ends = F.least("node", "hub.node"), F.greatest("node", "hub.node")
    others = open_.where("node <> hub.node").join(usable, "node").where(100 * F.col("usable") >= percent * F.col("n")).select("key", F.col("hub.node").alias("hub"), "node", "n", "usable", ends[0].alias("a"), ends[1].alias("b"))
    inside = F.coalesce("common", "usable")  # not compared: its size is unlike the hub's, or it is linked with it
    beside = F.when(F.col("common").isNull(), F.col("usable")).otherwise(F.col("usable") - F.col("common"))
    known = stage(others.join(with_hub, ["a", "b"], "left").select("key", "hub", "node", "n", inside.alias("inside"), beside.alias("beside")), "bounds")
    # members of one size that share as much with the hub and have as much beside it are alike to the bound: of these profiles
    # a bucket has no more than its sizes allow, however many its members
    profile = ["key", "n", "inside", "beside"]
    profiles = stage(known.join(labels, "node").groupBy(*profile).agg(F.min("component").alias("c0"), F.max("component").alias("c1")), "profiles")
    x, y = profiles.alias("x"), profiles.alias("y")
    both = F.least(F.least("x.inside", "y.inside") + F.least("x.beside", "y.beside"), "x.n", "y.n")
    alone = (F.col("x.c0") == F.col("x.c1")) & (F.col("y.c0") == F.col("y.c1")) & (F.col("x.c0") == F.col("y.c0"))
    able = x.join(y, (F.col("x.key") == F.col("y.key")) & ~alone & (100 * both >= percent * (F.col("x.n") + F.col("y.n") - both)), "left_semi")
    return stage(known.join(able.select(*profile), profile, "left_semi").select("hub", "node", "n").distinct(), "hopeful")


def _apart(known: DataFrame, profile: list[str]) -> tuple[DataFrame, DataFrame, Column]:
    """The profiles of a hub's members twice, and whether two of them hold members of different components."""
    profiles = stage(known.groupBy(*profile).agg(F.min("component").alias("c0"), F.max("component").alias("c1")), "profiles")
    alone = (F.col("x.c0") == F.col("x.c1")) & (F.col("y.c0") == F.col("y.c1")) & (F.col("x.c0") == F.col("y.c0"))
    return profiles.alias("x"), profiles.alias("y"), (F.col("x.hub") == F.col("y.hub")) & ~alone


def _beside_hub(hopeful: DataFrame, labels: DataFrame, sets: DataFrame, either: bool) -> DataFrame:
    hub, own = (sets.select(F.col("node").alias(x), F.col("shingles").alias(y)) for x, y in (("hub", "sa"), ("node", "sb")))
    met = in_arrow(hopeful.join(own, "node").join(hub, "hub"), _beside(either), "hub long, node long, n long, inside long, lacks long, extra array<long>")
    return stage(met.join(labels, "node"), "beside")


def _brought(met: DataFrame, percent: int, either: bool) -> tuple[DataFrame, DataFrame]:
    """The pairs ``a, b`` of one hub's members that a rare shingle of ``extra`` brings together, and the ``hub, node`` that share a frequent one.

    Of what a link needs from ``extra`` both its ends have one among their rarest: all but as many, less one, as the member needs with the
    partner it needs fewest with. Who is of the component that most of a shingle's members are of meets only those that aren't; these are
    few, so that pairs grow with the members.
    """
    extra = stage(met.select("hub", "node", F.explode("extra").alias("shingle")), "extra")
    shared = stage(extra.groupBy("hub", "shingle").agg(F.count("*").alias("members")).where("members > 1"), "shared-extra")
    usable = stage(split_join(extra, shared, ["hub", "shingle"]), "usable-extra")
    held = usable.groupBy("hub", "node").agg(F.count("*").alias("held"))
    known = stage(met.drop("extra").join(held, ["hub", "node"]), "known")
    profile = ["hub", "n", "inside", "lacks", "held"]
    x, y, apart = _apart(known, profile)
    common = F.expr(f"({percent} * (x.n + y.n) + {99 + percent}) div {100 + percent}")
    beside = common - F.least("x.inside", "y.inside")
    needed, sort = (common + F.col("x.lacks") - F.col("y.inside"), beside <= 0) if either else (beside, beside > 0)
    able = apart & sort & (100 * F.least("x.n", "y.n") >= percent * F.greatest("x.n", "y.n")) & (needed <= F.least("x.held", "y.held"))
    needs = x.join(y, able).groupBy(*[F.col(f"x.{c}").alias(c) for c in profile]).agg(F.greatest(F.min(needed), F.lit(1)).alias("needs"))
    needs = stage(known.join(needs, profile).select("hub", "node", "component", "held", "needs"), "needs")
    rarest = Window.partitionBy("hub", "node").orderBy("members", "shingle")
    heads = usable.join(needs, ["hub", "node"]).withColumn("turn", F.row_number().over(rarest)).where("turn <= held - needs + 1")
    heads = stage(heads.select("hub", "shingle", "node", "component"), "heads")
    parts = heads.groupBy("hub", "shingle", "component").agg(F.count("*").alias("part"))
    several = parts.groupBy("hub", "shingle").agg(F.sum("part").alias("members"), F.max("part").alias("most"), F.max_by("component", F.struct("part", "component")).alias("main"))
    brought = stage(split_join(heads, stage(several.where("members > most"), "several"), ["hub", "shingle"]), "brought")
    few = F.col("members") - F.col("most") <= FEW
    x, y = brought.where(few & (F.col("component") != F.col("main"))).alias("x"), brought.where(few).alias("y")
    once = (F.col("y.component") == F.col("y.main")) | (F.col("x.node") < F.col("y.node"))
    pairs = x.join(y, (F.col("x.hub") == F.col("y.hub")) & (F.col("x.shingle") == F.col("y.shingle")) & (F.col("x.component") != F.col("y.component")) & once)
    return pairs.select(F.col("x.node").alias("a"), F.col("y.node").alias("b")), brought.where(~few).select("hub", "node").distinct()


def _by_rare(hopeful: DataFrame, labels: DataFrame, sets: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """The pairs ``a, b`` of one hub's members that a rare shingle beside the hub's brings together, and the ``hub, node, n, needless`` that can have others.

    A link of two members needs so many shingles in common; at most the lesser of what they share with the hub can be the hub's,
    the others have to be beside it. ``needless``: with some partner, none has to.
    """
    met = _beside_hub(hopeful, labels, sets, False)
    profile = ["hub", "n", "inside"]
    x, y, apart = _apart(met, profile)
    able = x.join(y, apart & (percent * (F.col("x.n") + F.col("y.n")) <= (100 + percent) * F.least("x.inside", "y.inside")), "left_semi")
    needless = met.join(able, profile, "left_semi").select("hub", "node", F.lit(True).alias("needless"))
    pairs, frequent = _brought(met, percent, False)
    others = needless.unionByName(frequent.withColumn("needless", F.lit(False)))
    return pairs, stage(others.join(met.select("hub", "node", "n"), ["hub", "node"]), "others")


def _by_unlike(needless: DataFrame, labels: DataFrame, sets: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """The pairs ``a, b`` of one hub's members whose links need nothing beside the hub's that a rare shingle brings together which only one of
    member and hub has, and the ``hub, node`` that can have others.

    The hub was compared with all, and its links are merged: of two members of different components one at least is no link of the
    hub, and what only it or only the hub has is then more than the two may differ by, so that the other has some of it too.
    """
    return _brought(_beside_hub(needless, labels, sets, True), percent, True)


def _popular_hubs(entries: DataFrame) -> DataFrame:
    """Buckets of two members or more; the hub is the member that meets most others in all its buckets: of copies most likely the original."""
    sizes = stage(entries.groupBy("key").agg(F.count("*").alias("members")).where("members > 1"), "sizes")
    # most entries are alone in their buckets and end here, so that they aren't read once more for what is hot: Spark splits a skewed join
    met = stage(entries.join(sizes, "key"), "met")
    popular = met.groupBy("node").agg(F.sum("members").alias("popularity"))
    hubs = met.join(popular, "node").groupBy("key").agg(F.max_by(F.struct("node", "n"), F.struct("popularity", "node")).alias("hub"), F.count("*").alias("members"))
    return stage(split_join(met.drop("members"), stage(hubs, "hubs"), ["key"]).drop("members"), "buckets")


def _random_hubs(entries: DataFrame) -> DataFrame:
    """Buckets of two members or more; each bucket draws its hub, so that a pair that shares several is tested in one."""
    hubs = entries.groupBy("key").agg(F.min(F.struct(F.xxhash64("key", "node"), "node", "n")).alias("drawn"), F.count("*").alias("members")).where("members > 1")
    hubs = stage(hubs.select("key", F.struct("drawn.node", "drawn.n").alias("hub"), "members"), "hubs")
    return stage(split_join(entries, hubs, ["key"]).drop("members"), "buckets")


def near_components(docs: DataFrame, shingle: int = 4, percent: int = 80, rows: int = ROWS, bands: int = BANDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` of every document."""
    found = _represented(docs, shingle, percent, rows, bands, id_col, text_col)
    return found.select("doc_id", "n_shingles", F.when(F.col("rep.ord") < LAST, F.col("rep.ord")).alias("component_id"), F.expr(_KEPT).alias("kept"))


#: Whether a row is the one that stands for its component.
_KEPT = "ord = rep.ord and tkey = rep.tkey"


def _represented(docs: DataFrame, shingle: int, percent: int, rows: int, bands: int, id_col: str, text_col: str, compared: list[DataFrame] | None = None) -> DataFrame:
    """``doc_id, ord, tkey, n_shingles, rep`` of every row: ``rep`` has ``ord`` and ``tkey`` of its component's least row.
    The pairs that were compared are added to ``compared``, a table for each turn."""
    keyed = ordered(docs, id_col, text_col)
    signed = stage(in_arrow(keyed, _signed(shingle, rows, bands), "doc_id long, ord long, tkey long, n_shingles long, set_a long, set_b long, keys array<long>"), "signed")
    # equal sets are one class, with a number of its own: identifiers can be missing or repeated
    least = F.min(F.struct("ord", "tkey")).alias("own")
    classes = signed.where("n_shingles > 0").groupBy("set_a", "set_b").agg(least, F.max("n_shingles").alias("n"), F.first("keys").alias("keys"))
    classes = stage(classes.withColumn("node", F.monotonically_increasing_id()), "classes")
    buckets = _popular_hubs(classes.select("node", "n", F.explode("keys").alias("key")))
    nodes = classes.join(buckets.select("node").distinct(), "node", "left_semi").select("node", "n", F.col("own.ord").alias("ord"), F.col("own.tkey").alias("tkey"))
    texts = keyed.groupBy("ord", "tkey").agg(F.first("text").alias("text"))  # a row for each, however often it is repeated
    sets = stage(in_arrow(texts.join(nodes, ["ord", "tkey"]).select("node", "n", "text"), _sets(shingle), "node long, n long, shingles binary"), "sets")
    labels = sets.select("node", F.col("node").alias("component"))
    tested = [] if compared is None else compared

    def like_sized(n: str, m: str) -> Column:
        return (100 * F.least(n, m) >= percent * F.greatest(n, m)) if percent else F.lit(True)

    def linked_by(pairs: DataFrame) -> DataFrame:
        """The pairs ``a, b`` that are links, each tested once."""
        pairs = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        with_a = pairs.join(sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa")), "a")
        with_b = with_a.join(sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb")), "b")
        found = stage(in_arrow(with_b, _common, "a long, b long, na long, nb long, common long"), "stars")
        tested.append(found)
        return found.where(f"100 * common >= {percent} * (na + nb - common)").select("a", "b")

    labels = _merged(labels, linked_by(buckets.where("node <> hub.node").where(like_sized("n", "hub.n")).select(F.col("hub.node").alias("a"), F.col("node").alias("b"))))
    for finer in FINER:
        open_ = _open(buckets, labels)
        if open_.isEmpty():
            break
        around = _hopeful(open_, labels, sets, functools.reduce(DataFrame.unionByName, tested), percent)
        if not around.isEmpty():
            pairs, others = _by_rare(around, labels, sets, percent)
            labels = _merged(labels, linked_by(pairs))
            around = others.where("not needless").select("node")
            needless = others.where("needless").select("hub", "node", "n")
            if not needless.isEmpty():
                pairs, others = _by_unlike(needless, labels, sets, percent)
                labels = _merged(labels, linked_by(pairs))
                around = around.unionByName(others.select("node"))
        if around.isEmpty():
            break
        around = sets.join(around.select("node").distinct(), "node", "left_semi")
        keyed_again = in_arrow(around, _finer(*finer), "node long, n long, keys array<long>")
        buckets = _random_hubs(stage(keyed_again.select("node", "n", F.explode("keys").alias("key")), "finer"))
        of_hub = labels.select(F.col("node").alias("hub_node"), F.col("component").alias("hub_component"))
        stars = buckets.where("node <> hub.node").where(like_sized("n", "hub.n")).select("node", F.col("hub.node").alias("hub_node")).distinct()
        apart = stars.join(labels, "node").join(of_hub, "hub_node").where("component <> hub_component")
        labels = _merged(labels, linked_by(apart.select(F.col("hub_node").alias("a"), F.col("node").alias("b"))))
    else:
        # what shares a bucket of the finest tables is much alike, so these are small: stars from 3, 12, 48, ... more hubs
        turn = Window.partitionBy("key").orderBy(F.xxhash64("key", "node"), "node")
        held = stage(_open(buckets, labels).select("key", "node", "n", (F.row_number().over(turn) - 1).alias("turn")), "last")
        last, first, now = held.agg(F.max("turn")).first()[0] or 0, 1, None
        while first <= last:
            now = now or stage(_open(held, labels), "last-open")
            x, y = now.alias("x"), now.alias("y")
            hubs = y.where(F.col("y.turn").between(first, 4 * first - 1))
            met = (F.col("x.key") == F.col("y.key")) & (F.col("x.turn") > F.col("y.turn")) & (F.col("x.component") != F.col("y.component")) & like_sized("x.n", "y.n")
            links = linked_by(x.join(hubs, met).select(F.col("x.node").alias("a"), F.col("y.node").alias("b")))
            merged = _merged(labels, links)
            if merged is not labels:
                labels, now = merged, None
            first *= 4
    linked = classes.select("node", "own").join(labels, "node")
    reps = linked.groupBy("component").agg(F.min("own").alias("rep"))
    reps = stage(linked.join(reps, "component").select("node", "rep"), "reps")
    named = classes.select("set_a", "set_b", "node", "own").join(reps, "node", "left").select("set_a", "set_b", F.coalesce("rep", "own").alias("rep"))
    found = signed.drop("keys").where("n_shingles > 0").join(named, ["set_a", "set_b"]).select("doc_id", "ord", "tkey", "n_shingles", "rep")
    alone = signed.where("n_shingles = 0").select("doc_id", "ord", "tkey", "n_shingles", F.struct("ord", "tkey").alias("rep"))
    return found.unionByName(alone)


def drop_near_copies(docs: DataFrame, shingle: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs`` that stand for their group: of each component the least identifier's."""
    kept = _represented(docs, shingle, percent, ROWS, BANDS, "doc_id", "text").where(_KEPT).select("ord", "tkey").distinct()
    tkey = F.xxhash64(F.coalesce(docs["text"].cast("string"), F.lit("")))
    keyed = docs.select(F.struct(*docs.columns).alias("record"), F.coalesce(docs["doc_id"].cast("long"), F.lit(LAST)).alias("ord"), tkey.alias("tkey"))
    return keyed.join(kept, ["ord", "tkey"], "left_semi").select(*[F.col("record").getField(c).alias(c) for c in docs.columns])
