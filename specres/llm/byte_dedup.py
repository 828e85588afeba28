"""Substring de-duplication over bytes with suffix arrays.

Only text that can repeat goes into a suffix array. Each window of ``span`` bytes is owned by its anchor, the
least hash of the grams inside it, so equal windows share their anchor; and each text is cut at places that its
content chooses into chunks. Then, in three passes over the text:

1. every document gives the hashes of its chunks (each with the bytes its last windows need), and every unit of
   documents its anchors with the chunk that they stand in, packed for the anchors' shards (a scan for each). A
   chunk that also stands in a smaller document settles all its windows at once. An anchor matters further only
   if it stands in chunks of different content.
2. unsettled windows of such anchors are cut out as fragments. Each shard joins its distinct fragments to one
   text, sorts its suffixes by induction, computes the permuted common prefixes, and gives the windows of each
   stretch of the array with common prefixes of ``span`` bytes to the smallest document among them.
3. covered windows are merged to maximal runs and cut from the documents.

An anchor that very many different chunks have (a passage in a large part of all documents) is hot. Its windows
don't go to a shard but are aggregated by a hash of their bytes, before and after a shuffle that Spark can split.

A unit that pass 2 meets in another composition than pass 1 (its input was split anew) has no reply to join
with; then all its windows count as unsettled, which costs time but changes no result. Chunks and anchors are
told apart by hashes of 64 and 38 + 40 bits, windows of hot anchors by 64 bits, windows in suffix arrays by their bytes.

Defined results: a null text counts as empty; texts shorter than ``span`` keep everything; a null identifier is
larger than any other; rows that repeat an identifier are not compared with each other; an empty table gives
no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from specres.llm.common import in_arrow, stage, utf8
from specres.llm.passages import LAST, ordered
from specres.llm.suffix_array import byte_tokens, common_prefixes, suffix_array
from specres.llm.winnow import Hashed, merge_ranges, mixed, runs, sliding_min

SPAN, GRAM = 50, 20
#: A chunk ends, on average, after so many bytes.
CHUNK = 256
#: Bytes of text in a unit, and of input for each shard of anchors.
UNIT_BYTES, SHARD_BYTES = 4 << 20, 2 << 20
_ANCHOR_BITS = 38
#: An anchor that so many different chunks have is hot; its windows don't go to one shard. So many fragments make
#: a text of about 7 MB, whose suffix array a task can hold.
HOT_ANCHOR = 100_000


def _units(batch: pa.RecordBatch) -> Iterator[tuple[int, pa.RecordBatch, list[bytes]]]:
    """A batch in units of documents: a hash of which documents they are, the rows and their bytes."""
    raw = utf8(batch.column("text"))
    at, size, first = 0, 0, 0
    for at, text in enumerate(raw):
        size += len(text) + 64
        if size >= UNIT_BYTES or at + 1 == len(raw):
            rows = batch.slice(first, at + 1 - first)
            ids = np.stack([rows.column("ord").to_numpy(), rows.column("tkey").to_numpy()])
            yield xxhash.xxh3_64_intdigest(ids.tobytes()) - (1 << 63), rows, raw[first : at + 1]
            first, size = at + 1, 0


class Cut:
    """One text of at least ``span`` bytes: its anchors' runs of windows, split where chunks end, and its chunks."""

    def __init__(self, raw: bytes, chunks_only: bool = False):
        text = np.frombuffer(raw, np.uint8)
        h = Hashed(byte_tokens(text))
        windows = len(text) - SPAN + 1
        ends = np.flatnonzero((h.grams(16)[: windows - 1] & np.uint64(CHUNK - 1)) == 0) + 1
        self.first = np.concatenate(([0], ends))  # first window of each chunk
        after = np.append(self.first[1:], windows)
        self.last = after - 1
        self.hash = h.slices(self.first, after + SPAN - 1)
        if chunks_only:
            return
        anchors = sliding_min(h.grams(GRAM), SPAN - GRAM + 1)
        starts, _ = runs(anchors)
        self.low = np.unique(np.concatenate((starts, self.first)))
        self.high = np.append(self.low[1:], windows) - 1
        self.anchor = mixed(anchors[self.low])  # least hashes crowd at 0; their mix deals evenly over the shards
        self.chunk = np.searchsorted(self.first, self.low, side="right") - 1


def _pack(keys: np.ndarray, parents: np.ndarray) -> bytes:
    """Sorted 32-bit keys as differences, and 40 bits of each one's chunk, in byte planes."""
    planes = [np.diff(keys, prepend=0).astype("<u4").view(np.uint8).reshape(-1, 4), parents.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5]]
    return zstandard.compress(np.concatenate(planes, axis=1).T.tobytes(), 1)


def _unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    planes = np.frombuffer(zstandard.decompress(blob), np.uint8).reshape(9, -1).T
    keys = np.cumsum(np.ascontiguousarray(planes[:, :4]).view("<u4").ravel().astype(np.int64))
    wide = np.zeros((len(planes), 8), np.uint8)
    wide[:, :5] = planes[:, 4:]
    return keys, wide.view("<u8").ravel()


def _short(anchors: np.ndarray) -> np.ndarray:
    return anchors >> np.uint64(64 - _ANCHOR_BITS)


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Every document's chunks: their hashes and their first and last windows."""
    for batch in batches:
        for unit, rows, raw in _units(batch):
            full = [i for i, x in enumerate(raw) if len(x) >= SPAN]
            if full:
                cuts = [Cut(raw[i], chunks_only=True) for i in full]
                keep, n = pa.array(full), len(full)
                lists = [pa.array([of(c) for c in cuts], pa.list_(kind)) for of, kind in ((lambda c: c.hash.view(np.int64), pa.int64()), (lambda c: c.first.astype(np.int32), pa.int32()), (lambda c: c.last.astype(np.int32), pa.int32()))]
                yield pa.RecordBatch.from_arrays([pa.array([unit] * n), rows.column("ord").take(keep), rows.column("tkey").take(keep), pa.array(full, pa.int32()), *lists], names=["unit", "ord", "tkey", "no", "hash", "lo", "hi"])


def _anchors(bits: int):
    """Every unit's anchors, packed for each shard."""
    low_bits = _ANCHOR_BITS - bits

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for unit, _, raw in _units(batch):
                cuts = [Cut(x) for x in raw if len(x) >= SPAN]
                if not cuts:
                    continue
                short = np.concatenate([_short(c.anchor) for c in cuts])
                parent = np.concatenate([c.hash[c.chunk] for c in cuts]) >> np.uint64(24)
                order = np.argsort(short, kind="stable")
                short, parent = short[order], parent[order]
                fresh = np.concatenate(([True], (short[1:] != short[:-1]) | (parent[1:] != parent[:-1])))
                short, parent = short[fresh], parent[fresh]
                shard = (short >> np.uint64(low_bits)).astype(np.int64)
                key = (short & np.uint64((1 << low_bits) - 1)).astype(np.int64)
                begin, end = runs(shard)
                blobs = [_pack(key[a : b + 1], parent[a : b + 1]) for a, b in zip(begin, end, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([unit] * len(begin)), pa.array(shard[begin].astype(np.int32)), pa.array(blobs, pa.binary())], names=["unit", "no", "blob"])

    return run


def _compare(hot_from: int):
    """One shard: for each unit a bit for each of its distinct anchors, set if chunks of different content have it, and
    another if so many have it that it is hot."""

    def compare(table: pa.Table) -> pa.Table:
        parts = [_unpack(x) for x in table.column("blob").to_pylist()]
        sizes = [len(k) for k, _ in parts]
        keys, parents = np.concatenate([k for k, _ in parts]), np.concatenate([p for _, p in parts])
        order = np.argsort(keys, kind="stable")
        k, p = keys[order], parents[order]
        begin, _ = runs(k)
        counts = np.diff(np.append(begin, len(k)))
        odd = np.concatenate(((k[1:] == k[:-1]) & (p[1:] != p[:-1]), [False]))
        of_group = np.logical_or.reduceat(odd, begin)
        flags = np.empty((2, len(k)), bool)
        flags[0, order], flags[1, order] = np.repeat(of_group, counts), np.repeat(of_group & (counts >= hot_from), counts)
        bits: list[list] = [[], []]
        some_hot, at = [], 0
        for n in sizes:
            first, _ = runs(keys[at : at + n])
            own = flags[:, at : at + n][:, first]
            for col, row in zip(bits, own, strict=True):
                col.append(np.packbits(row).tobytes())
            some_hot.append(bool(own[1].any()))
            at += n
        return pa.table({"unit": table.column("unit"), "no": table.column("no"), "bits": pa.array(bits[0], pa.binary()), "hot": pa.array(bits[1], pa.binary()), "some_hot": pa.array(some_hot, pa.bool_())})

    return compare


def _ipc(rows: pa.RecordBatch) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, rows.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
        out.write_batch(rows)
    return sink.getvalue().to_pybytes()


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for unit, rows, _ in _units(batch):
            yield pa.RecordBatch.from_arrays([pa.array([unit]), pa.array([_ipc(rows)], pa.binary())], names=["unit", "docs"])


def _fragments(bits: int, hot: bool):
    """What pass 2 cuts out of the units: fragments for the shards, or the windows of hot anchors."""
    low_bits = _ANCHOR_BITS - bits

    def unit(docs: bytes, replies: list | None, settled: list | None) -> pa.RecordBatch | None:
        rows = pa.ipc.open_stream(docs).read_all().combine_chunks()
        raw = utf8(rows.column("text").chunk(0))
        cuts = [Cut(x) if len(x) >= SPAN else None for x in raw]
        full = [i for i, c in enumerate(cuts) if c is not None]
        if not full:
            return None
        short = [_short(cuts[i].anchor) for i in full]
        every = np.unique(np.concatenate(short))
        wanted, heated = np.ones(len(every), bool), np.full(len(every), hot)
        if replies is not None:
            shard = (every >> np.uint64(low_bits)).astype(np.int64)
            by_shard = {x["no"]: x for x in replies}
            begin, end = runs(shard)
            for a, b in zip(begin, end, strict=True):
                for flags, name in ((wanted, "bits"), (heated, "hot")):
                    flags[a : b + 1] = np.unpackbits(np.frombuffer(by_shard[int(shard[a])][name], np.uint8))[: b + 1 - a]
        wanted &= heated == hot
        gone: dict[int, list[int]] = {}
        for x in settled or ():
            gone.setdefault(x["no"], []).append(x["chunk"])
        parts, text = [], []
        for i, own in zip(full, short, strict=True):
            c = cuts[i]
            open_ = np.ones(len(c.first), bool)
            open_[gone.get(i, [])] = False
            take = np.flatnonzero(wanted[np.searchsorted(every, own)] & open_[c.chunk])
            if len(take) and hot:
                at = np.concatenate([np.arange(a, b + 1) for a, b in zip(c.low[take], c.high[take], strict=True)])
                parts.append((Hashed(byte_tokens(np.frombuffer(raw[i], np.uint8))).grams(SPAN)[at], np.full(len(at), i), at))
            elif len(take):
                lo, size = c.low[take], c.high[take] - c.low[take] + SPAN
                at = np.repeat(lo - (np.cumsum(size) - size), size) + np.arange(size.sum())
                text.append(np.frombuffer(raw[i], np.uint8)[at])
                parts.append((own[take] >> np.uint64(low_bits), np.full(len(take), i), lo, size))
        if not parts:
            return None
        if hot:
            window, row, lo = (np.concatenate(x) for x in zip(*parts, strict=True))
            return pa.RecordBatch.from_arrays([pa.array(window.view(np.int64)), *[rows.column(c).chunk(0).take(pa.array(row)) for c in ("ord", "tkey")], pa.array(lo.astype(np.int32))], names=["window", "ord", "tkey", "lo"])
        shard, row, lo, size = (np.concatenate(x) for x in zip(*parts, strict=True))
        ends = np.concatenate(([0], np.cumsum(size))).astype(np.int32)
        cut_out = pa.BinaryArray.from_buffers(pa.binary(), len(lo), [None, pa.py_buffer(ends), pa.py_buffer(np.concatenate(text))])
        at = pa.array(row)
        every = pa.RecordBatch.from_arrays([*[rows.column(c).chunk(0).take(at) for c in ("ord", "tkey")], pa.array(lo.astype(np.int32)), cut_out], names=["ord", "tkey", "lo", "bytes"])
        order = np.argsort(shard, kind="stable")
        begin, end = runs(shard[order])
        packed = [_ipc(every.take(pa.array(order[a : b + 1]))) for a, b in zip(begin, end, strict=True)]
        return pa.RecordBatch.from_arrays([pa.array(shard[order][begin].astype(np.int32)), pa.array(packed, pa.binary())], names=["shard", "pack"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for docs, replies, settled in zip(*(batch.column(c) for c in ("docs", "replies", "settled")), strict=True):
                out = unit(docs.as_py(), replies.as_py(), settled.as_py())
                if out is not None:
                    yield out

    return run


def owned_elsewhere(fragments: list[bytes], owner: np.ndarray, span: int = SPAN) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows (fragment, first, last) of distinct fragments, whose smallest document is ``owner``, that also
    stand in a fragment of a smaller document."""
    sizes = np.array([len(x) for x in fragments])
    starts = np.cumsum(sizes) - sizes
    text = np.frombuffer(b"".join(fragments), np.uint8)
    sa = suffix_array(text, span)
    alike = common_prefixes(text, sa, span)[sa] >= span
    of = np.repeat(np.arange(len(fragments), dtype=np.int32), sizes)
    inside = np.arange(len(text)) - starts[of] <= sizes[of] - span
    here = np.where(inside[sa], owner[of[sa]], LAST)
    begin = np.flatnonzero(~alike)
    least = np.empty(len(text), np.int64)
    least[sa] = np.repeat(np.minimum.reduceat(here, begin), np.diff(np.append(begin, len(sa))))
    covered = inside & (least < owner[of])  # false at a fragment's end, so no run goes over it
    edge = np.diff(covered.astype(np.int8), prepend=0, append=0)
    first, last = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1
    return of[first], first - starts[of[first]], last - starts[of[first]]


def _contested(fragments: list[bytes]) -> np.ndarray:
    """Which fragments share their anchor with another content; of the others nothing is left to compare."""
    sizes = np.array([len(x) for x in fragments])
    grams = Hashed(byte_tokens(np.frombuffer(b"".join(fragments), np.uint8))).grams(GRAM)
    anchors = sliding_min(grams, SPAN - GRAM + 1)[np.cumsum(sizes) - sizes]
    _, which, counts = np.unique(anchors, return_inverse=True, return_counts=True)
    return np.flatnonzero(counts[which] > 1)


def _sorted_shard(packs: pa.Table) -> pa.Table:
    table = pa.concat_tables([pa.ipc.open_stream(x.as_py()).read_all() for x in packs.column("pack")])
    distinct = table.column("bytes").combine_chunks().dictionary_encode()
    if isinstance(distinct, pa.ChunkedArray):
        distinct = distinct.combine_chunks()
    which = distinct.indices.to_numpy()
    fragments = distinct.dictionary.to_pylist()
    ords, at = table.column("ord").to_numpy(), table.column("lo").to_numpy()
    owner = np.full(len(fragments), LAST, np.int64)
    np.minimum.at(owner, which, ords)
    lengths = np.array([len(x) for x in fragments])
    row = np.flatnonzero(ords > owner[which])  # all of the fragment also stands in its owner
    low, high = at[row], at[row] + lengths[which[row]] - SPAN
    open_ = _contested(fragments)
    if len(open_):
        of, first, last = owned_elsewhere([fragments[i] for i in open_], owner[open_])
        of = open_[of]
        # each run holds for every place at which the owner has the fragment
        own = np.flatnonzero(ords == owner[which])
        own = own[np.argsort(which[own], kind="stable")]
        begin, end = (np.searchsorted(which[own], of, side) for side in ("left", "right"))
        run = np.repeat(np.arange(len(of)), end - begin)
        place = own[np.arange(len(run)) - np.repeat(np.cumsum(end - begin) - (end - begin), end - begin) + begin[run]]
        row, low, high = np.concatenate((row, place)), np.concatenate((low, at[place] + first[run])), np.concatenate((high, at[place] + last[run]))
    keep = pa.array(row)
    return pa.table({"ord": table.column("ord").take(keep), "tkey": table.column("tkey").take(keep), "lo": pa.array(low.astype(np.int32)), "hi": pa.array(high.astype(np.int32))})


def _cut_out():
    def one(batch: pa.RecordBatch) -> pa.RecordBatch:
        sizes, removed, spans, digests = [], [], [], []
        for raw, covered in zip(utf8(batch.column("text")), batch.column("covered").to_pylist(), strict=True):
            gone, n, kept = 0, 0, raw
            if covered:
                low, high = merge_ranges(np.array([x["lo"] for x in covered]), np.array([x["hi"] for x in covered]) + SPAN)
                gone, n = int((high - low).sum()), len(low)
                kept = b"".join(raw[a:b] for a, b in zip([0, *high.tolist()], [*low.tolist(), len(raw)], strict=True))
            sizes.append(len(raw))
            removed.append(gone)
            spans.append(n)
            digests.append(hashlib.sha256(kept).hexdigest())
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), *[pa.array(c, pa.int64()) for c in (sizes, removed, spans)], pa.array(digests, pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return one


def covered_windows(keyed: DataFrame, hot_from: int = HOT_ANCHOR) -> DataFrame:
    """``ord, tkey, lo, hi``: runs of windows that also start in a document with a smaller identifier."""
    # as many shards as the optimizer's estimate of the input asks for
    size = int(keyed._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    bits = min(26, max(4, (size // SHARD_BYTES).bit_length()))
    rows = keyed.select("ord", "tkey", "text")
    first = stage(rows.mapInArrow(_chunks, "unit long, ord long, tkey long, no int, hash array<long>, lo array<int>, hi array<int>"), "chunks")
    chunks = first.select("unit", "ord", "tkey", "no", F.posexplode(F.arrays_zip("hash", "lo", "hi")).alias("chunk", "c"))
    chunks = chunks.select("unit", "ord", "tkey", "no", "chunk", "c.hash", "c.lo", "c.hi")
    least = chunks.groupBy("hash").agg(F.min("ord").alias("least"), F.max("ord").alias("most")).where("least < most").select("hash", "least")
    whole = stage(chunks.join(least, "hash").where("ord > least").select("unit", "ord", "tkey", "no", "chunk", "lo", "hi"), "settled")
    settled = whole.groupBy("unit").agg(F.collect_list(F.struct("no", "chunk")).alias("settled"))  # no more than the unit has
    replies = stage(rows.mapInArrow(_anchors(bits), "unit long, no int, blob binary").groupBy("no").applyInArrow(_compare(hot_from), "unit long, no int, bits binary, hot binary, some_hot boolean"), "replies")
    by_unit = replies.groupBy("unit").agg(F.collect_list(F.struct("no", "bits", "hot")).alias("replies"))  # one for each shard
    units = rows.mapInArrow(_packed, "unit long, docs binary")
    met = units.join(by_unit, "unit", "left").join(settled, "unit", "left").select("docs", "replies", "settled")
    fragments = met.mapInArrow(_fragments(bits, False), "shard int, pack binary")
    by_array = fragments.groupBy("shard").applyInArrow(_sorted_shard, "ord long, tkey long, lo int, hi int")
    if not replies.where("some_hot").isEmpty():
        # an anchor that very many chunks have would fill a shard: its windows are aggregated before they meet
        windows = stage(met.mapInArrow(_fragments(bits, True), "window long, ord long, tkey long, lo int"), "windows")
        first = windows.groupBy("window").agg(F.min("ord").alias("least"), F.max("ord").alias("most")).where("least < most").select("window", "least")
        by_array = by_array.unionByName(windows.join(first, "window").where("ord > least").select("ord", "tkey", "lo", F.col("lo").alias("hi")))
    return by_array.unionByName(whole.select("ord", "tkey", "lo", "hi"))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", hot_from: int = HOT_ANCHOR) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` of every document."""
    keyed = ordered(docs, id_col, text_col)
    covered = covered_windows(keyed, hot_from).groupBy("ord", "tkey").agg(F.collect_list(F.struct("lo", "hi")).alias("covered"))
    return in_arrow(keyed.join(covered, ["ord", "tkey"], "left").select("doc_id", "text", "covered"), _cut_out, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
