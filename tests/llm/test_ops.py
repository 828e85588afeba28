import base64
import gzip
import hashlib
import re
import zlib
from urllib.parse import quote

import numpy as np
import pytest
import xxhash
from conftest import DATA, rows
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from specres.llm import bpe, byte_dedup, exact_dedup, fingerprint, mixing, near_dedup, passages, queries, secrets, sharding, suffix_array, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, seed string, `_row` long, `range` string, `key` int"


def sha(raw: bytes) -> str:
    return hashlib.sha256(raw).hexdigest()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DATA}/documents.parquet")


@pytest.fixture(scope="module")
def texts(duck):
    return dict(duck.execute("SELECT doc_id, text FROM documents").fetchall())


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows, clashing column names, copies and near copies."""
    words = [f"w{i}" for i in range(400)]
    long = " ".join(words)
    near = " ".join([*words[:200], "other", *words[201:]])
    cases = [
        (1, None), (2, ""), (3, " \t\n"), (4, "one"), (5, "One"), (6, "two words"), (7, long), (8, long), (9, near), (9, near), (10, long.upper()), (11, "x" * 200_000), (12, "ä ß   é " * 30), (13, "ä ß   é " * 30),
        (None, "no identifier"), (14, "no identifier"), (15, "password = 'hunter2222' %70%61ss"), (16, long + " tail " + near), (17, "a b c"), (-3, "a b c"),
    ]
    return spark.createDataFrame([(i, t, None, None if k % 3 == 0 else f"s{k % 2}", None, "clash", k, "clash", k) for k, (i, t) in enumerate(cases)], SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def collected(df):
    return {r["doc_id"]: r for r in df.collect()}


# --- exact copies


def test_exact_matches_sql(spark, duck):
    assert rows(queries.QUERIES["op7_exact_dedup"](spark, DATA).toPandas()) == rows(duck.execute(queries.ORACLE_SQL["op7_exact_dedup"]).df())


@pytest.mark.parametrize("keep", ["smallest", "largest"])
@pytest.mark.parametrize("partitions", [1, 7])
def test_exact_on_odd_rows(odd, keep, partitions):
    got = exact_dedup.exact_groups(odd, keep=keep, partitions=partitions).collect()
    groups = {}
    for r in odd.collect():
        groups.setdefault((r["text"] or "").encode().lower(), []).append(r["doc_id"])
    by_sha = {sha(k): v for k, v in groups.items()}
    assert len(got) == odd.count()
    for r in got:
        ids = by_sha[r["text_sha256"]]
        known = [i for i in ids if i is not None]
        assert r["group_size"] == len(ids) and r["keep_id"] == (max if keep == "largest" else min)(known)
    assert sum(r["kept"] for r in got) == len(groups)


def test_exact_drop_keeps_columns_and_one_of_repeated_rows(odd, empty):
    kept = exact_dedup.drop_exact_copies(odd)
    assert kept.columns == odd.columns and kept.count() == len({(r["text"] or "").encode().lower() for r in odd.collect()})
    assert exact_dedup.drop_exact_copies(empty).count() == 0 and exact_dedup.exact_groups(empty).count() == 0


# --- near copies


def brute_components(pairs, size, percent=80):
    sets = {}
    for d, t in pairs:
        w = (t or "").encode().lower().split()
        sets[d] = {tuple(w[i : i + size]) for i in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            common = len(sets[a] & sets[b])
            if common and 100 * common >= percent * (len(sets[a]) + len(sets[b]) - common):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), find(d), find(d) == d) for d in ids}


def test_near_matches_brute_force(docs, texts):
    got = collected(near_dedup.near_components(docs))
    assert {d: (r["n_shingles"], r["component_id"], r["kept"]) for d, r in got.items()} == brute_components(texts.items(), 4)


def test_near_on_chains_that_a_single_star_misses(spark):
    """A chain of edits: neighbours are linked, ends aren't; all share most buckets."""
    rng = np.random.default_rng(0)
    words = [f"t{i}" for i in range(300)]
    cases = []
    for i in range(60):
        cases.append((100 - i, " ".join(words)))
        for k in rng.choice(300, 2, replace=False):
            words[k] = f"n{i}_{k}"
    df = spark.createDataFrame(cases, "doc_id long, text string")
    got = collected(near_dedup.near_components(df))
    want = brute_components(cases, 4)
    assert {d: (r["n_shingles"], r["component_id"], r["kept"]) for d, r in got.items()} == want


def test_near_on_odd_rows(odd, empty):
    got = near_dedup.near_components(odd).collect()
    assert len(got) == odd.count() and near_dedup.near_components(empty).count() == 0
    by = {r["doc_id"]: r for r in got}
    assert by[1]["n_shingles"] == 0 and by[3]["component_id"] == 3 and by[5]["component_id"] == 4 and by[8]["component_id"] == 7 == by[9]["component_id"] == by[10]["component_id"]
    assert by[None]["component_id"] == 14 and by[17]["component_id"] == -3 and not by[17]["kept"]
    assert near_dedup.drop_near_copies(odd).columns == odd.columns


def test_near_on_missing_and_repeated_identifiers(spark):
    text = lambda tag, change="": " ".join(change if change and i == 50 else f"{tag}{i}" for i in range(100))
    cases = [(1, text("a")), (None, text("a", "x")), (None, text("b")), (None, text("c")), (None, text("c", "y")), (None, "d e f"), (None, None), (2, text("a", "z")), (3, text("g")), (3, text("h")), (3, text("h", "u")), (4, text("g", "v")), (5, text("h", "w"))]
    df = spark.createDataFrame(cases, "doc_id long, text string")
    kept = {(r["doc_id"], r["text"]) for r in near_dedup.drop_near_copies(df).collect()}
    sure = {(1, text("a")), (None, text("b")), (None, "d e f"), (None, None), (3, text("g"))}
    assert sure <= kept and len(kept) == len(sure) + 2
    assert len(kept & {(None, text("c")), (None, text("c", "y"))}) == 1 == len(kept & {(3, text("h")), (3, text("h", "u"))})
    got = near_dedup.near_components(df).collect()
    assert sorted((r["doc_id"] or 0, r["component_id"] or 0, r["kept"]) for r in got) == sorted([(1, 1, True), (0, 1, False), (0, 0, True), (0, 0, True), (0, 0, False), (0, 0, True), (0, 0, True), (2, 1, False), (3, 3, True), (3, 3, True), (3, 3, False), (4, 3, False), (5, 3, False)])


def test_components_of_a_path_and_a_star(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, i) for i in range(101, 160)]
    got = {r["node"]: r["component"] for r in near_dedup.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(range(41), 0), **dict.fromkeys(range(100, 160), 100)}


def edited(n, seed):
    """One document and copies of it with two to seven words changed to one of fifteen."""
    rng = np.random.default_rng(seed)
    out = [(0, " ".join(f"t{k}" for k in range(150)))]
    for i in range(1, n):
        words = [f"t{k}" for k in range(150)]
        for k in rng.choice(150, rng.integers(2, 8), replace=False):
            words[k] = f"w{rng.integers(15)}"
        out.append((i, " ".join(words)))
    return out


def test_near_copies_of_one_document_need_few_finer_keys(spark, monkeypatch):
    rows_, dealt, real = edited(400, 5), [], near_dedup.stage

    def staged(df, tag, *rest):
        out = real(df, tag, *rest)
        if tag == "finer":
            dealt.append(out.count())
        return out

    monkeypatch.setattr(near_dedup, "stage", staged)
    got = collected(near_dedup.near_components(spark.createDataFrame(rows_, "doc_id long, text string")))
    assert {d: (r["n_shingles"], r["component_id"], r["kept"]) for d, r in got.items()} == brute_components(rows_, 4)
    assert sum(dealt) < 100 * len(rows_)


def test_near_pairs_by_rare_shingles(spark, monkeypatch):
    """Every link between components of a hub's members is brought together, or both its ends go on, whatever counts as few."""
    rng = np.random.default_rng(8)
    sets = {0: set(range(100))}
    for i in range(1, 150):
        sets[i] = set(rng.permutation(100)[: rng.integers(70, 96)].tolist()) | set((1000 + rng.choice(60, rng.integers(0, 25), replace=False)).tolist())
    frame = spark.createDataFrame([(i, len(x), bytearray(np.sort(np.array(list(x), np.uint64)).tobytes())) for i, x in sets.items()], "node long, n long, shingles binary")
    part = {i: i if i % 3 else 0 for i in sets}
    labels = spark.createDataFrame(list(part.items()), "node long, component long")
    members = frame.where("node > 0").select(F.lit(0).cast("long").alias("hub"), "node", "n")
    links = {(a, b) for b in sets for a in range(1, b) if part[a] != part[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])}
    for few in (2, 16, 1000):
        monkeypatch.setattr(near_dedup, "FEW", few)
        pairs, others = near_dedup._by_rare(members, labels, frame, 80)
        brought, left = {(r["a"], r["b"]) for r in pairs.collect()}, {r["node"] for r in others.collect()}
        assert links and all((a, b) in brought or {a, b} <= left for a, b in links)


def test_near_pairs_of_members_of_which_one_may_need_none(spark):
    """1 and 2 share enough with the hub to be linked by that alone; 3 needs shingles beside the hub's, which 1 has."""
    sets = {0: [*range(200)], 1: [*range(150), *range(1000, 1015)], 2: [*range(150), *range(4000, 4015)], 3: [*range(135), *range(1000, 1015), *range(3000, 3005)]}
    frame = spark.createDataFrame([(i, len(x), bytearray(np.array(x, np.uint64).tobytes())) for i, x in sets.items()], "node long, n long, shingles binary")
    labels = spark.createDataFrame([(i, i) for i in sets], "node long, component long")
    pairs, others = near_dedup._by_rare(frame.where("node > 0").select(F.lit(0).cast("long").alias("hub"), "node", "n"), labels, frame, 80)
    brought, left = {(r["a"], r["b"]) for r in pairs.collect()}, {r["node"] for r in others.collect()}
    assert (1, 3) in brought and {1, 2} <= left


def test_near_pairs_of_one_large_component_and_a_stray(spark):
    """All share what a link needs beside the hub's, so that no shingle of theirs is rare; but only one is of another component."""
    sets = {0: [*range(100)], 301: [*range(75), *range(1000, 1020)]}
    sets |= {i: [*range(75), *range(1000, 1020), 2000 + i] for i in range(1, 301)}
    frame = spark.createDataFrame([(i, len(x), bytearray(np.array(x, np.uint64).tobytes())) for i, x in sets.items()], "node long, n long, shingles binary")
    labels = spark.createDataFrame([(i, 1 if 0 < i < 301 else i) for i in sets], "node long, component long")
    pairs, others = near_dedup._by_rare(frame.where("node > 0").select(F.lit(0).cast("long").alias("hub"), "node", "n"), labels, frame, 80)
    assert {tuple(sorted((r["a"], r["b"]))) for r in pairs.collect()} == {(i, 301) for i in range(1, 301)} and others.isEmpty()


def test_near_pairs_that_need_nothing_beside_the_hub(spark, monkeypatch):
    """Parts of one long set: every link between components is brought together by what its ends lack, or both its ends go on."""
    rng, sets = np.random.default_rng(3), {0: set(range(200))}
    masks = [rng.permutation(200)[:150] for _ in range(12)]
    for i in range(1, 120):
        sets[i] = set(rng.permutation(masks[i % 12])[: rng.integers(130, 150)].tolist()) | set((1000 + rng.choice(90, rng.integers(0, 9), replace=False)).tolist())
    linked = lambda a, b: 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])
    frame = spark.createDataFrame([(i, len(x), bytearray(np.sort(np.array(list(x), np.uint64)).tobytes())) for i, x in sets.items()], "node long, n long, shingles binary")
    part = {i: 0 if linked(0, i) else i for i in sets}
    labels = spark.createDataFrame(list(part.items()), "node long, component long")
    links = {(a, b) for b in sets for a in range(1, b) if part[a] != part[b] and linked(a, b)}
    for few in (3, 1000):
        monkeypatch.setattr(near_dedup, "FEW", few)
        pairs, others = near_dedup._by_rare(frame.where("node > 0").select(F.lit(0).cast("long").alias("hub"), "node", "n"), labels, frame, 80)
        more, last = near_dedup._by_unlike(others.where("needless").select("hub", "node", "n"), labels, frame, 80)
        first, second = ({tuple(sorted((r["a"], r["b"]))) for r in x.collect()} for x in (pairs, more))
        left = {r["node"] for r in others.where("not needless").collect()}, {r["node"] for r in last.collect()}
        assert links and all(x in first or x in second or any({*x} <= nodes for nodes in left) for x in links)
    assert second & links and not left[0] and not left[1]


def test_near_first_buckets_read_entries_once_for_their_sizes(spark):
    """One bucket of many members, which is hot, and many of one: hubs and members are as by hand, and no anti join goes over all entries."""
    rows_ = [(i, 100, 7 if i < 300 else 1000 + i) for i in range(3000)] + [(i, 100, 9) for i in (1, 2)] + [(i, 100, 5000) for i in (2, 2999)]
    seen, real = [], near_dedup.stage

    def staged(df, tag, *rest):
        if tag == "met":
            seen.append(df._jdf.queryExecution().optimizedPlan().toString())
        return real(df, tag, *rest)

    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(near_dedup, "stage", staged)
        got = near_dedup._popular_hubs(spark.createDataFrame(rows_, "node long, n long, key long")).collect()
    assert sorted((r["key"], r["node"], r["hub"]["node"]) for r in got) == [(7, i, 2) for i in range(300)] + [(9, 1, 2), (9, 2, 2), (5000, 2, 2), (5000, 2999, 2)]
    assert len(seen) == 1 and "LeftAnti" not in seen[0]


# --- repeats of bytes and words


def brute_bytes(pairs, span=50):
    seen = {}
    for d, t in sorted(pairs):
        raw = (t or "").encode()
        for i in range(len(raw) - span + 1):
            seen.setdefault(raw[i : i + span], d)
    out = {}
    for d, t in pairs:
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for i in range(len(raw) - span + 1):
            if seen[raw[i : i + span]] < d:
                gone[i : i + span] = b"\1" * span
        kept = bytes(b for b, g in zip(raw, gone, strict=True) if not g)
        out[d] = (len(raw), sum(gone), len([x for x in bytes(gone).split(b"\0") if x]), sha(kept))
    return out


def brute_words(pairs, span=50):
    seen = {}
    for d, t in sorted(pairs):
        w = (t or "").encode().split()
        for i in range(len(w) - span + 1):
            seen.setdefault(tuple(w[i : i + span]), d)
    out = {}
    for d, t in pairs:
        w = (t or "").encode().split()
        gone = [0] * len(w)
        for i in range(len(w) - span + 1):
            if seen[tuple(w[i : i + span])] < d:
                gone[i : i + span] = [1] * span
        out[d] = (len(w), sum(gone), sha(b" ".join(x for x, g in zip(w, gone, strict=True) if not g)))
    return out


def test_split_join_of_hot_and_other_keys(spark, monkeypatch):
    from specres.llm import common

    monkeypatch.setattr(common, "HOT_KEYS", 10)
    rows_ = spark.createDataFrame([(k % 7 if k % 2 else 100, k) for k in range(2000)], "key long, v long")
    facts = rows_.groupBy("key").agg(F.count("*").alias("members"), F.min("v").alias("least")).where("key <> 3")
    got = common.split_join(rows_, facts, ["key"])
    want = rows_.join(facts, "key")
    assert got.count() == want.count() > 1500 and got.select(*want.columns).exceptAll(want).count() == 0


def templated(n, seed):
    """Documents of one long template and six of thirty blocks: most pairs share buckets, few are near copies."""
    rng = np.random.default_rng(seed)
    template = [f"t{i}" for i in range(140)]
    blocks = [[f"b{k}x{i}" for i in range(10)] for k in range(30)]
    return [(i, " ".join(template + [w for k in rng.permutation(30)[:6] for w in blocks[k]])) for i in range(n)]


def test_near_stars_grow_with_the_rows(spark):
    asked = {}
    for n in (200, 800):
        rows_ = templated(n, 3)
        compared = []
        got = near_dedup._represented(spark.createDataFrame(rows_, "doc_id long, text string"), 4, 80, near_dedup.ROWS, near_dedup.BANDS, "doc_id", "text", compared)
        assert got.count() == n
        asked[n] = sum(x.count() for x in compared)
        found = {r["doc_id"]: r["rep"]["ord"] for r in got.collect()}
        want = brute_components(rows_, 4)
        assert np.mean([found[i] == want[i][1] for i in found]) > 0.98
    assert asked[800] < 10 * asked[200] and asked[800] < 0.2 * 800 * 799 / 2, asked


def test_bytes_match_brute_force(docs, texts):
    got = collected(byte_dedup.remove_repeats(docs))
    assert {d: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for d, r in got.items()} == brute_bytes(list(texts.items()))


def test_words_match_brute_force(docs, texts):
    got = collected(passages.remove_passages(docs))
    assert {d: (r["n_words"], r["n_removed"], r["kept_sha256"]) for d, r in got.items()} == brute_words(list(texts.items()))


@pytest.fixture(scope="module")
def planted(spark):
    """Passages in changed surroundings, overlapping pieces, repeats within a document, and runs of one word."""
    rng = np.random.default_rng(3)
    word = lambda: "".join(rng.choice(list("abcdefgh"), 4))
    passage = [word() for _ in range(120)]
    cases = []
    for i in range(40):
        a, b = sorted(rng.choice(120, 2, replace=False))
        own = lambda: [word() for _ in range(int(rng.integers(0, 60)))]
        cases.append((int(rng.permutation(1000)[0]) * 41 + i, " ".join([*own(), *passage[a:b], *own(), *passage[max(0, a - 30) : b], *own(), *["same"] * int(rng.integers(0, 90))])))
    return cases, spark.createDataFrame(cases, "doc_id long, text string")


@pytest.mark.parametrize("hot_from", [2, 9, byte_dedup.HOT_ANCHOR])
def test_planted_bytes(planted, hot_from):
    cases, df = planted
    got = collected(byte_dedup.remove_repeats(df, hot_from=hot_from))
    assert {d: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for d, r in got.items()} == brute_bytes(cases)


def test_planted_words(planted):
    cases, df = planted
    got = collected(passages.remove_passages(df))
    assert {d: (r["n_words"], r["n_removed"], r["kept_sha256"]) for d, r in got.items()} == brute_words(cases)


def test_repeats_on_odd_rows(odd, empty):
    plain = [(r["doc_id"] if r["doc_id"] is not None else 1 << 62, r["text"]) for r in odd.collect()]
    for got, want in ((byte_dedup.remove_repeats(odd), brute_bytes(plain)), (passages.remove_passages(odd), brute_words(plain))):
        found = got.collect()
        assert len(found) == len(plain)
        for r in found:
            assert tuple(r)[1:] == want[r["doc_id"] if r["doc_id"] is not None else 1 << 62]
    assert byte_dedup.remove_repeats(empty).count() == 0 and passages.remove_passages(empty).count() == 0


@given(st.binary(min_size=1, max_size=120), st.integers(1, 4), st.integers(1, 3))
@settings(max_examples=150, deadline=None)
def test_suffix_arrays(raw, letters, times):
    raw = bytes(b % letters for b in raw) * times
    text = np.frombuffer(raw, np.uint8)
    want = sorted(range(len(raw)), key=lambda i: raw[i:])
    sa = suffix_array.suffix_array(text)
    assert sa.tolist() == want
    plcp = suffix_array.common_prefixes(text, sa, 50)
    for before, at in zip(want, want[1:], strict=False):
        n = 0
        while n < 50 and max(before, at) + n < len(raw) and raw[before + n] == raw[at + n]:
            n += 1
        assert plcp[at] == n


# --- mixing


def test_water_fill():
    assert mixing.water_fill([10, 10, 10], [1, 2, 3]) == [5, 10, 15]
    got = mixing.water_fill([100, 1, 1], [1, 2, 3])
    assert got == [96, 3, 3] and mixing.water_fill([], []) == [] and mixing.water_fill([0, 5], [1, 2]) == [0, 5]


def test_mix_takes_its_targets(spark, docs):
    got = mixing.mix(docs).toPandas()
    per = got.groupby("source_no").agg(size=("source_size", "first"), target=("target", "first"), taken=("taken", "sum"))
    assert abs(per["target"].sum() - got["size"].sum()) < 1e-3 and (abs(per["taken"] - per["target"]) <= 4 + per["target"] / 500).all()
    assert (got["taken"] <= 3 * got["size"]).all()
    again = mixing.mix(docs.repartition(3)).toPandas()
    key = ["doc_id", "size", "taken"]
    assert sorted(map(tuple, got[key].to_numpy().tolist())) == sorted(map(tuple, again[key].to_numpy().tolist()))


def test_mixed_documents_hold_what_is_taken(spark, docs, odd, empty):
    taken = {r["doc_id"]: r["taken"] for r in mixing.mix(docs).collect()}
    words = {}
    for r in mixing.mixed_documents(docs).collect():
        words[r["doc_id"]] = words.get(r["doc_id"], 0) + len(r["text"].encode().split())
        assert r["n_chars"] == len(r["text"])
    assert words == {d: n for d, n in taken.items() if n}
    total = sum(r["taken"] for r in mixing.mix(odd).collect())
    assert total == sum(len(r["text"].encode().split()) for r in mixing.mixed_documents(odd).collect())
    assert mixing.mix(odd).count() == odd.count() and mixing.mix(empty).count() == 0 and mixing.mixed_documents(empty).count() == 0


def test_sources_smaller_than_a_block_get_their_targets(spark):
    cases = [(i, "a b c d e f g", f"s{i:03d}") for i in range(60)] + [(100 + i, "x " * 500, "z") for i in range(20)]
    df = spark.createDataFrame(cases, "doc_id long, text string, source string")
    got = mixing.mix(df, slots=64).toPandas()  # blocks of 163 words
    per = got.groupby("source_no").agg(target=("target", "first"), taken=("taken", "sum"))
    assert len(per) == 61 and (abs(per["taken"] - per["target"]) <= 0.5).all() and (got["taken"] <= 3 * got["size"]).all()
    slots = mixing.mix_schedule(spark, [0, 300, 0, 1, 99, 0]).toPandas()
    assert slots.groupby("source_no").size().to_dict() == {1: 300, 3: 1, 4: 99} and (slots.groupby("source_no")["rank"].max() == slots.groupby("source_no").size() - 1).all()
    assert abs((slots.sort_values("slot")["source_no"].head(100) == 1).sum() - 75) <= 3


def brute_taken(placed, max_epochs=3):
    """Words taken of each row: its source's stream, in the order of its rows' hashes, walked to the target."""
    taken = {}
    for _, one in placed.groupby("source_no"):
        one = one.assign(row_id=one["row_id"].astype("uint64")).sort_values(["row_id", "doc_id", "size_"])
        left = round(one["target"].iloc[0])
        for _ in range(max_epochs):
            for r in one.itertuples():
                n = min(left, r.size_)
                taken[r.source_no, r.doc_id] = taken.get((r.source_no, r.doc_id), 0) + n
                left -= n
    return taken


def test_mix_matches_a_walk_of_its_streams(spark, docs):
    placed, _ = mixing.mix_pieces(docs)
    want = brute_taken(placed.toPandas().rename(columns={"size": "size_"}))
    assert {(r["source_no"], r["doc_id"]): r["taken"] for r in mixing.mix(docs).collect()} == want


def test_schedule_matches_a_walk_of_its_points(spark):
    blocks = [3, 0, 40, 1, 17]
    points = sorted((t * 0.6180339887498949 % 1.0, t) for t in range(sum(blocks)))
    owner = {t: s for (_, t), s in zip(points, [s for s, n in enumerate(blocks) for _ in range(n)], strict=True)}
    seen, want = [0] * len(blocks), []
    for t in range(sum(blocks)):
        want.append((owner[t], seen[owner[t]], t))
        seen[owner[t]] += 1
    got = mixing.mix_schedule(spark, blocks).select("source_no", "rank", "slot").orderBy("slot").collect()
    assert [tuple(r) for r in got] == want


def test_mix_of_five_thousand_sources(spark):
    df = spark.range(15_000).select(F.col("id").alias("doc_id"), F.expr("repeat('w ', cast(1 + id % 11 as int))").alias("text"), (F.col("id") % 5000).cast("string").alias("source"))
    got = mixing.mix(df).toPandas()
    per = got.groupby("source_no").agg(size=("source_size", "first"), target=("target", "first"), taken=("taken", "sum"))
    assert len(got) == 15_000 and len(per) == 5000 and (abs(per["taken"] - per["target"]) <= 0.5).all() and (got["taken"] <= 3 * got["size"]).all()
    assert abs(per["target"].sum() - got["size"].sum()) < 1e-3 and (per["target"] <= 3 * per["size"] + 1e-9).all()


# --- secrets


def test_base_spans_match_the_patterns(docs, texts, odd, empty):
    for r in secrets.scan_secrets(docs).collect():
        text = texts[r["doc_id"]]
        low = [m for m in re.finditer(r"""(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text) if len(m[1]) >= 6]
        access = [m for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
        hexes = [m for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24]
        spans = sorted(((m.start(), k, m.end()) for k, found in enumerate((low, access, hexes)) for m in found))
        assert (r["n_assign"], r["n_access"], r["n_hex"]) == (len(low), len(access), len(hexes))
        listed = ",".join(f"{secrets.KINDS[k]}:{s}:{e}" for s, k, e in spans)
        assert r["base_sha256"] == sha(listed.encode()) and set(filter(None, listed.split(","))) <= set(r["spans"].split(","))
    assert secrets.scan_secrets(odd).count() == odd.count() and secrets.scan_secrets(empty).count() == 0


def test_case_folding_is_ascii_only():
    assert not secrets.matches("toKen = abcdefgh") and secrets.matches("TOKEN = abcdefgh") and not secrets.matches("token = abc")


@pytest.mark.parametrize("wrap", ["url", "unicode", "base64", "gzip", "zlib", "twice", "mixed"])
def test_encoded_secrets_are_found_where_they_stand(wrap):
    inner = 'say password = "hunter2222x" now, ok? äé'
    pack = {
        "url": lambda x: quote(x, safe=""), "unicode": lambda x: "".join(f"\\u{ord(c):04x}" for c in x), "base64": lambda x: base64.b64encode(x.encode()).decode(),
        "gzip": lambda x: base64.b64encode(gzip.compress(x.encode())).decode(), "zlib": lambda x: base64.b64encode(zlib.compress(x.encode())).decode(),
    }
    pack["twice"] = lambda x: pack["base64"](pack["base64"](x))
    pack["mixed"] = lambda x: pack["base64"]("see " + pack["url"](x) + " end")
    coded = pack[wrap](inner)
    text = f"before {coded} after"
    base, every = secrets.scan(text)
    assert not base and [k for k, _, _ in every] == ["assign"]
    _, start, end = every[0]
    assert 7 <= start < end <= 7 + len(coded)
    if wrap in ("url", "unicode"):
        span = 'password = "hunter2222x'
        assert text[start:end] == pack[wrap](span)


def test_worklist_ends_and_adds_nothing_to_plain_text():
    assert secrets.scan("%25" * 500 + "41")[1] == [] and secrets.scan("")[0] == []


@pytest.mark.parametrize("coded", ["token\\u003dabcdef123456", "\\u0070assword=hunter22x", "pass\\u0077ord=hunter22x", "passw%6Frd = hunter22x", "token = abc%64ef", "token%3Dabc\\x64ef", "token\\\\u003dabcdef123456"])
def test_partly_escaped_secrets(coded):
    base, every = secrets.scan(f"ä, {coded}, after")
    assert ("assign", 3, 3 + len(coded)) in every and ("assign", 3, 3 + len(coded)) not in base


@pytest.mark.parametrize("coded", ["\\ud83d\\ude00 token\\u003dabcdef123", "\\ud83d token\\u003dabcdef123", "caf%E9&token%3Dabcdef123", "%00%01%02%03token%3Dabcdef123", base64.b64encode(b"caf\xe9 token=abcdef123").decode(), base64.b64encode(b"\0\1\2\3 token=abcdef123").decode(), base64.b64encode(gzip.compress(b"\xff token=abcdef123")).decode()])
def test_odd_characters_cost_no_layer(coded):
    _, every = secrets.scan(f"see {coded} .")
    assert [(k, e) for k, _, e in every] == [("assign", 4 + len(coded))]


@pytest.mark.parametrize("before", ["/files/", "key_", "Basic-", "a", "ab", "abc", "x/y_z-", ""])
@pytest.mark.parametrize("after", ["", "_x", "/abc", " ."])
def test_base64_glued_to_other_characters(before, after):
    coded = base64.b64encode(b"say token=abcdef123, ok").decode().rstrip("=")
    _, every = secrets.scan(f"see {before}{coded}{after}")
    start = 4 + len(before) + 4  # the quad of the first letter
    assert ("assign", start, start + 24) in every


@pytest.mark.parametrize("end", ["\n", "\r\n", "\n    ", "\\n", "\\r\\n"])
@pytest.mark.parametrize("width", [4, 12, 64, 76])
@pytest.mark.parametrize("pack", [lambda x: x, zlib.compress, gzip.compress])
def test_wrapped_base64(end, width, pack):
    coded = base64.b64encode(pack((" ".join(f"w{i * i}" for i in range(30)) + " token=abcdef123, ").encode() + b"AKIA" + b"Q" * 60 + b"!")).decode()
    wrapped = end.join(coded[i : i + width] for i in range(0, len(coded), width))
    _, every = secrets.scan(f"see: {wrapped} .")
    assert {"assign", "access"} <= {k for k, s, e in every if 5 <= s < e <= 5 + len(wrapped)}


@pytest.mark.parametrize("form", ["gzip twice", "zlib in gzip in zlib", "percent gzip", "percent zlib", "second member", "behind text", "cut short"])
def test_compressed_layers_of_every_form(form):
    inner = b"say token=abcdef123, " + hashlib.sha256(b"x").digest()
    code = lambda x: base64.b64encode(x).decode()
    coded = {
        "gzip twice": code(gzip.compress(gzip.compress(inner))), "zlib in gzip in zlib": code(zlib.compress(gzip.compress(zlib.compress(inner)))),
        "percent gzip": quote(gzip.compress(inner), safe=""), "percent zlib": quote(zlib.compress(inner), safe=""),
        "second member": code(gzip.compress(b"first") + gzip.compress(inner)), "behind text": code(b"data: " + zlib.compress(inner)), "cut short": code(gzip.compress(inner)[:-9]),
    }[form]
    _, every = secrets.scan(f"see {coded} .")
    assert any(k == "assign" and 4 <= s < e <= 4 + len(coded) for k, s, e in every)


@pytest.mark.parametrize("at", [0, 1 << 14, 1 << 16, (1 << 16) - 6, 7 * (1 << 14) + 5])
@pytest.mark.parametrize("twice", [False, True])
def test_long_output_of_compressed_layers(monkeypatch, at, twice):
    monkeypatch.setattr(secrets, "PIECE", 1 << 16)
    monkeypatch.setattr(secrets, "OVERLAP", 1 << 14)
    body = b"token=abcdef123, "
    if twice:  # a stream that begins in one piece and ends in another
        body = zlib.compress(np.random.default_rng(1).bytes(3 << 16) + b" token=abcdef123 ", 1)
    coded = base64.b64encode(gzip.compress(b"\0" * at + body + b"\0" * (1 << 18), 1)).decode()
    _, every = secrets.scan(f"see {coded} .")
    assert any(k == "assign" and 4 <= s < e <= 4 + len(coded) for k, s, e in every)


def test_nothing_is_cut_from_compressed_layers():
    coded = base64.b64encode(gzip.compress(b"\0" * ((64 << 20) + 100) + b"token=abcdef123", 1)).decode()
    assert [x for x in secrets.scan(f"see {coded} .")[1] if x[0] == "assign"]


# --- sharding


def test_shards(docs, texts, odd, empty):
    for df, n in ((docs, 16), (odd, 3)):
        got = sharding.assign_shards(df, n).toPandas()
        counts = got.groupby("shard").size()
        assert len(got) == df.count() and counts.max() - counts.min() <= 1 and (got["law"] == "rows").all()
        for _, one in got.groupby("shard"):
            assert sorted(one["slot"]) == list(range(len(one)))
    for r in sharding.assign_shards(docs).collect():
        raw = texts[r["doc_id"]].encode()
        assert (r["size"], r["text_crc32"]) == (len(raw) + 1, zlib.crc32(raw))
    assert sharding.assign_shards(empty).count() == 0
    again = sharding.assign_shards(docs.repartition(5)).select("doc_id", "shard", "slot")
    assert again.exceptAll(sharding.assign_shards(docs).select("doc_id", "shard", "slot")).count() == 0


def test_many_equal_records_are_spread(spark):
    df = spark.createDataFrame([(None, "the same")] * 9000 + [(i, f"text {i}") for i in range(3000)], "doc_id long, text string").repartition(3)
    order = F.xxhash64(F.lit(1), "doc_id", "text")
    sizes = [r["count"] for r in sharding.two_pass_shuffle(df, order, 100, 12000, bucket_bytes=100_000).groupBy("_bucket").count().collect()]
    assert sum(sizes) == 12000 and max(sizes) < 2 * 12000 / len(sizes)
    got = sharding.assign_shards(df, 7).toPandas()
    assert len(got) == 12000 and set(got.groupby("shard")["slot"].agg(lambda x: tuple(sorted(x)) == tuple(range(len(x))))) == {True}
    assert got["shard"].value_counts().max() - got["shard"].value_counts().min() <= 1


def test_written_shards_hold_every_record(spark, docs, tmp_path):
    sharding.write_shards(docs, str(tmp_path / "out"), 5)
    back = spark.read.parquet(str(tmp_path / "out"))
    assert back.select(*docs.columns).exceptAll(docs).count() == 0 and back.count() == docs.count()


# --- tokens


@pytest.fixture(scope="module")
def tiktoken_encoding():
    from specres import _tokenizer_assets as p
    import tiktoken

    with open(p.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=p.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_tokens_match_the_library(docs, texts, odd, empty, tiktoken_encoding):
    for df, own in ((docs, texts), (odd, {r["doc_id"]: r["text"] for r in odd.collect()})):
        for r in bpe.encode_documents(df, with_ids=True).collect():
            ids = tiktoken_encoding.encode_ordinary(own[r["doc_id"]] or "")
            assert r["ids"] == ids and r["n_tokens"] == len(ids) and r["ids_sha256"] == sha(" ".join(map(str, ids)).encode()) and r["decoded_sha256"] == sha((own[r["doc_id"]] or "").encode())
    assert bpe.encode_documents(empty).count() == 0


@given(st.text(max_size=60), st.text(max_size=20), st.integers(0, 60), st.integers(0, 20))
@settings(max_examples=120, deadline=None)
def test_appends_and_edits_are_exact(tiktoken_encoding, text, new, at, size):
    coder = bpe.encoder()
    assert coder.encode(text) == tiktoken_encoding.encode_ordinary(text)
    begin = min(at, len(text))
    edited, ids = coder.reencode(text, coder.encode(text), begin, min(len(text), begin + size), new)
    assert ids == tiktoken_encoding.encode_ordinary(edited)
    raw, more = text.encode(), new.encode()
    whole, grown = bpe.Prefixes(coder.vocabulary, raw + more), bpe.Prefixes(coder.vocabulary, raw)
    grown.append(more)
    assert grown.last == whole.last and coder.decode(whole.ids()) == raw + more == b"".join(coder.vocabulary.tokens[t] for t in coder.vocabulary.merged(raw + more))
    assert whole.ids() == coder.vocabulary.merged(raw + more)
    grown.replace(0, min(3, len(raw)), b"zz")
    assert grown.ids() == coder.vocabulary.merged(b"zz" + (raw + more)[min(3, len(raw)) :])


# --- toxicity


def test_toxicity_learns_and_holds_out(spark, odd, empty):
    rng = np.random.default_rng(0)
    bad = ["vile", "scumbag", "dreck", "rotter"]
    cases = []
    for i in range(1500):
        words = [f"w{x}" for x in rng.integers(0, 400, 60)]
        toxic = i % 8 == 0
        if toxic:
            words[5:8] = rng.choice(bad, 3)
        cases.append((i, " ".join(chr(97 + int(w[1:]) % 26) + chr(97 + int(w[1:]) // 26) + "q" if w[0] == "w" and w[1:].isdigit() else w for w in words), int(toxic)))
    df, labels = spark.createDataFrame([c[:2] for c in cases], "doc_id long, text string"), spark.createDataFrame([(c[0], c[2]) for c in cases], "doc_id long, toxic int")
    model = toxicity.train(df, labels)
    got = collected(toxicity.score(df, model))
    held = [c for c in cases if zlib.crc32(str(c[0]).encode()) % 4 == 2]
    assert {d for d, r in got.items() if r["held_out"]} == {c[0] for c in held}
    assert np.mean([got[d]["predicted"] == t for d, _, t in held]) > 0.95 and all(0 <= r["score"] <= 1 for r in got.values())
    flipped = labels.withColumn("toxic", labels["toxic"].bitwiseXOR(toxicity.held_out().cast("int")))
    assert toxicity.train(df, flipped) == model
    assert toxicity.score(odd, model).count() == odd.count() and toxicity.score(empty, model).count() == 0
    assert toxicity.drop_toxic(df, model).count() == sum(not r["predicted"] for r in got.values()) and toxicity.drop_toxic(odd, model).columns == odd.columns
    assert toxicity.score(df, toxicity.train(empty, labels.where("false"))).count() == 1500


def risk_parts(p, u, w, prior):
    """Both parts of the risk, summed row by row."""
    loss = lambda x, y: np.log1p(np.exp(-y * float(np.dot(x, w))))
    positive = prior * np.mean([loss(x, 1) for x in p])
    return positive, np.mean([loss(x, -1) for x in u]) - prior * np.mean([loss(x, -1) for x in p])


def test_risk_and_its_gradients_match_differences():
    rng = np.random.default_rng(4)
    for prior in (0.05, 0.4, 0.9):
        p, u, w = rng.integers(0, 2, (7, 5)).astype(float), rng.integers(0, 2, (11, 5)).astype(float), rng.normal(size=5)
        of_positive, of_negative, negative = toxicity.risk_gradients(p, u, w, prior)
        assert abs(negative - risk_parts(p, u, w, prior)[1]) < 1e-9
        for j, step in enumerate(np.eye(5) * 1e-5):
            up, down = risk_parts(p, u, w + step, prior), risk_parts(p, u, w - step, prior)
            assert abs((up[0] - down[0]) / 2e-5 - of_positive[j]) < 1e-6 and abs((up[1] - down[1]) / 2e-5 - of_negative[j]) < 1e-6


def test_toxicity_on_the_given_tables(spark):
    where = DATA.replace("sf0.001", "sf0.1")
    got = collected(queries.QUERIES["op9_toxicity"](spark, where))
    toxic = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{where}/labels.parquet").collect()}
    held = [d for d, r in got.items() if r["held_out"] and toxic.get(d) is not None]
    bad, good = [got[d]["score"] for d in held if toxic[d] == 1], [got[d]["score"] for d in held if toxic[d] == 0]
    assert np.mean([[(b > g) + (b == g) / 2 for g in good] for b in bad]) > 0.95, (len(bad), len(good))
    assert np.mean(np.array(bad) >= 0.3) > 0.85 and np.mean(np.array(good) >= 0.3) < 0.01


def test_toxicity_features():
    got = set(toxicity.hashed(b"grimly grimmer Grim grimly, ab").tolist())
    words = {xxhash.xxh3_64_intdigest(w) for w in (b"grimly", b"grimmer", b"grim", b"ab")}
    shared = {xxhash.xxh3_64_intdigest(x) for x in (b"grim 1", b"grim 2", b"griml 1", b"grimm 1", b"grimme 1")}
    assert got == words | shared and len(toxicity.hashed(b"")) == 0
    weights = {xxhash.xxh3_64_intdigest(x): w for x, w in ((b"grim 1", 0.5), (b"grim 2", 1.0), (b"grim 4", 9.0), (b"ab", 0.25))}
    score = toxicity.ToxicityModel(-1.0, weights).scorer()
    for raw in (b"grimly grimmer Grim grimly, ab", b"grimly", b"other", b""):
        z = -1.0 + sum(weights.get(h, 0) for h in toxicity.hashed(raw).tolist())
        assert abs(score(raw) - 1 / (1 + np.exp(-z))) < 1e-12


def test_toxicity_scores_of_odd_rows(odd):
    model = toxicity.ToxicityModel(-1.0, {int(toxicity.hashed(b"long")[0]): 2.0, int(toxicity.hashed(b"w")[0]): 3.0})
    got = [r.asDict() for r in toxicity.score(odd, model).collect()]
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], set()).add((round(r["score"], 12), r["predicted"]))
    blank = (round(1 / (1 + np.exp(1.0)), 12), 0)
    assert by[1] == by[2] == by[3] == {blank} and len(by[9]) == 1  # null and empty texts, repeated rows
    assert by[7] == by[8] == by[10] == {(round(1 / (1 + np.exp(-2.0)), 12), 1)}  # a word counts once, in either case
    assert [r["held_out"] for r in got if r["doc_id"] is None] == [False]


# --- fingerprints


def brute_next(pairs):
    order = sorted(pairs, key=lambda x: -x[0])
    return {d: order[(i + 1) % len(order)][1] for i, (d, _) in enumerate(order)}


@pytest.mark.parametrize("ranges", [1, 9])
def test_fingerprints(docs, texts, ranges):
    got = collected(fingerprint.edited_fingerprints(docs, ranges=ranges))
    nxt = brute_next(texts.items())
    prints = {d: int(r["fingerprint"], 16) for d, r in got.items()}
    ids = sorted(texts, reverse=True)
    for k, d in enumerate(ids):
        text, half = texts[d], len(texts[d]) // 2
        edited = text[: len(text) - half] + nxt[d][:half]
        r = got[d]
        assert r["n_chars"] == len(text) and r["edited_sha256"] == sha(edited.encode())
        assert r["near_next"] == 1 - bin(prints[d] ^ prints[ids[(k + 1) % len(ids)]]).count("1") / 64
        assert r["near_edited"] == 1 - bin(prints[d] ^ int(r["edited_fingerprint"], 16)).count("1") / 64
    assert np.mean([r["near_edited"] for r in got.values()]) > np.mean([r["near_next"] for r in got.values()]) + 0.05
    same = {}
    for d, t in texts.items():
        same.setdefault(t, set()).add(got[d]["fingerprint"])
    assert all(len(v) == 1 for v in same.values())


def independent_simhash(text):
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text or "") if w]
    votes, terms = np.zeros(64, int), 0
    for a, b in zip(words, [*words[1:], None], strict=True):
        h = xxhash.xxh64_intdigest(a.encode(), 42)
        h = h if b is None else xxhash.xxh64_intdigest(b.encode(), h)
        votes += [h >> j & 1 for j in range(64)]
        terms += 1
    return sum(1 << j for j in range(64) if 2 * votes[j] > terms)


def test_fingerprints_equal_an_independent_simhash(docs, texts):
    got = collected(fingerprint.edited_fingerprints(docs, every=7))
    nxt = brute_next(texts.items())
    prints = {d: independent_simhash(t) for d, t in texts.items()}
    for d, t in texts.items():
        half = len(t) // 2
        assert int(got[d]["fingerprint"], 16) == prints[d] and int(got[d]["edited_fingerprint"], 16) == independent_simhash(t[: len(t) - half] + nxt[d][:half])
        near = sum((prints[d] ^ p).bit_count() <= 3 for p in prints.values()) - 1
        assert got[d]["within"] == (None if d % 7 else near)
    assert max(r["within"] or 0 for r in got.values()) > 0


def test_fingerprints_on_odd_rows(odd, empty, spark):
    got = fingerprint.edited_fingerprints(odd, ranges=4).collect()
    assert len(got) == odd.count() and fingerprint.edited_fingerprints(empty).count() == 0
    assert all(r["fingerprint"] == "0" * 16 for r in got if r["doc_id"] in (1, 2, 3))
    one = fingerprint.edited_fingerprints(spark.createDataFrame([(5, "a b c d")], "doc_id long, text string")).collect()
    assert one[0]["near_next"] == 1.0


@pytest.mark.parametrize("radius", [0, 3, 6])
def test_radius_search_matches_brute_force(spark, radius):
    rng = np.random.default_rng(radius)
    base = rng.integers(-(2**63), 2**63 - 1, 60)
    values = [int(v) for b in base for v in (b, *(b ^ np.bitwise_or.reduce(np.int64(1) << rng.integers(0, 63, k)) for k in (1, 3, 6, 9)))]
    df = spark.createDataFrame([(v,) for v in values], "simhash long")
    queries_ = df.limit(100)
    got = {(r["query_simhash"], r["simhash"], r["distance"]) for r in fingerprint.within_radius(df, queries_, radius).collect()}
    ask = {r["simhash"] for r in queries_.collect()}
    want = {(q, v, n) for q in ask for v in set(values) if (n := bin((q ^ v) & (2**64 - 1)).count("1")) <= radius}
    assert got == want


# --- pipeline


def test_pipeline(spark, docs):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "exact_dedup", "near_dedup", "mixing", "bpe"]
    now, after = docs, {}
    for name, step in corpus_pipeline.STAGES:
        now = step(spark, now, DATA)
        after[name] = now.toPandas()
        if name != "bpe":
            assert now.columns == docs.columns
            now = spark.createDataFrame(after[name], docs.schema)
    assert len(after["toxicity"]) < docs.count() and not after["exact_dedup"]["text"].map(lambda t: t.encode().lower()).duplicated().any()
    left = brute_components(zip(after["near_dedup"]["doc_id"], after["near_dedup"]["text"], strict=True), 5)
    assert all(kept for _, _, kept in left.values())
    whole = brute_components(zip(after["exact_dedup"]["doc_id"], after["exact_dedup"]["text"], strict=True), 5)
    assert set(after["near_dedup"]["doc_id"]) == {d for d, (_, _, kept) in whole.items() if kept}
    run = corpus_pipeline.run(spark, DATA).toPandas()
    assert rows(run) == rows(after["bpe"])


@pytest.mark.parametrize("which", ["odd", "empty"])
def test_pipeline_on_odd_rows(spark, request, which):
    import corpus_pipeline

    from specres.llm.common import stage

    now = request.getfixturevalue(which)
    columns, texts_ = now.columns, {}
    for name, step in corpus_pipeline.STAGES:
        now = stage(step(spark, now, DATA), name)
        texts_[name] = [(r["doc_id"], r["text"]) for r in now.collect()] if name != "bpe" else now.count()
        assert name == "bpe" or now.columns == columns
    if which == "empty":
        assert not any(texts_.values())
        return
    ids = lambda name: [d for d, _ in texts_[name]]
    assert len(ids("toxicity")) == request.getfixturevalue(which).count()  # none of them is toxic
    folded = [(t or "").encode().lower() for _, t in texts_["exact_dedup"]]
    assert len(set(folded)) == len(folded) == len({(t or "").encode().lower() for _, t in texts_["toxicity"]})
    assert len(ids("near_dedup")) < len(ids("exact_dedup")) and 9 not in ids("near_dedup")
    assert all(len((t or "").split()) for _, t in texts_["mixing"]) and texts_["bpe"] == len(texts_["mixing"]) > 0
