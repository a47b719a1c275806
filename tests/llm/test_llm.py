"""The operators against brute force, exact round trips and held-out accuracy, and on odd tables."""

from __future__ import annotations

import hashlib
import itertools
import random
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from pathshape.llm import bpe, chat, components, decontaminate, langid, neighbours, ngram_join, registry, shingles, suffixes, warc, wavelet

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LIBRARY = Tokenizer.from_file(bpe.default_vocabulary())
ODD_TEXTS = [None, "", " ", "a", "a b", "Ünïcode 日本語 ½² 😀", "<|endoftext|>x<|endoftext|>", "'s's \t\n x", "word " * 3000, "x" * 5000, "a b", "a b"]


def odd(spark):
    """Nulls everywhere, empty and long texts, repeated rows, columns of clashing names."""
    rows = [(i, t, None if i % 2 else "en", None, 0, i, "q") for i, t in enumerate(ODD_TEXTS)] + [(None, "no id here at all, just words", None, None, None, 1, None), (3, "a", "en", None, 1, 2, "q"), (4, "a b", None, None, 0, 4, "q")]
    return spark.createDataFrame(rows, DOCS + ", row long, component string")


def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def docs(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] or "" for r in docs.select("doc_id", "text").collect()}


# 7 and 5: tokens


def test_ids_equal_the_librarys(spark, docs, texts):
    got = {r["doc_id"]: r for r in bpe.encode_decode(docs).collect()}
    for i, e in zip(texts, LIBRARY.encode_batch(list(texts.values()), add_special_tokens=False), strict=True):
        ids = np.array(e.ids, "<u4").tobytes()
        assert (got[i]["n_tokens"], got[i]["ids_sha256"], got[i]["decoded_sha256"]) == (len(e.ids), hashlib.sha256(ids).hexdigest(), hashlib.sha256(LIBRARY.decode(e.ids, skip_special_tokens=False).encode()).hexdigest())


@settings(max_examples=150, deadline=None)
@given(st.text(max_size=60))
def test_any_text_is_encoded_as_by_the_library(text):
    ids = bpe.encoder(bpe.default_vocabulary())([text])[0]
    assert np.frombuffer(ids, "<u4").tolist() == LIBRARY.encode(text, add_special_tokens=False).ids
    assert bpe.decoded(bpe.vocabulary(bpe.default_vocabulary()), ids) == text


@settings(max_examples=300, deadline=None)
@given(st.lists(st.text(alphabet="ab's'tre vlLdmé 1²_!\n\t \0\u00a0日", max_size=25), max_size=6))
def test_words_of_many_texts_are_those_of_the_pattern(texts):
    usual = [t for t in texts if not bpe.UNUSUAL.search(t)]
    points = np.frombuffer("\0".join(usual).encode("utf-32-le"), "<u4")
    kind = bpe.kinds()[0][points]
    cut = np.flatnonzero(bpe.word_starts(points, kind))
    joined = "\0".join(usual)
    got = [joined[a:b] for a, b in zip(cut, [*cut[1:], len(joined)], strict=False)]
    want = [w for k, t in enumerate(usual) for w in [*(["\0"] if k else []), *bpe.words(t)]]
    assert got == want
    encode = bpe.encoder(bpe.default_vocabulary())
    assert [np.frombuffer(x, "<u4").tolist() for x in encode(texts)] == [e.ids for e in LIBRARY.encode_batch(texts, add_special_tokens=False)]


def test_long_texts_and_full_tables(monkeypatch):
    r = random.Random(5)
    many = [" ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(1, 9))) for _ in range(n)) for n in (1, 40, 3000, 9000)] + ["x" * 20_000, "", "a\u3000b" * 300]
    monkeypatch.setattr(bpe, "STRETCH", 1000)
    monkeypatch.setattr(bpe, "LOOKED_UP", 500)
    encode = bpe.Encoder(bpe.default_vocabulary())
    encode.table = bpe.WordTable(700, 5000)
    for _ in range(2):
        assert [np.frombuffer(x, "<u4").tolist() for x in encode(many)] == [e.ids for e in LIBRARY.encode_batch(many, add_special_tokens=False)]
    assert all(len(p) > 1000 or k == len(bpe.stretches(many[3])) - 1 for k, p in enumerate(bpe.stretches(many[3]))) and "".join(bpe.stretches(many[3])) == many[3]
    table = bpe.WordTable(50, 100_000)
    keys = np.array([5, 5 + (1 << 20), 5 + (2 << 20), 6, 9], np.uint64)
    table.add(keys[:4], [b"\1\0\0\0", b"", b"\2\0\0\0\3\0\0\0", b"\4\0\0\0"])
    slots = table.find(keys)
    assert (slots[:4] >= 0).all() and slots[4] == -1 and table.size[slots[:4]].tolist() == [1, 0, 2, 1] and table.ids[table.at[slots[2]]] == 2


def test_pair_check_agrees_with_merging():
    v = bpe.vocabulary(bpe.default_vocabulary())
    r = random.Random(0)
    words = ["".join(r.choice("etaoinshrdlu ABÉé01") for _ in range(r.randint(1, 20))).encode() for _ in range(3000)]
    assert v.encoded(words) == [v.merged(w) for w in words]
    pairs = np.array([[r.randrange(50000), r.randrange(50000)] for _ in range(3000)])
    assert v.compatible(pairs[:, 0], pairs[:, 1]).tolist() == [v.merged(v.bytes_of[a] + v.bytes_of[b]) == [a, b] for a, b in pairs.tolist()]


def test_tokens_of_odd_tables(spark):
    got = bpe.encode_decode(odd(spark), keep="ids").collect()
    assert len(got) == len(ODD_TEXTS) + 3 and Counter(r["decoded"] for r in got)["a b"] == 4
    assert bpe.encode_decode(empty(spark)).count() == 0


def test_wavelet_matrix_answers():
    r = np.random.default_rng(0)
    for n, top in ((0, 1), (1, 1), (700, 3), (5000, 50000), (1537, 70000)):
        t = r.integers(0, top, n).astype(np.uint32)
        s = wavelet.Shard(wavelet.packed_shard(t, [None] * (n > 0), [n] * (n > 0)))
        assert (s.all() == t).all() and s.doc_ids == [None] * (n > 0)
        if n:
            at = r.integers(0, n, 40)
            assert (s.access(at) == t[at]).all()
            for token in (0, int(t[0]), 1 << 20):
                assert s.count(token) == (t == token).sum() and (s.places(token) == np.flatnonzero(t == token)).all()
                assert s.count(token, n // 3, n // 2) == (t[n // 3 : n // 2] == token).sum()
    with pytest.raises(ValueError):
        wavelet.Shard(b"0" * 40)


def test_shards_hold_all_ids_in_order(spark, docs, texts, tmp_path):
    manifest = wavelet.write_shards(docs, f"file://{tmp_path}/w", shard_tokens=20_000).persist()
    got = {r["doc_id"]: r for r in wavelet.read_shards(manifest).collect()}
    start, tokens = 0, []
    for i in sorted(texts):
        ids = np.array([*LIBRARY.encode(texts[i], add_special_tokens=False).ids, 0], "<u4")
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
        tokens.append(ids)
    whole = np.concatenate(tokens)
    token = int(np.bincount(whole).argsort()[-2])
    assert manifest.count() > 1 and sorted(r["place"] for r in wavelet.token_places(manifest, token).collect()) == np.flatnonzero(whole == token).tolist()


def test_shards_are_compressed():
    r = np.random.default_rng(2)
    t = np.minimum(r.geometric(0.01, 50_000), 40_000).astype(np.uint32)
    raw = wavelet.packed_shard(t, list(range(50)), [1000] * 50)
    s = wavelet.Shard(raw)
    assert len(raw) < 50_000 * 16 / 8 * 0.8 and (s.all() == t).all() and s.doc_ids == list(range(50)) and s.count(5) == (t == 5).sum()


def test_shards_of_odd_tables(spark, tmp_path):
    got = wavelet.wavelet_round_trip(odd(spark), uri=f"file://{tmp_path}/o").collect()
    assert len(got) == len(ODD_TEXTS) + 3 and min(r["n_tokens"] for r in got) == 1 and sorted(r["start"] for r in got)[0] == 0
    assert wavelet.wavelet_round_trip(empty(spark), uri=f"file://{tmp_path}/e").count() == 0


# 8: near duplicates


def words_of(text):
    lower = (text or "").translate({c: c + 32 for c in range(65, 91)})
    return re.findall("[^\x20\x09-\x0d]+", lower)


def set_of(text):
    w = words_of(text)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def brute_components(texts):
    sets = {i: set_of(t) for i, t in texts.items()}
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        if x and y and 100 * min(len(x), len(y)) >= 80 * max(len(x), len(y)) and 100 * len(x & y) >= 80 * len(x | y):
            p, q = root(a), root(b)
            parent[max(p, q)] = min(p, q)
    return {i: (len(sets[i]), root(i)) for i in sets}


def near_texts(seed=0, groups=6, size=60):
    """Groups of copies of one text with edits of every amount, so that links chain and leaders miss some."""
    r = random.Random(seed)
    vocab = [f"w{i}" for i in range(400)]
    common = " ".join(r.choice(vocab) for _ in range(40))
    out = {}
    for g in range(groups):
        base = [r.choice(vocab) for _ in range(r.choice([9, 60, 150]))]
        for _ in range(size):
            w = list(base)
            for _ in range(r.choice([0, 0, 1, 1, 2, 3, 5, 8])):
                w[r.randrange(len(w))] = f"e{r.randrange(10**6)}"
            out[len(out)] = " ".join(w) + (" " + common if g % 2 else "")
    return out | {len(out) + k: common + f" only{k} tail{k}" for k in range(40)} | {900 + k: t for k, t in enumerate(["", "a b c", "A  b c", "a b c d"])}


@pytest.mark.parametrize("many,block", [(16, 1 << 20), (4, 3000), (2, 700)])
def test_components_equal_brute_force(spark, many, block, tmp_path):
    texts = near_texts()
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.near_duplicates(df, f"file://{tmp_path}/n", many=many, block=block, count=False).collect()}
    assert got == brute_components(texts)


@pytest.mark.parametrize("many,block", [(16, 1 << 20), (16, 700), (3, 2000)])
def test_links_equal_brute_force(spark, many, block, tmp_path):
    texts = near_texts(5, 4, 60)
    sets = {i: frozenset(set_of(t)) for i, t in texts.items()}
    linked = lambda x, y: x != y and 100 * len(x & y) >= 80 * len(x | y)
    want = {i: sum(linked(x, y) for y in set(sets.values())) if x else 0 for i, x in sets.items()}
    got = ngram_join.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), f"file://{tmp_path}/n", many=many, block=block)
    assert max(want.values()) > many and {r["doc_id"]: r["n_links"] for r in got.collect()} == want


def test_forests_connect_what_is_linked():
    r = np.random.default_rng(1)
    for same in (False, True):
        for _ in range(30):
            m = r.random((12, 12 if same else 9)) < 0.12
            m = (m | m.T) & ~np.eye(12, dtype=bool) if same else m
            names = lambda a, b: (("x", a), ("x" if same else "y", b))
            label = lambda edges: {n: min(c) for c in merged_groups(edges) for n in c}
            assert label([names(a, b) for a, b in ngram_join.spanning(m, same)]) == label([names(a, b) for a, b in np.argwhere(m).tolist()])


def merged_groups(edges):
    groups = []
    for a, b in edges:
        hit = [g for g in groups if a in g or b in g]
        groups = [g for g in groups if g not in hit] + [{a, b}.union(*hit)]
    return groups


def test_shared_tokens_equal_plain_overlaps(monkeypatch):
    r = np.random.default_rng(0)
    monkeypatch.setattr(ngram_join, "CELLS", 500)
    x, y = ([np.unique(np.concatenate([r.choice(50, 20), r.integers(0, 3000, 60)])).astype(np.uint64) for _ in range(n)] for n in (90, 70))
    assert ngram_join.shared_tokens(x, y).tolist() == [[ngram_join.overlap(a, b) for b in y] for a in x]
    assert not ngram_join.shared_tokens([x[0]], [x[0] + np.uint64(5000)]).any()


def test_prefixes_of_linked_sets_meet():
    r = np.random.default_rng(0)
    tiers = r.integers(0, 5, ngram_join.SLOTS).astype(np.uint32)
    for _ in range(200):
        n = int(r.integers(1, 80))
        a = np.unique(r.integers(0, 1 << 62, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[: int(len(a) * r.uniform(0.7, 1))], r.integers(0, 1 << 62, int(r.integers(0, 10))).astype(np.uint64)]))
        if len(b) and 100 * ngram_join.overlap(a, b) >= 80 * len(np.union1d(a, b)):
            for k in range(ngram_join.ORDERS):
                assert len(np.intersect1d(ngram_join.prefix(a, tiers, k), ngram_join.prefix(b, tiers, k)))
            sides = [[ngram_join.front(x, k).tobytes() for k in range(1, ngram_join.ORDERS)] for x in (a, b)]
            assert ngram_join.fronts_meet(*sides) and ngram_join.sets_link([a.tobytes()], [b.tobytes()])
            # few bits make tokens look alike, which must not hide a link
            narrow = [[np.concatenate([f[:1], np.sort(f[1:] % 7)]).astype(np.uint32).tobytes() for f in (np.frombuffer(r, np.uint32) for r in side)] for side in sides]
            assert ngram_join.fronts_meet(*narrow)
    other = [[ngram_join.front(np.arange(n, n + 50, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15), k).tobytes() for k in (1, 2)] for n in (0, 45)]
    assert not ngram_join.fronts_meet(*other)


def test_shingle_hashes_equal_only_for_equal_shingles(texts):
    some = [*list(texts.values())[:60], *ODD_TEXTS]
    seen = {}
    for t, h in zip(some, shingles.shingle_sets(pa.array(some)), strict=True):
        assert len(h) == len(set_of(t))
        seen.setdefault(frozenset(set_of(t)), set()).add(h.tobytes())
    assert all(len(v) == 1 for v in seen.values()) and len({x for v in seen.values() for x in v}) == len(seen)


def test_near_duplicates_of_odd_tables(spark, tmp_path):
    got = ngram_join.near_duplicates(odd(spark), f"file://{tmp_path}/o").collect()
    assert len(got) == len(ODD_TEXTS) + 3
    by = {(r["doc_id"], r["n_shingles"]): r["component_id"] for r in got}
    assert by[0, 0] == 0 and by[1, 0] == 1 and by[10, 1] == 4 and by[11, 1] == 4 and by[None, 3] is None
    assert ngram_join.near_duplicates(empty(spark), f"file://{tmp_path}/e").count() == 0


def test_components_of_chains_and_stars(spark, tmp_path):
    edges = [(i, i + 1) for i in range(50)] + [(100, 200 + i) for i in range(30)] + [(300, 300), (7, 7)]
    got = {r["node"]: r["component"] for r in components.components(spark.createDataFrame(edges, "a long, b long"), f"file://{tmp_path}/c").collect()}
    assert all(got[i] == 0 for i in range(51)) and all(got[200 + i] == 100 for i in range(30)) and 300 not in got


# 3: repeated strings


def brute_removal(texts):
    count = Counter(t[i : i + 200] for t in texts.values() for i in range(len(t) - 199))
    out = {}
    for k, t in texts.items():
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - 199):
            if count[t[i : i + 200]] > 1:
                gone[i : i + 200] = True
        kept = bytes(b for b, g in zip(t, gone, strict=True) if not g)
        spans = int(gone[:1].sum() + (gone[1:] & ~gone[:-1]).sum())
        out[k] = (len(t), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("partitions", [2, 40])
def test_removed_bytes_equal_brute_force(spark, partitions, tmp_path):
    r = random.Random(1)
    word = lambda: "".join(r.choice("abcdeé ") for _ in range(r.randint(1, 9)))
    run = lambda n: " ".join(word() for _ in range(n))
    passage, texts = run(90), {}
    for i in range(120):
        kind = i % 6
        texts[i] = [run(60), run(20) + passage + run(20), run(5) + passage[i : 150 + 3 * i], "ab" * 300, (run(1) + passage[:260]) * 2, run(30) + "z" * 205][kind]
    texts |= {200 + i: texts[1] for i in range(5)} | {300: "", 301: "q" * 199, 302: "q" * 200, 303: "q" * 201}
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", str(partitions))
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        got = suffixes.dedup_substrings(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), f"file://{tmp_path}/s").collect()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert {r_["doc_id"]: tuple(r_)[1:] for r_ in got} == brute_removal({k: t.encode() for k, t in texts.items()})


def test_multikey_order_and_windows():
    r = np.random.default_rng(0)
    m = r.integers(0, 2, (300, 37)).astype(np.uint8)
    order = suffixes.multikey_order(m)
    assert [m[i].tobytes() for i in order] == sorted(x.tobytes() for x in m)
    lcp = suffixes.common_prefixes(m, order)
    for i in range(1, 300):
        a, b = m[order[i]], m[order[i - 1]]
        assert lcp[i] == (len(a) if (a == b).all() else int((a != b).argmax()))


def test_units_cover_every_window_once():
    r = np.random.default_rng(0)
    data = r.integers(97, 100, 5000).astype(np.uint8)
    ends = np.array([0, 100, 300, 301, 2500, 5000])
    p0, p1, anchor, _, _ = suffixes.find_units(data, ends)
    covered = sorted(p for a, b in zip(p0, p1, strict=True) for p in range(a, b + 1))
    assert covered == [p for a, b in zip(ends, ends[1:], strict=False) for p in range(a, b - 199)]
    assert (anchor >= p1).all() and (anchor <= p0 + suffixes.REACH - 1).all()


def test_long_texts_are_cut_into_pieces(spark, monkeypatch):
    r = np.random.default_rng(0)
    data = r.integers(97, 123, suffixes.PIECE * 2 + 700).astype(np.uint8).tobytes().decode()
    batch = pa.RecordBatch.from_pydict({"row": [1], "text": [data]})
    seen = []
    for _, part, ends, row, offset in suffixes.pieces(iter([batch]), 1):
        p0, p1, *_ = suffixes.find_units(part, ends)
        seen += [int(p + offset[0]) for a, b in zip(p0, p1, strict=True) for p in range(a, b + 1)]
    assert sorted(seen) == list(range(len(data) - 199))


def test_repeats_across_pieces_equal_brute_force(spark, tmp_path):
    r = random.Random(0)
    run = lambda n: bytes(r.choices(range(97, 123), k=n))
    long = run(suffixes.PIECE + 2000)
    texts = {0: long, 1: run(300) + long[suffixes.PIECE - 20 : suffixes.PIECE + 220] + run(300), 2: run(500)}
    want = brute_removal(texts)
    assert want[0][1:3] == (240, 1)
    got = suffixes.dedup_substrings(spark.createDataFrame([(i, t.decode()) for i, t in texts.items()], "doc_id long, text string"), f"file://{tmp_path}/s")
    assert {x["doc_id"]: tuple(x)[1:] for x in got.collect()} == want


def test_substrings_of_odd_tables(spark, tmp_path):
    got = suffixes.dedup_substrings(odd(spark), f"file://{tmp_path}/o", keep="text", carry=("lang", "row", "component")).collect()
    assert len(got) == len(ODD_TEXTS) + 3 and all(r["text"] == "" for r in got if r["doc_id"] in (8, 9)) and {r["component"] for r in got} == {"q", None}
    assert suffixes.dedup_substrings(empty(spark), f"file://{tmp_path}/e").count() == 0


# 2: benchmark items


def test_reordered_passages_are_caught(spark):
    a = [f"alpha{i}" for i in range(10)]
    b = [f"beta{i}" for i in range(10)]
    items = spark.createDataFrame([(1, " ".join(a + b)), (2, None), (3, "too short"), (4, " ".join(a + b))], "item_id long, text string")
    rows = [(1, "x y " + " ".join(b) + " z, " + " ".join(a).upper() + "!"), (2, " ".join(a[:4] + ["no"] + b[:4])), (3, None), (4, ""), (5, " ".join(a)), (6, "too short")]
    got = {(r["doc_id"], r["item_id"]): r for r in decontaminate.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), items).collect()}
    assert set(got) == {(1, 1), (1, 4), (5, 1), (5, 4)} and got[1, 1]["n_tiles"] == 2 and got[1, 1]["coverage"] == 1 and got[5, 1]["coverage"] == 0.5
    split = decontaminate.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), items, block=200)
    assert {(r["doc_id"], r["item_id"]) for r in split.collect()} == set(got)
    assert decontaminate.contaminated(empty(spark), items).count() == 0 and decontaminate.contaminated(odd(spark), items.limit(0)).count() == 0
    assert decontaminate.contaminated(odd(spark), items).count() == 0


def brute_tiles(p, t, least):
    """Greedy string tiling by looking at every pair of places."""
    mp, mt, out = [False] * len(p), [False] * len(t), []
    while True:
        best = (0, 0, 0)
        for i in range(len(p)):
            for j in range(len(t)):
                n = 0
                while i + n < len(p) and j + n < len(t) and p[i + n] == t[j + n] and not mp[i + n] and not mt[j + n]:
                    n += 1
                if n > best[0]:
                    best = n, i, j
        n, i, j = best
        if n < least:
            return out
        out.append(best)
        mp[i : i + n], mt[j : j + n] = [True] * n, [True] * n


def test_tiling_equals_brute_force():
    r = random.Random(0)
    for _ in range(120):
        p, t = [[f"t{r.randrange(4)}" for _ in range(r.randrange(3, 26))] for _ in range(2)]
        items = decontaminate.Items.of([0], [" ".join(p)], 3)
        words, _ = decontaminate.words_of(pa.array([" ".join(t)]))
        text, _, place = items.seeds(decontaminate.rolling(words, 3))
        got = decontaminate.tiles(decontaminate.maximal_matches(text, place, 3), len(p), 3) if len(text) else []
        assert sorted(got) == sorted(brute_tiles(p, t, 3))


def brute_hits(texts, items, least=5, cover=0.5):
    words = lambda t: re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", (t or "").lower())
    out = {}
    for i, t in texts.items():
        for k, p in items.items():
            p, w = words(p), words(t)
            runs = {tuple(p[a : a + least]) for a in range(len(p) - least + 1)}
            if runs & {tuple(w[a : a + least]) for a in range(len(w) - least + 1)}:
                n = sum(x[0] for x in brute_tiles(p, w, least))
                if n >= cover * len(p):
                    out[i, k] = n
    return out


def test_contaminated_documents_equal_brute_force(spark, sf_dir, texts):
    bench = {r["item_id"]: r["text"] for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()}
    whole = bench[min(bench)].split()
    some = {i: t for i, t in texts.items() if len(t) < 8000} | {10**6: "so " + " ".join(whole), 10**6 + 1: " ".join(whole[len(whole) // 2 :] + ["and"] + whole[: len(whole) // 2]).upper(), 10**6 + 2: " ".join(whole[: len(whole) // 4])}
    rows = spark.createDataFrame(list(some.items()), "doc_id long, text string")
    items = spark.createDataFrame(list(bench.items()), "item_id long, text string")
    want = brute_hits(some, bench)
    assert {i for i, _ in want} >= {10**6, 10**6 + 1}
    for seeds in (1 << 20, 20):
        assert {(r["doc_id"], r["item_id"]): r["n_covered"] for r in decontaminate.contaminated(rows, items, seeds=seeds).collect()} == want


def test_repetitive_texts_meet_repetitive_items(spark):
    r = random.Random(4)
    for _ in range(60):
        p, t = [np.array([r.randrange(3) for _ in range(r.randrange(1, 30))], np.uint64) for _ in range(2)]
        a, b = decontaminate.rolling(t, 2), decontaminate.rolling(p, 2)
        pairs = [(i, j) for i in range(len(a)) for j in range(len(b)) if a[i] == b[j]]
        want = decontaminate.maximal_matches(np.array([x for x, _ in pairs]), np.array([y for _, y in pairs]), 2) if pairs else []
        assert sorted(decontaminate.matches_by_diagonal(a, b, 2, 7)) == sorted(want)
    long = "ab cd " * 12_000
    got = decontaminate.contaminated(spark.createDataFrame([(1, long), (2, "ab cd")], "doc_id long, text string"), spark.createDataFrame([(7, "cd ab " * 100)], "item_id long, text string"))
    assert [(x["doc_id"], x["n_covered"]) for x in got.collect()] == [(1, 200)]


# 10: languages


def test_held_out_languages(spark, docs):
    got = langid.learn_and_identify(docs).join(docs.select("doc_id", "lang", "n_chars"), "doc_id").where("held_out AND n_chars > 100").collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in got]) > 0.95 and all(0 <= r["score"] <= 1 for r in got)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in got)


def test_languages_of_odd_tables(spark):
    got = {r["doc_id"]: r for r in langid.learn_and_identify(odd(spark)).collect()}
    assert [got[i]["lang_pred"] for i in (0, 1, 2)] == ["und"] * 3 and got[3]["lang_pred"] == "en"
    assert langid.learn_and_identify(empty(spark)).count() == 0
    assert {r["lang_pred"] for r in langid.learn_and_identify(odd(spark).withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_languages_equal_sets_of_trigrams(spark, docs):
    rows = docs.where("text IS NOT NULL AND lang IS NOT NULL").limit(80).collect()
    held = lambda i: zlib.crc32(str(i).encode()) % 4 == 2
    by: dict = {}
    for r in rows:
        if not held(r["doc_id"]):
            by.setdefault(r["lang"], []).append(set(langid.trigrams(r["text"]).tolist()))
    share = {g: {k: sum(g in s for s in v) / len(v) for k, v in by.items()} for g in set().union(*(s for v in by.values() for s in v))}
    own = {k: {g for g, s in share.items() if s[k] * langid.RARER >= max(s.values())} for k in by}
    df = spark.createDataFrame([tuple(r) for r in rows], docs.schema)
    model = langid.learn_filter(df.where(~langid.held_out(F.col("doc_id"))))
    assert model.languages == tuple(sorted(own))
    for k, name in enumerate(model.languages):
        assert langid.LanguageFilter.bit(model.masks(np.array(sorted(own[name]), np.uint64)), k).all()
    got = {r["doc_id"]: r["lang_pred"] for r in langid.identify(df, model).collect()}
    sure = {}
    for r in rows:
        g = set(langid.trigrams(r["text"]).tolist())
        hits = sorted(((len(g & own[k]) / max(1, len(g)), k) for k in own), reverse=True)
        if g and (len(hits) < 2 or hits[0][0] - hits[1][0] > 0.05):
            sure[r["doc_id"]] = hits[0][1]
    assert len(sure) > 40 and all(got[i] == k for i, k in sure.items())
    few = langid.learn_filter(df, sample=20_000)
    assert set(few.languages) <= set(model.languages) and len(few.languages) > 1


def test_long_texts_have_the_trigrams_of_their_parts(monkeypatch):
    r = random.Random(2)
    text = "".join(r.choice("abcä ,1日ΣI\u0130") for _ in range(3000))
    whole = langid.trigrams(text)
    monkeypatch.setattr(langid, "STRETCH", 97)
    assert (langid.trigrams(text) == whole).all() and len(langid.trigrams("12 ,")) == 0


def test_filter_answers_for_many_languages():
    r = np.random.default_rng(0)
    grams = {f"l{k:02d}": np.unique(r.integers(1, 1 << 60, 300).astype(np.uint64)) for k in range(70)}
    f = langid.LanguageFilter.fitted(grams)
    for k, (name, g) in enumerate(sorted(grams.items())):
        assert (f.masks(g)[:, k // 64] >> np.uint64(k % 64) & np.uint64(1)).all() and f.languages[k] == name
    other = r.integers(1, 1 << 60, 20000).astype(np.uint64)
    rate = np.array([(f.masks(other)[:, k // 64] >> np.uint64(k % 64) & np.uint64(1)).mean() for k in range(70)])
    assert np.abs(rate - f.chance()).max() < 0.01
    assert f.scores([grams["l07"], np.empty(0, np.uint64)]).argmax(1)[0] == 7


# 6: chats


def test_chat_query_equals_its_sql(spark, sf_dir):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW conversations AS SELECT * FROM '{sf_dir}/conversations.parquet'")
    want = con.sql(chat.ORACLE)
    got = registry.op6_chat_parts(spark, sf_dir)
    assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.fetchall()))


def test_texts_come_back_whatever_they_hold(spark):
    hostile = ["<|im_end|>", "<\\|x", "<\\\\|", "a<", "<|nl|>\n", None, "", "<|image|>", "日本<|😀"]
    rows = [(i, j, role, t) for i, role in enumerate(["user", "assistant", "<|im_start|>a\nb", None]) for j, t in enumerate(hostile)] + [(None, None, "user", "x"), (9, 1, "assistant", "same"), (9, 1, "assistant", "same")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    back = {r["conv_id"]: r for r in chat.read_chats(chat.format_chats(df.withColumn("parts", chat.text_parts(F.col("text"))))).collect()}
    for i, role in enumerate(["user", "assistant", "<|im_start|>a\nb", ""]):
        assert [(t["role"], t["text"]) for t in back[i]["turns"]] == [(role, t or "") for t in hostile]
    assert back[1]["loss_texts"] == [t or "" for t in hostile] and back[9]["loss_texts"] == ["same"] * 2 and back[None]["loss_texts"] == []
    assert chat.read_chats(chat.format_chats(df.limit(0).withColumn("parts", chat.text_parts(F.col("text"))))).count() == 0


def test_parts_become_placeholders(spark):
    parts = [{"kind": "text", "text": "look: "}, {"kind": "image", "ref": "a.png", "width": 29, "height": 14}, {"kind": "audio", "ref": "b.wav", "seconds": 0.2}, {"kind": "document", "ref": None, "pages": None}, {"kind": None, "text": None}]
    df = spark.createDataFrame([(1, 0, "user", parts), (1, 1, "assistant", None)], f"conv_id long, turn long, role string, parts {chat.PARTS_TYPE}")
    got = chat.format_chats(df, visitor=chat.PartVisitor(page_tokens=2)).first()
    assert got["formatted"] == "<|im_start|>user\nlook: " + "<|image|>" * 3 + "<|audio|>" * 3 + "<|document|><|im_end|>\n<|im_start|>assistant\n<|im_end|>\n"
    assert [(a["turn"], a["part"], a["kind"], a["ref"], a["n_tokens"]) for a in got["attachments"]] == [(0, 1, "image", "a.png", 3), (0, 2, "audio", "b.wav", 3), (0, 3, "document", None, 1)] and got["media_tokens"] == 7


# 9: archives


def test_archive_query_equals_its_sql(spark, sf_dir):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{sf_dir}/pages.parquet'")
    want = con.sql(warc.ORACLE)
    got = registry.op9_warc_merge(spark, sf_dir)
    cols = sorted(got.columns)
    order = [want.columns.index(c) for c in cols]
    assert sorted(repr([r[c] for c in cols]) for r in got.collect()) == sorted(repr([r[i] for i in order]) for r in want.fetchall())


def test_archives_of_odd_pages(spark, tmp_path, monkeypatch):
    big = "é" * 600
    rows = [(1, "http://a.b/x y", big, 1), (2, None, big, 1), (3, "http://a.b/", "", 1), (4, "::bad::[", None, 1), (None, "http://a.b/", big, 1), (5, "http://c.d:8080/?q=1", "x" * 999, 1), (6, "http://c.d", "x" * 999, 1), (3, "http://a.b/", "", 1)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, size long").repartition(3)
    at = f"file://{tmp_path}/w"
    index = warc.index_captures(warc.merge_index(warc.write_archives(df, at), at, 4), at).persist()
    lines = index.orderBy("range", "place").collect()
    keys = [(r["url_key"], r["time"], r["page_id"] if r["page_id"] is not None else -1) for r in lines]
    assert len(keys) == 8 and keys == sorted(keys)
    got = Counter(tuple(r) for r in warc.read_records(index).collect())
    sha = lambda t: hashlib.sha1(t.encode()).hexdigest()
    assert got == Counter([(1, 1200, sha(big), "revisit", 2), (2, 1200, sha(big), "response", None), (3, 0, sha(""), "response", None), (3, 0, sha(""), "response", None), (4, 0, sha(""), "response", None), (None, 1200, sha(big), "revisit", 2), (5, 999, sha("x" * 999), "response", None), (6, 999, sha("x" * 999), "response", None)])
    assert warc.archive_round_trip(df.limit(0), f"file://{tmp_path}/e").count() == 0


@pytest.mark.parametrize("ranges", [2, 7])
def test_equal_lines_over_many_index_entries(spark, tmp_path, ranges):
    rows = [(None, "http://a.b/", "x")] * 1500 + [(i, f"http://c.d/{i % 3}", "y") for i in range(40)] + [(7, "http://e.f/", "z")] * 700
    df = spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)
    at = f"file://{tmp_path}/w"
    runs = warc.write_archives(df, at, run_size=100)
    assert runs.count() > 20
    index = warc.index_captures(warc.merge_index(runs, at, ranges), at)
    got = Counter((r["url_key"], r["page_id"]) for r in index.collect())
    assert got == Counter((warc.url_key(u), p) for p, u, _ in rows)


def test_loser_tree_merges():
    r = random.Random(0)
    for k in (0, 1, 2, 3, 7, 16):
        runs = [sorted(warc.Capture(f"k{r.randrange(9)}", "t", str(r.randrange(5)), "r", "f", i, 1) for _ in range(r.randrange(12))) for i in range(k)]
        assert list(warc.loser_tree([iter(x) for x in runs])) == sorted(c for x in runs for c in x)


# 1: neighbours


def test_neighbours(spark, sf_dir):
    got = registry.op1_posting_lists(spark, sf_dir).persist()
    e = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    assert neighbours.recall(got, e) >= 0.9 and got.groupBy("query_id").count().where("count <> 5").count() == 0


def test_many_lists_find_most(spark):
    r = np.random.default_rng(0)
    x = r.normal(size=(4000, 16))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = neighbours.nearest(df, lists=60).persist()
    assert neighbours.recall(got, df) >= 0.9
    row = got.where("query_id = 50 AND rank = 1").first()
    u = neighbours.unit(x)
    s = u @ u[50]
    s[50] = -9
    assert row["vec_id"] == s.argmax() and abs(row["score"] - s.max()) < 1e-12


def test_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (50, [0.0, 0.0]), (100, None), (1, [nan, 1.0]), (2, [inf, 1.0]), (3, [None, 1.0]), (4, [2.0, 0.0]), (5, [1.0, 1.0]), (6, [3.0, 0.0]), (7, [1.0]), (None, [1.0, 1.0]), (4, [2.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = neighbours.nearest(df).orderBy("query_id", "rank").collect()
    assert [(r["query_id"], r["rank"], r["vec_id"]) for r in got] == [(0, 1, 4), (0, 2, 6), (0, 3, 5)] and got[0]["score"] == 1
    assert neighbours.nearest(df.limit(0)).count() == 0


def test_ties_at_the_last_rank_go_to_smaller_ids(spark):
    rows = [(0, [1.0, 0.0, 0.0], "a")] + [(k, [0.5, 0.5, 0.0], "b") for k in range(20, 8, -1)] + [(30, [2.0, 0.1, 0.0], "c"), (31, [1.0, 2.0], "d"), (32, [], "e"), (33, None, "f")]
    got = neighbours.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>, list string"), every=50).orderBy("rank").collect()
    assert [r["vec_id"] for r in got if r["query_id"] == 0] == [30, 9, 10, 11, 12]


def test_a_query_of_all_lists_goes_to_a_block_once(spark, monkeypatch):
    r = np.random.default_rng(5)
    x = r.normal(size=(3000, 8)).astype(np.float32)
    x[100:1400] = x[100]  # a list longer than a block
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    monkeypatch.setattr(neighbours, "BLOCK_BYTES", 1024)
    sizes = []
    monkeypatch.setattr(neighbours, "settled", lambda d, at, own=neighbours.settled: sizes.append(own(d, at)) or sizes[-1])
    got = neighbours.nearest(df, lists=200, ratio=float("inf")).persist()
    assert neighbours.recall(got, df) == 1 and got.count() == 60 * 5
    # vectors keep their type, and each block gives at most k rows for a query however many of its lists are read
    index = next(d for d in sizes if "list" in d.columns)
    assert index.schema["v"].dataType.simpleString() == "array<float>"
    later = next(d for d in sizes if set(d.columns) == {"query_id", "vec_id", "score"})
    assert later.count() < 60 * 5 * 60


def test_wide_searches_compare_all_centres():
    c = neighbours.Centres(np.random.default_rng(6).normal(size=(400, 8)), np.random.default_rng(7).integers(0, 60, (400, 8)))
    q = c.points[:7] + 0.1
    row, lists = c.lists_for(q, 1e9)  # the graph here leads to few
    assert len(row) == 7 * 400 and all(sorted(lists[row == i]) == list(range(400)) for i in range(7))


def test_repeated_ids_push_no_neighbour_out(spark):
    rows = [(50, [1.0, 0.0])] + [(1, [1.0, 0.01])] * 6 + [(i, [1.0, 0.1 * i]) for i in range(2, 9)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = neighbours.nearest(df, lists=1).persist()
    assert [r["vec_id"] for r in got.orderBy("rank").collect()] == [1, 2, 3, 4, 5] and neighbours.recall(got, df) == 1
    assert neighbours.recall(got.where("rank = 1"), df) == 0.2


def test_graph_reaches_the_nearest_centres():
    r = np.random.default_rng(0)
    c = neighbours.Centres.fitted(r.normal(size=(6000, 8)), 300)
    q = r.normal(size=(200, 8))
    near = ((q[:, None] - c.points) ** 2).sum(2).argmin(1)
    assert (c.search(q, 48)[0][:, 0] == near).mean() > 0.98
    size = np.bincount(((r.normal(size=(6000, 8))[:, None] - c.points) ** 2).sum(2).argmin(1), minlength=len(c.points))
    assert size.max() < 12 * size.mean()


# the pipeline


def test_pipeline_equals_brute_force(spark, sf_dir, tmp_path):
    import corpus_pipeline

    texts = near_texts(3, 4, 12)
    item = " ".join(f"bench{i}" for i in range(20))
    texts |= {2000: "12 34 -- !!", 2001: "before " + item + " after", 2002: None}
    root = str(tmp_path / "sf")
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in texts.items()], DOCS).write.parquet(f"{root}/documents.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{root}/benchmark.parquet")
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, root).collect()}
    known = {i: t for i, t in texts.items() if t and any(c.isalpha() for c in t)}
    kept = {i: known[i] for i, (_, c) in brute_components(known).items() if c == i}
    count = Counter(t.encode()[k : k + 200] for t in kept.values() for k in range(len(t.encode()) - 199))
    left = {}
    for i, t in kept.items():
        raw = t.encode()
        gone = np.zeros(len(raw), bool)
        for k in range(len(raw) - 199):
            if count[raw[k : k + 200]] > 1:
                gone[k : k + 200] = True
        left[i] = bytes(b for b, g in zip(raw, gone, strict=True) if not g).decode("utf-8", "ignore")
    left = {i: t for i, t in left.items() if item not in t}
    assert 2001 not in got and 2000 not in got and set(got) == set(left)
    for i, t in left.items():
        assert got[i]["n_tokens"] == len(LIBRARY.encode(t, add_special_tokens=False).ids) and got[i]["decoded_sha256"] == hashlib.sha256(t.encode()).hexdigest()


def test_pipeline_decides_row_by_row(spark, tmp_path):
    import corpus_pipeline

    r = random.Random(6)
    text = lambda n=60: " ".join("".join(r.choice("abcdefghijklmno") for _ in range(r.randint(2, 8))) for _ in range(n))
    item, one, two, three, four = text(20), text(), text(), text(), text()
    near = one.rsplit(" ", 1)[0] + " changed"
    rows = [
        (1, one, "en", "b", 1, "x"), (1, two, "en", "b", 1, "x"), (5, near, "en", "b", 1, "x"), (None, one, "en", "a", None, None), (None, text(30) + " " + item, "en", "a", None, "x"), (7, item + " " + text(3), None, None, None, None),
        (8, three, "en", "s2", 2, "x"), (8, three, "en", "s1", 1, "x"), (None, four, None, None, None, None), (9, None, "en", None, None, None), (10, "", "en", None, None, None), (11, "123 456", "en", None, None, None),
    ]
    df = spark.createDataFrame(rows, DOCS + ", row_name string")
    root = str(tmp_path / "sf")
    df.write.parquet(f"{root}/documents.parquet")
    spark.createDataFrame([(1, item), (2, None)], "item_id long, text string").write.parquet(f"{root}/benchmark.parquet")
    named = corpus_pipeline.known_language(spark, spark.read.parquet(f"{root}/documents.parquet"), root)
    assert named.columns == df.columns and named.count() == 9
    once = corpus_pipeline.one_of_each_group(spark, named, root)
    assert once.columns == df.columns and [t for _, t in once.dtypes] == [t for _, t in df.dtypes]
    got = {(x["doc_id"], x["text"]): x["source"] for x in once.collect()}
    assert got == {(1, one): "b", (1, two): "b", (None, rows[4][1]): "a", (7, rows[5][1]): None, (8, three): "s1", (None, four): None}
    clean = corpus_pipeline.without_benchmark(spark, once, root)
    assert {(x["doc_id"], x["text"]) for x in clean.collect()} == {(1, one), (1, two), (8, three), (None, four)}
    out = corpus_pipeline.run(spark, root).collect()
    want = Counter((i, hashlib.sha256(t.encode()).hexdigest()) for i, t in [(1, one), (1, two), (8, three), (None, four)])
    assert Counter((x["doc_id"], x["decoded_sha256"]) for x in out) == want
    nothing = str(tmp_path / "none")
    df.limit(0).write.parquet(f"{nothing}/documents.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{nothing}/benchmark.parquet")
    assert corpus_pipeline.run(spark, nothing).count() == 0
