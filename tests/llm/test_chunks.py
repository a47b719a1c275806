"""Content-defined chunks against a plain rolling loop and brute-force removal."""

from __future__ import annotations

import hashlib
import random

import numpy as np

from pathshape.llm import chunks


def plain_borders(raw):
    """One byte after another, the hash begun anew with each text."""
    out, start, h = [], 0, 0
    for i, b in enumerate(raw):
        h = ((h << 1) + int(chunks.GEAR[b])) % (1 << 32)
        n = i + 1 - start
        if (n >= chunks.LEAST and h & int(chunks.MASK) == 0) or n == chunks.MOST:
            start = i + 1
            out.append(start)
    return out if not raw or out and out[-1] == len(raw) else [*out, len(raw)]


def as_array(raw):
    return np.frombuffer(raw, np.uint8)


def test_borders_equal_a_plain_loop():
    r = random.Random(0)
    for n in (0, 1, 31, 32, 33, 255, 256, 257, 5000):
        raw = bytes(r.randrange(97, 123) for _ in range(n))
        assert chunks.borders(as_array(raw)) == plain_borders(raw)
    assert chunks.borders(as_array(b"a" * 1000)) == plain_borders(b"a" * 1000)


def test_an_insertion_moves_few_borders():
    r = random.Random(1)
    raw = bytes(r.randrange(97, 123) for _ in range(20000))
    cut = lambda x: {x[a:b] for a, b in zip([0, *chunks.borders(as_array(x))], chunks.borders(as_array(x)), strict=False)}
    assert len(cut(raw) - cut(raw[:9000] + b"inserted" + raw[9000:])) <= 6


def test_long_texts_have_the_same_digests_as_short_ones(monkeypatch):
    raw = as_array(bytes(random.Random(2).randrange(97, 123) for _ in range(6000)))
    whole = chunks.text_chunks(raw)
    monkeypatch.setattr(chunks, "PIECE", 1000)
    assert all((a == b).all() for a, b in zip(whole, chunks.text_chunks(raw), strict=True))


def brute(rows):
    """The first of equal chunks stays, by id and place."""
    seen, out = set(), {}
    pieces = {i: list(zip([0, *plain_borders(t)], plain_borders(t), strict=False)) for i, t in rows.items()}
    count = {}
    for i, t in rows.items():
        for a, b in pieces[i]:
            count[t[a:b]] = count.get(t[a:b], 0) + 1
    for i in sorted(rows):
        t, kept, cut = rows[i], b"", 0
        for a, b in pieces[i]:
            if t[a:b] in seen:
                cut += 1
            else:
                seen.add(t[a:b])
                kept += t[a:b]
        out[i] = (len(t), sum(count[t[a:b]] > 1 for a, b in pieces[i]), cut, len(t) - len(kept), hashlib.sha256(kept).hexdigest())
    return out


def test_removal_equals_brute_force(spark, tmp_path):
    r = random.Random(3)
    run = lambda n: "".join(r.choice("abcdefg hé") for _ in range(n))
    passage = run(900)
    texts = {i: run(200) + (passage if i % 2 else "") + run(150) for i in range(40)} | {100: "", 101: "ab" * 700, 102: "ab" * 700, 103: "x"}
    got = chunks.dedup_chunks(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), f"file://{tmp_path}/c", least_run=1).collect()
    assert {x["doc_id"]: tuple(x)[1:] for x in got} == brute({i: t.encode() for i, t in texts.items()})


def test_only_long_runs_go(spark, tmp_path):
    cut = lambda *sizes: [{"start": sum(sizes[:k]), "size": n, "first": k == 0} for k, n in enumerate(sizes)]
    assert chunks.removed(cut(40, 50), 128) == [] and chunks.removed(cut(40, 50, 60), 128) == [(40, 90), (90, 150)]
    assert chunks.removed(cut(40, 50)[1:] + [{"start": 200, "size": 128, "first": False}], 128) == [(200, 328)] and chunks.removed([], 1) == []
    r = random.Random(8)
    run = lambda n: "".join(r.choice("abcdefghijkl ") for _ in range(n))
    phrase, passage = run(60), run(700)
    texts = {i: run(300) + phrase + run(300) + (passage if i < 2 else "") for i in range(9)}
    got = {x["doc_id"]: x["n_removed"] for x in chunks.dedup_chunks(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), f"file://{tmp_path}/r").collect()}
    assert got[0] == 0 and got[1] > 350 and not any(got[i] for i in range(2, 9))


def test_odd_tables(spark, tmp_path):
    long = "word and " * 2000
    rows = [(1, None, 1), (2, "", 1), (3, long, 1), (3, long, 1), (3, "other", 1), (None, "no id " * 30, 1), (4, None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, start int")
    got = chunks.dedup_chunks(df, f"file://{tmp_path}/o", keep="text").collect()
    assert len(got) == 7 and all(g["text"] == "" for g in got if g["doc_id"] in (1, 2, 4)) and sum(g["text"] == "other" for g in got) == 1
    assert len({g["text"] for g in got if g["doc_id"] == 3}) == 2 and all(len(g["text"]) < len(long) for g in got)
    assert chunks.dedup_chunks(df.limit(0), f"file://{tmp_path}/e").count() == 0
