"""Substring deduplication by content-defined chunks.

A gear hash rolls over the bytes: each step doubles it and adds a number of the
byte, so in 32 bits it tells the last 32 bytes. A chunk ends where its lowest
bits are zero, so an insertion moves only the borders near it. Equal chunks have
equal digests; the first one, by document id and place, stays.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import sized_slices
from .ngram_join import released
from .shared import settled, work_folder
from .shingles import mixed, text_bytes
from .suffixes import DOWN, PIECE, UP

#: Shortest and longest chunk, and the mask of its end: 64 bytes on average.
LEAST, MOST, MASK = 32, 256, np.uint32((1 << 5) - 1)
#: Bytes of neighbouring repeated chunks below which nothing is removed: a phrase that many texts share by chance stays.
LEAST_RUN = 128
GEAR = (mixed(np.arange(256, dtype=np.uint64) + np.uint64(0x6EA2)) >> np.uint64(32)).astype(np.uint32)
#: Two tables of numbers for the two digests.
ONE, TWO = mixed(np.arange(256, dtype=np.uint64) + np.uint64(0xC0DE)), mixed(np.arange(256, dtype=np.uint64) + np.uint64(0xFACE))


def gear(data: np.ndarray) -> np.ndarray:
    """The rolling hash after each byte, by doubling the window: 1, 2, 4, ... 32 bytes."""
    h = GEAR[data]
    width = 1
    while width < 32:
        h[width:] += h[:-width] << np.uint32(width)
        width *= 2
    return h


def borders(data: np.ndarray) -> list[int]:
    """Where the chunks of one text end. No hash looks behind a text's start, for a chunk has at least 32 bytes."""
    ends, start = [], 0
    for c in (np.flatnonzero((gear(data) & MASK) == 0) + 1).tolist():
        while c - start > MOST:
            start += MOST
            ends.append(start)
        if c - start >= LEAST:
            start = c
            ends.append(c)
    n = len(data)
    while n - start > MOST:
        start += MOST
        ends.append(start)
    if n > start:
        ends.append(n)
    return ends


def digests(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit digests of each chunk of one piece of text; the second also tells the length."""
    out = []
    for numbers in (ONE, TWO):
        sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(numbers[data] * UP[: len(data)], out=sums[1:])
        out.append(mixed((sums[ends] - sums[starts]) * DOWN[starts]))
    return out[0], mixed(out[1] + (ends - starts).astype(np.uint64))


def text_chunks(data: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and digests of a text's chunks; a long text is digested piece by piece."""
    ends = np.array(borders(data), np.int64)
    starts = np.concatenate([[0], ends[:-1]]) if len(ends) else ends
    one, two = np.empty(len(ends), np.uint64), np.empty(len(ends), np.uint64)
    step = PIECE - MOST
    for at in range(0, len(data), step):
        some = np.flatnonzero((starts >= at) & (starts < at + step))
        if len(some):
            part = data[at : at + PIECE]
            one[some], two[some] = digests(part, starts[some] - at, ends[some] - at)
    return starts, ends, one, two


def chunk_rows(rows: DataFrame) -> DataFrame:
    """``row, doc_id, start, size, one, two`` of every chunk."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in sized_slices(batch, 2, 1 << 20):
                data, ends = text_bytes(part.column(2))
                made = [text_chunks(data[a:b]) for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
                owner = np.repeat(np.arange(len(made)), [len(m[0]) for m in made])
                s, e, one, two = (np.concatenate([m[k] for m in made]) for k in range(4))
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(owner)), part.column(1).take(pa.array(owner)), pa.array(s.astype(np.int32)), pa.array((e - s).astype(np.int32)), pa.array(one.view(np.int64)), pa.array(two.view(np.int64))], ["row", "doc_id", "start", "size", "one", "two"])

    return rows.select("row", "doc_id", "text").mapInArrow(run, "row long, doc_id long, start int, size int, one long, two long")


def repeated_chunks(rows: DataFrame, uri: str) -> DataFrame:
    """``row, chunks`` (``start, size, first``): the chunks of each row that occur more than once.

    Digests are counted with sums in each task first; only digests that occur
    twice come back by a join, which Spark can split at a very common one.
    """
    chunks = chunk_rows(rows)
    again = chunks.groupBy("one", "two").agg(F.count("*").alias("c")).where("c > 1").select("one", "two")
    kept = settled(chunks.join(again, ["one", "two"]), f"{uri}/kept")
    released(rows.sparkSession)
    place = F.struct("doc_id", "row", "start")
    firsts = kept.groupBy("one", "two").agg(F.min(place).alias("f"))
    told = kept.join(firsts, ["one", "two"]).select("row", F.struct("start", "size", (place == F.col("f")).alias("first")).alias("chunk"))
    return told.groupBy("row").agg(F.collect_set("chunk").alias("chunks"))


def removed(chunks: list[dict], least_run: int) -> list[tuple[int, int]]:
    """Start and end of the chunks that go: not the first of their digest, in a long enough run of repeated ones."""
    out, run, end = [], [], -1
    for c in [*sorted(chunks, key=lambda c: c["start"]), None]:
        if c is None or c["start"] != end:
            if run and end - run[0]["start"] >= least_run:
                out += [(x["start"], x["start"] + x["size"]) for x in run if not x["first"]]
            run = []
        if c is not None:
            run.append(c)
            end = c["start"] + c["size"]
    return out


def dedup_chunks(docs: DataFrame, uri: str | None = None, *, id_col: str = "doc_id", text_col: str = "text", keep: str = "digest", least_run: int = LEAST_RUN) -> DataFrame:
    """Remove every chunk that occurred before, by document id and place, if it stands in ``least_run`` bytes of repeated chunks.

    ``keep='digest'`` gives ``doc_id, n_bytes, n_repeated`` (chunks that occur more
    than once, the first one included), ``n_removed_chunks, n_removed`` (bytes),
    ``kept_sha256``; ``keep='text'`` gives ``doc_id, text`` (a character that is
    cut goes) and ``spans`` (removed bytes). A null text is empty; a null id counts
    as the least; rows of one id keep their own texts; of repeated rows the copies
    are one row in the search for repeats, so all keep what one of them keeps; an empty table gives no rows; other columns are
    ignored.
    """
    at = uri or work_folder(docs.sparkSession, "chunks")
    named = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    rows = named.select(F.xxhash64("doc_id", F.coalesce("text", F.lit(""))).alias("row"), "doc_id", F.coalesce("text", F.lit("")).alias("text"))
    found = settled(repeated_chunks(rows, at), f"{at}/found")
    released(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in sized_slices(batch, 1, 1 << 20):
                kept, spans, repeated, cut, size = [], [], [], [], []
                for t, own in zip(part.column(1).to_pylist(), part.column(2).to_pylist(), strict=True):
                    raw, own = t.encode(), own or []
                    gone = removed(own, least_run)
                    edges = [0, *(x for g in gone for x in g), len(raw)]
                    kept.append(b"".join(raw[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)))
                    spans.append([{"start": a, "end": b} for a, b in gone])
                    repeated.append(len(own))
                    cut.append(len(gone))
                    size.append(len(raw))
                if keep == "digest":
                    yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(x, pa.int64()) for x in (size, repeated, cut, [n - len(k) for n, k in zip(size, kept, strict=True)])), pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())], ["doc_id", "n_bytes", "n_repeated", "n_removed_chunks", "n_removed", "kept_sha256"])
                else:
                    yield pa.RecordBatch.from_arrays([part.column(0), pa.array([k.decode("utf-8", "ignore") for k in kept], pa.string()), pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))], ["doc_id", "text", "spans"])

    out = "doc_id long, " + ("n_bytes long, n_repeated long, n_removed_chunks long, n_removed long, kept_sha256 string" if keep == "digest" else "text string, spans array<struct<start:long,end:long>>")
    return rows.join(found, "row", "left").select("doc_id", "text", "chunks").mapInArrow(run, out)
