"""Benchmark decontamination by greedy string tiling.

Words are runs of letters and digits in lower case. Running Karp-Rabin hashes
of every ``least`` neighbouring words join a text with the benchmark; the hits
of one item on one diagonal make its maximal matches. The longest match without
a marked word is marked first, partly marked ones go on with what is left of
them, until none of ``least`` words remains. The marked share of the item's
words tells whether the text holds it, in whatever order its passages stand.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import sized_slices
from .shared import settled, work_folder
from .shingles import mixed, text_bytes, word_hashes

#: Words of the shortest match that counts.
LEAST = 5
#: Share of an item's words that tiles must cover.
COVER = 0.5
#: Bytes of benchmark text that a task holds at once; a larger benchmark goes through in blocks.
BLOCK = 32 << 20
#: Seeds that are listed at once; a document with more meets its items one by one, along diagonals.
SEEDS = 1 << 20
#: Multiplier of the running hash.
ROLL = np.uint64(0x2545F4914F6CDD1D)

#: ASCII bytes that are no letters or digits part words.
EDGES = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])


def words_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of all words, and each text's place among them (with the end)."""
    lower = pc.utf8_lower(texts.fill_null("") if texts.null_count else texts)
    data, ends = text_bytes(lower)
    return word_hashes(data, ends, EDGES)


def rolling(words: np.ndarray, least: int) -> np.ndarray:
    """Karp-Rabin hashes of every run of ``least`` words."""
    n = len(words) - least + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(least):
        out = out * ROLL + words[k : k + n]
    return mixed(out)


@dataclass
class Items:
    """A benchmark's words and the places of its runs, sorted by hash."""

    names: list
    words: list[np.ndarray]
    hashes: np.ndarray
    item: np.ndarray
    place: np.ndarray
    maybe: np.ndarray
    least: int

    @classmethod
    def of(cls, names: list, texts: list[str | None], least: int) -> Items:
        words, ends = words_of(pa.array(texts, pa.string()))
        own = [words[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
        runs = [rolling(w, least) for w in own]
        hashes = np.concatenate(runs) if runs else np.empty(0, np.uint64)
        item = np.repeat(np.arange(len(runs)), [len(r) for r in runs])
        place = np.concatenate([np.arange(len(r)) for r in runs]) if runs else np.empty(0, np.int64)
        order = np.argsort(hashes, kind="stable")
        maybe = np.zeros(1 << 20, bool)
        maybe[(hashes >> np.uint64(44)).astype(np.int64)] = True
        return cls(names, own, hashes[order], item[order], place[order], maybe, least)

    def ranges(self, runs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The text's runs that items have, and where their hits stand among the sorted hashes."""
        at = np.flatnonzero(self.maybe[(runs >> np.uint64(44)).astype(np.int64)])
        low, high = np.searchsorted(self.hashes, runs[at], "left"), np.searchsorted(self.hashes, runs[at], "right")
        hit = high > low
        return at[hit], low[hit], high[hit]

    def seeds(self, runs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All shared runs of a text: place, item, place there."""
        return self.listed(*self.ranges(runs))

    def listed(self, at: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Each shared run: its place in the text, the item, its place there."""
        count = high - low
        text = np.repeat(at, count)
        spot = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count) + np.repeat(low, count)
        return text, self.item[spot], self.place[spot]


def maximal_matches(text: np.ndarray, place: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Matches of one item, ``length, place in the item, place in the text``, from its seeds."""
    diagonal = text - place
    order = np.lexsort((text, diagonal))
    d, t = diagonal[order], text[order]
    new = np.ones(len(t), bool)
    new[1:] = (d[1:] != d[:-1]) | (t[1:] != t[:-1] + 1)
    starts = np.flatnonzero(new)
    size = np.diff(starts, append=len(t)) + least - 1
    return list(zip(size.tolist(), (t[starts] - d[starts]).tolist(), t[starts].tolist(), strict=True))


def matches_by_diagonal(text: np.ndarray, item: np.ndarray, least: int, seeds: int = SEEDS) -> list[tuple[int, int, int]]:
    """The same matches from the hashes of all runs of a text and an item, a few diagonals at a time, for pairs with very many seeds."""
    n, out = len(item), []
    if not n or not len(text):
        return out
    step = max(1, seeds // max(1, n))
    place = np.arange(n)
    for begin in range(1 - n, len(text), step):
        diagonal = np.arange(begin, min(begin + step, len(text)))
        at = diagonal[:, None] + place
        same = (at >= 0) & (at < len(text))
        same &= text[np.clip(at, 0, len(text) - 1)] == item
        edge = np.zeros((len(diagonal), n + 2), np.int8)
        edge[:, 1:-1] = same
        turn = np.diff(edge, axis=1)
        row, first = np.nonzero(turn == 1)
        last = np.nonzero(turn == -1)[1]
        out += zip((last - first + least - 1).tolist(), first.tolist(), (diagonal[row] + first).tolist(), strict=True)
    return out


def tiles(matches: list[tuple[int, int, int]], n_item: int, least: int) -> list[tuple[int, int, int]]:
    """Greedy tiling: the longest free match first, ties to the earliest in the item, then in the text."""
    heap = [(-n, p, t) for n, p, t in matches]
    heapq.heapify(heap)
    taken, used = np.zeros(n_item, bool), set()
    out = []
    while heap:
        n, p, t = heapq.heappop(heap)
        n = -n
        free = [not taken[p + i] and t + i not in used for i in range(n)]
        if all(free):
            out.append((n, p, t))
            taken[p : p + n] = True
            used.update(range(t, t + n))
            continue
        start = None
        for i in range(n + 1):
            if i < n and free[i]:
                start = i if start is None else start
            elif start is not None:
                if i - start >= least:
                    heapq.heappush(heap, (start - i, p + start, t + start))
                start = None
    return out


def contaminated(docs: DataFrame, benchmark: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", least: int = LEAST, cover: float = COVER, block: int = BLOCK, seeds: int = SEEDS) -> DataFrame:
    """Pairs of a document and an item that it holds: ``doc_id, item_id, n_words, n_covered, coverage, n_tiles, spans``.

    ``spans`` are the tiles as ``start, length`` in words of the document. The
    benchmark's size is summed first; beyond ``block`` bytes it is dealt into
    blocks by item, each broadcast on its own, so every document meets every
    item however large it is. An item of fewer than ``least`` words can't be
    held; null texts have no words; equal items are each told; repeated rows
    repeat; an empty table gives no rows; other columns are ignored. A long text
    that repeats itself can have any number of seeds: beyond ``seeds`` of them its
    items are matched along diagonals, without listing them.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col(item_col).alias("item_id"), F.col(item_text_col).alias("text"))
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = int(-(-total // block)) or 1
    id_type, item_type = dict(docs.dtypes)[id_col], dict(items.dtypes)["item_id"]
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    told = f"doc_id {id_type}, item_id {item_type}, n_words long, n_covered long, coverage double, n_tiles long, spans array<struct<start:long,length:long>>"
    at = work_folder(spark, "tiles") if blocks > 1 else ""
    out = None
    for k in range(blocks):
        own = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k).toArrow()
        held = spark.sparkContext.broadcast(Items.of(own.column("item_id").to_pylist(), own.column("text").to_pylist(), least))
        got = rows.mapInArrow(tiler(held, cover, seeds), told)
        if blocks > 1:  # one block is held at a time
            got = settled(got, f"{at}/{k}")
            held.destroy()
        out = got if out is None else out.unionByName(got)
    return out


def tiler(held, cover: float, seeds: int):
    """The task's part: seeds of many texts at once, tiles for each pair with enough of them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items: Items = held.value
        least = items.least

        def tiled(d: int, i: int, matches: list) -> tuple | None:
            n = len(items.words[i])
            made = tiles(matches, n, least)
            covered = sum(x[0] for x in made)
            if covered >= cover * n:
                return d, i, n, covered, covered / n, len(made), [{"start": t, "length": m} for m, _, t in sorted(made, key=lambda x: x[2])]
            return None

        def few(at: np.ndarray, low: np.ndarray, high: np.ndarray, ends: np.ndarray) -> list[tuple]:
            """Documents whose seeds are listed together."""
            text, item, place = items.listed(at, low, high)
            doc = np.searchsorted(ends, text, "right") - 1
            order = np.lexsort((item, doc))
            text, item, place, doc = text[order], item[order], place[order], doc[order]
            cuts = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | (item[1:] != item[:-1])])) if len(doc) else []
            found = []
            for a, b in zip(cuts, [*cuts[1:], len(doc)], strict=True):
                i, d = int(item[a]), int(doc[a])
                # distinct words that seeds touch bound what tiles can cover
                if len(np.unique(place[a:b][:, None] + np.arange(least))) >= cover * len(items.words[i]):
                    found.append(tiled(d, i, maximal_matches(text[a:b] - int(ends[d]), place[a:b], least)))
            return found

        def many(d: int, runs: np.ndarray, low: np.ndarray, high: np.ndarray, ends: np.ndarray) -> list[tuple]:
            """One document with very many seeds: the items that it meets, one after another."""
            own = runs[int(ends[d]) : max(int(ends[d]), int(ends[d + 1]) - least + 1)]
            first = np.unique(low, return_index=True)[1]
            met = np.unique(np.concatenate([items.item[a:b] for a, b in zip(low[first].tolist(), high[first].tolist(), strict=True)]))
            found = []
            for i in met.tolist():
                inside = rolling(items.words[i], least)
                if len(np.unique(np.flatnonzero(np.isin(inside, own))[:, None] + np.arange(least))) >= cover * len(items.words[i]):
                    found.append(tiled(d, i, matches_by_diagonal(own, inside, least, seeds)))
            return found

        for batch in batches:
            for part in sized_slices(batch, 1, 1 << 20):
                words, ends = words_of(part.column(1))
                runs = rolling(words, least)
                at, low, high = items.ranges(runs)
                doc = np.searchsorted(ends, at, "right") - 1
                inside = at + least <= ends[doc + 1]
                at, low, high, doc = at[inside], low[inside], high[inside], doc[inside]
                if not len(at):
                    continue
                names, begin = np.unique(doc, return_index=True)
                close = [*begin[1:].tolist(), len(doc)]
                count = np.add.reduceat(high - low, begin).tolist()
                found: list[tuple | None] = []
                a, held_now = 0, 0
                for k, d in enumerate(names.tolist()):
                    if count[k] > seeds or held_now + count[k] > seeds:
                        if a < begin[k]:
                            some = slice(a, int(begin[k]))
                            found += few(at[some], low[some], high[some], ends)
                        a, held_now = int(begin[k]), 0
                    if count[k] > seeds:
                        some = slice(int(begin[k]), close[k])
                        found += many(d, runs, low[some], high[some], ends)
                        a = close[k]
                    else:
                        held_now += count[k]
                if a < len(at):
                    found += few(at[a:], low[a:], high[a:], ends)
                if told := [f for f in found if f is not None]:
                    d, i, n, covered, share, count, spans = zip(*told, strict=True)
                    yield pa.RecordBatch.from_arrays([
                        part.column(0).take(pa.array(d)), pa.array([items.names[x] for x in i]), pa.array(n, pa.int64()), pa.array(covered, pa.int64()), pa.array(share, pa.float64()), pa.array(count, pa.int64()),
                        pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64())]))),
                    ], ["doc_id", "item_id", "n_words", "n_covered", "coverage", "n_tiles", "spans"])

    return run
