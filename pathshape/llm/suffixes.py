"""Removal of repeated 200-byte strings by sorted suffixes, range by range.

Sorting a suffix for every byte would move hundreds of times the corpus. Each
200-byte window instead answers to one anchor, the place of the least hash of
its 24-byte strings: equal windows have equal anchors, so only windows of
equal anchors can be equal. The windows of one anchor, a run of neighbours,
are a unit. Then

* units whose anchor string is alone in the corpus are done: nothing repeats;
* units equal as a whole repeat as a whole, one of each class goes on;
* classes that share an anchor string but differ are settled by their suffixes.
  Sampled splitters deal the suffixes, from the anchor onwards, to ranges by
  their leading bytes; each range sorts them by multikey quicksort, takes the
  common prefix of neighbours, does the same for what stands before the anchor,
  and finds which windows agree on both sides. Splitters fall between anchor
  strings, and inside one only if very many units share it; then the windows of
  a range's first and last string are compared across boundaries by digest.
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
from .shingles import mixed, odd, text_bytes

SPAN = 200
#: Bytes that choose an anchor.
GRAM = 24
#: Places of an anchor in a window.
REACH = SPAN - GRAM + 1
#: A longer text is cut into pieces of so many windows; the pieces' bytes overlap, their windows don't.
PIECE = 1 << 19
SEEDS = odd(3, 7 << 20)
BYTES = mixed(np.arange(256, dtype=np.uint64) + np.uint64(0xABCDE))
BASE = 0x9E3779B97F4A7C15


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    out = np.ones(n, np.uint64)
    k, step = 1, np.array([base % (1 << 64)], np.uint64)
    while k < n:
        m = min(k, n - k)
        out[k : k + m] = out[:m] * step
        k, step = k + m, step * step
    return out


UP, DOWN = powers(BASE, PIECE + SPAN), powers(pow(BASE, -1, 1 << 64), PIECE + SPAN)


def eight_bytes(data: np.ndarray) -> np.ndarray:
    """At each place the eight bytes from there, as one number; zeros follow the end."""
    n = len(data)
    padded = np.zeros(n + 16, np.uint8)
    padded[:n] = data
    out = np.empty(n + 8, np.uint64)
    for j in range(8):
        own = out[j::8]
        own[:] = np.frombuffer(padded, "<u8", offset=j, count=(n + 16 - j) // 8)[: len(own)]
    return out


def find_units(data: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First and last window, anchor, anchor string's hash and whole hash of each unit.

    ``ends`` holds where each text starts, and the end; no window crosses texts.
    """
    n = len(data)
    none = np.empty(0, np.int64)
    if n < SPAN:
        return none, none, none, none.view(np.uint64), none.view(np.uint64)
    words = eight_bytes(data)
    g = n - GRAM + 1
    hashes = mixed(words[:g] * SEEDS[0] + words[8 : 8 + g] * SEEDS[1] + words[16 : 16 + g] * SEEDS[2])
    least = hashes & np.uint64(0xFFFFFFFFFF000000) | np.arange(g, dtype=np.uint64)
    width = 1
    while 2 * width <= REACH:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    least = np.minimum(least[: len(least) - (REACH - width)], least[REACH - width :])
    anchor = (least & np.uint64(0xFFFFFF)).astype(np.int64)
    valid = np.zeros(len(anchor) + 1, np.int64)
    long = np.diff(ends) >= SPAN
    np.add.at(valid, ends[:-1][long], 1)
    np.add.at(valid, ends[1:][long] - SPAN + 1, -1)
    valid = np.cumsum(valid[:-1]) > 0
    turn = anchor[1:] != anchor[:-1]
    first, last = valid.copy(), valid.copy()
    first[1:] &= turn | ~valid[:-1]
    last[:-1] &= turn | ~valid[1:]
    p0, p1 = np.flatnonzero(first), np.flatnonzero(last)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(BYTES[data] * UP[:n], out=sums[1:])
    whole = mixed((sums[p1 + SPAN] - sums[p0]) * DOWN[p0] ^ (p1 - p0).astype(np.uint64))
    return p0, p1, anchor[p0], hashes[anchor[p0]], whole


def pieces(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Slices of a batch: rows, bytes, where pieces start in them (and the end), each piece's row and its offset in the text."""
    for batch in batches:
        for part in sized_slices(batch, column, PIECE):
            data, ends = text_bytes(part.column(column))
            if len(data) <= PIECE:
                yield part, data, ends, np.arange(len(part)), np.zeros(len(part), np.int64)
                continue
            for row in range(len(part)):
                own = data[ends[row] : ends[row + 1]]
                for at in range(0, max(1, len(own) - SPAN + 1), PIECE):
                    cut = own[at : at + PIECE + SPAN - 1]
                    yield part, cut, np.array([0, len(cut)]), np.array([row]), np.array([at])


def unit_rows(rows: DataFrame) -> DataFrame:
    """``row, place, gram, whole``: a unit's row key, first window and length, anchor hash and whole hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, data, ends, row, offset in pieces(batches, 1):
            p0, p1, _, gram, whole = find_units(data, ends)
            k = np.searchsorted(ends, p0, side="right") - 1
            place = (p0 - ends[k] + offset[k]) << 8 | p1 - p0
            yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(row[k])), pa.array(place, pa.int64()), pa.array(gram.view(np.int64)), pa.array(whole.view(np.int64))], ["row", "place", "gram", "whole"])

    return rows.select("row", "text").mapInArrow(run, "row long, place long, gram long, whole long")


def multikey_order(strings: np.ndarray) -> np.ndarray:
    """The sorted order of equally long strings (a matrix of bytes).

    Multikey quicksort with eight bytes as a key: one sort by the first key,
    then each run of ties by the next, until no ties are left.
    """
    n, width = strings.shape
    keys = np.zeros((n, -(-width // 8) * 8), np.uint8)
    keys[:, :width] = strings
    keys = keys.view(">u8").astype(np.uint64)
    order = np.arange(n)
    tied = np.zeros(n, np.int64)  # runs of ties, named by number
    open_ = np.arange(n)  # places in the order that still have ties
    for k in range(keys.shape[1]):
        if not len(open_):
            break
        rows = order[open_]
        key = keys[rows, k]
        turn = np.lexsort((key, tied[open_]))
        order[open_] = rows[turn]
        key, run = key[turn], tied[open_]
        fresh = np.ones(len(open_), bool)
        fresh[1:] = (key[1:] != key[:-1]) | (run[1:] != run[:-1])
        name = np.cumsum(fresh) - 1
        size = np.bincount(name)
        keep = size[name] > 1
        tied[open_] = name
        open_ = open_[keep]
    return order


def common_prefixes(strings: np.ndarray, order: np.ndarray) -> np.ndarray:
    """How many bytes each sorted string shares with the one before (0 for the first)."""
    out = np.zeros(len(order), np.int64)
    for a in range(1, len(order), 8192):
        b = min(len(order), a + 8192)
        differ = strings[order[a:b]] != strings[order[a - 1 : b - 1]]
        out[a:b] = np.where(differ.any(1), differ.argmax(1), strings.shape[1])
    return out


def padded(texts: pa.Array, width: int, reverse: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Strings as rows of a matrix, zeros behind, and their lengths."""
    _, offsets, data = texts.cast(pa.large_binary()).buffers()
    ends = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(1, np.uint8)
    size = np.diff(ends)
    lane = np.arange(width)
    out = np.zeros((len(size), width), np.uint8)
    for k in range(0, len(size), 4096):
        some = slice(k, min(len(size), k + 4096))
        at = (ends[1:][some, None] - 1 - lane) if reverse else (ends[:-1][some, None] + lane)
        out[some] = np.where(lane < size[some, None], raw[np.clip(at, 0, len(raw) - 1)], 0)
    return out, size


def settle_range(right: pa.Array, left: pa.Array, edge_rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[tuple[np.ndarray, np.ndarray, np.ndarray]]]:
    """Windows of a range's units that another unit there has as well, as (unit, bytes before the anchor).

    Also the windows of ``edge_rows`` units to compare with other ranges: unit,
    bytes before the anchor, whether it is repeated here; one of equal windows.
    """
    r, nr = padded(right, SPAN)
    l, nl = padded(left, REACH - 1, reverse=True)
    n = len(r)
    ro, lo = multikey_order(r), multikey_order(l)
    rp, lp = common_prefixes(r, ro), common_prefixes(l, lo)
    found_unit, found_at, edges = [], [], []
    rid, lid = np.empty(n, np.int64), np.empty(n, np.int64)
    for o in range(REACH):
        have = np.flatnonzero((nl >= o) & (nr >= SPAN - o))
        if not len(have):
            continue
        rid[ro] = np.cumsum(rp < SPAN - o)
        lid[lo] = np.cumsum(lp < o) if o else 0
        name = rid[have] * (n + 1) + lid[have]
        _, first, back, count = np.unique(name, return_index=True, return_inverse=True, return_counts=True)
        many = count[back] > 1
        found_unit.append(have[many])
        found_at.append(np.full(int(many.sum()), o))
        lone = np.zeros(len(have), bool)
        lone[first] = True
        lone &= edge_rows[have]
        if lone.any():
            edges.append((have[lone], np.full(int(lone.sum()), o), many[lone]))
    join = lambda x: np.concatenate(x) if x else np.empty(0, np.int64)
    return join(found_unit), join(found_at), edges


SETTLED = "row long, start long, more long, edge1 long, edge2 long, lone boolean"
#: Units of one anchor string up to which its suffixes stay in one range. More are cut by splitters.
CROWD = 20_000
#: Suffixes that a task sorts at once, unless one anchor string has more.
SORTED = 16_000


def window_runs(unit: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Neighbouring windows of one unit as runs: unit, first window, windows after it."""
    order = np.lexsort((start, unit))
    unit, start = unit[order], start[order]
    new = np.ones(len(unit), bool)
    new[1:] = (unit[1:] != unit[:-1]) | (start[1:] != start[:-1] + 1)
    first = np.flatnonzero(new)
    return unit[first], start[first], np.diff(first, append=len(unit)) - 1


def compare_suffixes(contexts: DataFrame) -> DataFrame:
    """Sort each range's suffixes; gives repeated windows, and windows to compare across boundaries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size, opened_range = 0, True
        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size >= SORTED:
                # the last anchor string's units wait for the rest of their group
                table = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                lead = [x.as_py()[:GRAM] for x in table.column("right")]
                cut = len(lead)
                while cut and lead[cut - 1] == lead[-1]:
                    cut -= 1
                if cut:
                    yield from settle(table.slice(0, cut), opened_range, False)
                    held, size, opened_range = [table.slice(cut)], len(lead) - cut, False
        if size:
            yield from settle(pa.Table.from_batches(held).combine_chunks().to_batches()[0], opened_range, True)

    def settle(table: pa.RecordBatch, begins: bool, ends: bool) -> Iterator[pa.RecordBatch]:
        right, left = table.column("right"), table.column("left")
        lead = np.array([x.as_py()[:GRAM] for x in right], dtype=object)
        edge = np.zeros(len(lead), bool)
        if begins:
            edge |= lead == lead[0]
        if ends:
            edge |= lead == lead[-1]
        edge &= table.column("crowded").to_numpy(zero_copy_only=False)
        unit, at, edges = settle_range(right, left, edge)
        row, anchor, alone = (table.column(c).to_numpy(zero_copy_only=False) for c in ("row", "anchor", "alone"))
        mine = alone[unit]
        if mine.any():
            own, start, more = window_runs(unit[mine], anchor[unit[mine]] - at[mine])
            k = len(own)
            yield pa.RecordBatch.from_arrays([pa.array(row[own]), pa.array(start), pa.array(more), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.bool_())], ["row", "start", "more", "edge1", "edge2", "lone"])
        for who, o, many in edges:
            names = []
            for i, before in zip(who.tolist(), o.tolist(), strict=True):
                l, r = left[i].as_py(), right[i].as_py()
                window = l[len(l) - before :] + r[: SPAN - before]
                names.append(hashlib.blake2b(window, digest_size=16).digest())
            both = np.frombuffer(b"".join(names), "<i8").reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([pa.array(row[who]), pa.array(anchor[who] - o), pa.array(np.zeros(len(who), np.int64)), pa.array(both[:, 0].copy()), pa.array(both[:, 1].copy()), pa.array(alone[who] & ~many)], ["row", "start", "more", "edge1", "edge2", "lone"])

    return contexts.mapInArrow(run, SETTLED)


def unit_contexts(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """``row, place, anchor, alone, crowded, left, right`` of the wanted units (``row, place, alone, crowded``), read from their texts."""
    by_row = wanted.groupBy("row").agg(F.collect_list(F.struct("place", "alone", "crowded")).alias("want"))
    joined = rows.join(by_row, "row")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, data, ends, row, offset in pieces([batch], 1):
                p0, p1, anchor, _, _ = find_units(data, ends)
                k = np.searchsorted(ends, p0, side="right") - 1
                place = (p0 - ends[k] + offset[k]) << 8 | p1 - p0
                out: dict[str, list] = {"row": [], "place": [], "anchor": [], "alone": [], "crowded": [], "left": [], "right": []}
                keys = part.column(0).to_pylist()
                raw = data.tobytes()
                bounds = np.searchsorted(k, np.arange(len(row) + 1))
                for j, i in enumerate(row.tolist()):
                    want = {w["place"]: w for w in part.column(2)[i].as_py()}
                    for u in range(int(bounds[j]), int(bounds[j + 1])):
                        if (w := want.get(int(place[u]))) is not None:
                            a = int(anchor[u])
                            out["row"].append(keys[i])
                            out["place"].append(w["place"])
                            out["anchor"].append(a - int(ends[j]) + int(offset[j]))
                            out["alone"].append(w["alone"])
                            out["crowded"].append(w["crowded"])
                            out["left"].append(raw[int(p0[u]) : a])
                            out["right"].append(raw[a : int(p1[u]) + SPAN])
                if out["row"]:
                    yield pa.RecordBatch.from_pydict(out, pa.schema([("row", pa.int64()), ("place", pa.int64()), ("anchor", pa.int64()), ("alone", pa.bool_()), ("crowded", pa.bool_()), ("left", pa.binary()), ("right", pa.binary())]))

    return joined.select("row", "text", "want").mapInArrow(run, "row long, place long, anchor long, alone boolean, crowded boolean, left binary, right binary")


def repeated_spans(rows: DataFrame, uri: str) -> DataFrame:
    """``row, runs``: for each row with repeats, runs of repeated windows as ``start, more`` (windows after the first)."""
    spark = rows.sparkSession
    units = unit_rows(rows)
    shared = units.groupBy("gram").agg(F.count("*").alias("c"), F.min("whole").alias("x"), F.max("whole").alias("y")).where("c > 1").select("gram", (F.col("x") != F.col("y")).alias("mixed"), (F.col("c") > CROWD).alias("crowded"))
    # written first, so that the join's parts need not be whole and Spark can split a very common anchor string
    kept = settled(units.join(settled(shared, f"{uri}/shared"), "gram"), f"{uri}/kept")
    released(spark)
    classes = kept.groupBy("gram", "whole").agg(F.count("*").alias("c"), F.min(F.struct("row", "place")).alias("one"))
    marked = kept.join(classes, ["gram", "whole"]).select("row", "place", "mixed", "crowded", (F.col("c") > 1).alias("full"), (F.struct("row", "place") == F.col("one")).alias("speaks"))
    marked = settled(marked, f"{uri}/marked")
    released(spark)
    wanted = marked.where("mixed AND speaks").select("row", "place", (~F.col("full")).alias("alone"), "crowded").distinct()
    # a piece's end cuts the windows of one anchor into two units, so a unit is named by its place
    contexts = settled(unit_contexts(rows, wanted).dropDuplicates(["row", "place"]).drop("place"), f"{uri}/contexts")
    released(spark)
    order = [F.substring("right", 1, GRAM), F.when(F.col("crowded"), F.col("right")), F.when(F.col("crowded"), F.col("left"))]
    dealt = contexts.repartitionByRange(*order).sortWithinPartitions("right")
    compared = settled(compare_suffixes(dealt), f"{uri}/compared")
    released(spark)
    edges = compared.where("edge1 IS NOT NULL")
    again = edges.groupBy("edge1", "edge2").agg(F.count("*").alias("c")).where("c > 1").select("edge1", "edge2")
    crossed = edges.where("lone").join(again, ["edge1", "edge2"], "left_semi").select("row", "start", "more")
    inside = compared.where("edge1 IS NULL").select("row", "start", "more")
    whole = marked.where("full").select("row", F.shiftright("place", 8).alias("start"), F.col("place").bitwiseAND(255).alias("more"))
    runs = whole.unionByName(inside).unionByName(crossed)
    return runs.groupBy("row").agg(F.collect_set(F.struct("start", "more")).alias("runs"))


def merged_spans(runs: list[dict] | None) -> list[tuple[int, int]]:
    """Maximal byte spans that the windows of all runs cover."""
    out: list[tuple[int, int]] = []
    for start, more in sorted((r["start"], r["more"]) for r in runs or []):
        end = start + more + SPAN
        if out and start <= out[-1][1]:
            out[-1] = out[-1][0], max(end, out[-1][1])
        else:
            out.append((start, end))
    return out


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows with a key of id and text, so that rows of one id keep their own texts."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.xxhash64(F.col(id_col), text).alias("row"), text.alias("text"))


def dedup_substrings(docs: DataFrame, uri: str | None = None, *, id_col: str = "doc_id", text_col: str = "text", keep: str = "digest", carry: tuple[str, ...] = ()) -> DataFrame:
    """Remove from every text each byte that a repeated 200-byte string covers.

    ``keep='digest'`` gives ``doc_id, n_bytes, n_removed, n_spans, kept_sha256``;
    ``keep='text'`` gives ``doc_id``, the columns of ``carry``, ``text`` (what is left; a
    character that is cut goes) and ``spans`` (start and end in bytes). Repeats count
    within a text and over texts; every occurrence goes. A null text is empty;
    rows of one id keep their own texts; repeated rows repeat each other; an
    empty table gives no rows; other columns are ignored.
    """
    at = uri or work_folder(docs.sparkSession, "suffixes")
    runs = settled(repeated_spans(keyed(docs, id_col, text_col), at), f"{at}/runs")
    released(docs.sparkSession)
    text = F.coalesce(F.col(text_col), F.lit(""))
    types = dict(docs.dtypes)
    held = [f"carried_{k}" for k in range(len(carry))]
    rows = docs.select(F.xxhash64(F.col(id_col), text).alias("row"), F.col(id_col).alias("doc_id"), text.alias("text"), *(F.col(c).alias(h) for c, h in zip(carry, held, strict=True))).join(runs, "row", "left")
    extra = "".join(f", {h} {types[c]}" for c, h in zip(carry, held, strict=True))
    out = f"doc_id {types[id_col]}" + (", n_bytes long, n_removed long, n_spans long, kept_sha256 string" if keep == "digest" else f"{extra}, text string, spans array<struct<start:long,end:long>>")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in sized_slices(batch, 1, 1 << 20):
                kept, spans, size = [], [], []
                for t, r in zip(part.column(1).to_pylist(), part.column(2).to_pylist(), strict=True):
                    raw = t.encode()
                    own = merged_spans(r)
                    cuts = [0, *(x for s in own for x in s), len(raw)]
                    kept.append(b"".join(raw[a:b] for a, b in zip(cuts[::2], cuts[1::2], strict=True)))
                    spans.append(own)
                    size.append(len(raw))
                if keep == "digest":
                    yield pa.RecordBatch.from_arrays([part.column(0), pa.array(size, pa.int64()), pa.array([n - len(k) for n, k in zip(size, kept, strict=True)], pa.int64()), pa.array([len(s) for s in spans], pa.int64()), pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])
                else:
                    told = pa.array([[{"start": a, "end": b} for a, b in s] for s in spans], pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))
                    rest = [part.column(3 + k) for k in range(len(carry))]
                    yield pa.RecordBatch.from_arrays([part.column(0), *rest, pa.array([k.decode("utf-8", "ignore") for k in kept], pa.string()), told], ["doc_id", *held, "text", "spans"])

    made = rows.select("doc_id", "text", "runs", *held).mapInArrow(run, out)
    return made if keep == "digest" else made.select("doc_id", *(F.col(h).alias(c) for c, h in zip(carry, held, strict=True)), "text", "spans")
