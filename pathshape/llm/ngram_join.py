"""Similarity join of documents on word shingles, filtered by several token orders.

Two sets with Jaccard similarity of at least 0.8 share a token among the first
fifth (and one) of their tokens, under any order that all documents keep to.
The first order puts rare tokens first: a sketch of fixed size counts every
shingle's documents, its counts rank first, a hash settles ties. Documents meet
on its prefix, with bounds from their sizes and the token's place. The others
rank by hashes of their own. Their prefixes are longer, so that linked sets must
share a fifth of their tokens there; they are brought together next, only
candidates that meet in all of them go on, and only then whole sets move, each
once to every group of candidates that needs it.

A token with many documents makes no pairs of them all. The one of least key
leads, so tokens with the same documents have the same leader, and all others
are verified against it. Members that don't link to their leader are compared
with all members of its tokens, block by block, as products of matrices: a
block tells a spanning forest of its links, never its pairs. This finds the
components, but not each link. All links lie inside components, so in a
component with such a token they are counted afresh, in the same blocks.

Documents with equal sets are one class all the way.
"""

from __future__ import annotations

import gc
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import components
from .shared import dropped, settled, work_folder
from .shingles import mixed, odd, shingle_sets

#: Similarity of a link, in hundredths.
LINK = 80
#: Counters of the sketch.
SLOTS = 1 << 20
SLICES = 64
#: Token orders: the first makes candidates, the others filter them.
ORDERS = 3
#: A token of more documents gets leaders instead of all pairs.
MANY = 16
#: Tokens in a block of classes that are compared with another block, about; each class counts as LEAST tokens more.
BLOCK, LEAST = 1 << 19, 256
#: Rows that may be broadcast (two numbers each); more are joined by a shuffle.
SMALL = 1 << 21
#: Cells of a matrix that is counted at once.
CELLS = 1 << 23
SALTS = odd(ORDERS + 2, 1 << 30)


def released(spark: SparkSession) -> None:
    """Let Spark delete shuffle files whose frames are gone."""
    gc.collect()
    spark._jvm.System.gc()


def digest(tokens: np.ndarray) -> int:
    """A signed 64-bit name of a set."""
    with np.errstate(over="ignore"):
        total = mixed(tokens * SALTS[ORDERS]).sum(dtype=np.uint64) + np.uint64(len(tokens)) * SALTS[ORDERS + 1]
    return int(mixed(np.array([total], np.uint64)).view(np.int64)[0])


def slots_of(tokens: np.ndarray) -> np.ndarray:
    return (tokens >> np.uint64(64 - SLOTS.bit_length() + 1)).astype(np.int64)


def ranked(tokens: np.ndarray, tiers: np.ndarray, order: int) -> np.ndarray:
    """Sort keys of tokens under one order: tier, then that order's hash."""
    return tiers[slots_of(tokens)].astype(np.uint64) << np.uint64(40) | mixed(tokens ^ SALTS[order]) >> np.uint64(24)


def prefix_length(n: int) -> int:
    """Tokens of which two linked sets share one: all but four fifths, and one."""
    return n - -(-n * LINK // 100) + 1 if n else 0


def prefix(tokens: np.ndarray, tiers: np.ndarray, order: int) -> np.ndarray:
    """The first tokens of a set under an order, in that order."""
    keys = ranked(tokens, tiers, order)
    p = prefix_length(len(tokens))
    at = np.argpartition(keys, p - 1)[:p] if p < len(keys) else np.arange(len(keys))
    return tokens[at[np.argsort(keys[at])]]


def front(tokens: np.ndarray, order: int) -> np.ndarray:
    """What one of the other orders tells of a set: its size, then 32 bits of its first tokens, ascending.

    These orders rank by their hash alone, so they are independent of the first
    one. The prefix is longer by ``more_shared`` tokens, and two linked sets
    share that many more: of a set's tokens before the l-th shared one, at most
    a fifth aren't shared.
    """
    n = len(tokens)
    p = min(n, prefix_length(n) + more_shared(n))
    keys = mixed(tokens ^ SALTS[order])
    first = tokens[np.argpartition(keys, p - 1)[:p]] if p < n else tokens
    return np.concatenate([[np.uint32(min(n, 0xFFFFFFFF))], np.sort(first.astype(np.uint32))]).astype(np.uint32)


def more_shared(n: int) -> int:
    return n // 5


def doc_sets(batches: Iterator[pa.RecordBatch], column: int, limit: int = 2_000_000) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    from .bpe import sized_slices

    for batch in batches:
        for part in sized_slices(batch, column, limit):
            yield part, shingle_sets(part.column(column))


def summarise(docs: DataFrame, uri: str) -> DataFrame:
    """``doc_id, n, key`` of every row, and rows of sketch slices (``slice, counts``)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketch = np.zeros(SLOTS, np.uint32)
        for part, sets in doc_sets(batches, 1):
            if sets and (tokens := np.concatenate(sets)).size:
                sketch += np.bincount(slots_of(tokens), minlength=SLOTS).astype(np.uint32)
            n = len(sets)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([digest(s) for s in sets], pa.int64()), pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary())], ["doc_id", "n", "key", "slice", "counts"])
        if sketch.any():
            cut = sketch.reshape(SLICES, -1)
            yield pa.RecordBatch.from_arrays([pa.nulls(SLICES, pa.int64()), pa.nulls(SLICES, pa.int64()), pa.nulls(SLICES, pa.int64()), pa.array(range(SLICES), pa.int32()), pa.array([c.tobytes() for c in cut], pa.binary())], ["doc_id", "n", "key", "slice", "counts"])

    return settled(docs.mapInArrow(run, "doc_id long, n long, key long, slice int, counts binary"), f"{uri}/summary")


def sketch_tiers(summary: DataFrame) -> np.ndarray:
    """Each slot's tier: its count, without its lowest bits where the largest would take more than 24.

    The slices are summed task by task.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                got = np.frombuffer(raw.as_buffer(), np.uint32)
                sums[k] = sums[k] + got if k in sums else got.astype(np.uint64)
        for k, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([v.tobytes()], pa.binary())], ["slice", "counts"])

    rows = summary.where("slice IS NOT NULL").select("slice", "counts").mapInArrow(run, "slice int, counts binary")
    rows = rows.repartition(SLICES, "slice").mapInArrow(run_wide, "slice int, counts binary")
    counts = np.zeros((SLICES, SLOTS // SLICES), np.uint64)
    for row in rows.collect():
        counts[row["slice"]] += np.frombuffer(row["counts"], np.uint64)
    counts = counts.reshape(-1)
    return (counts >> np.uint64(max(0, int(counts.max()).bit_length() - 24))).astype(np.uint32)


def run_wide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sum slices of 64-bit counts."""
    sums: dict[int, np.ndarray] = {}
    for batch in batches:
        for k, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            got = np.frombuffer(raw.as_buffer(), np.uint64)
            sums[k] = sums[k] + got if k in sums else got
    for k, v in sums.items():
        yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([v.tobytes()], pa.binary())], ["slice", "counts"])


#: One prefix token of one class on its way to the token's bucket, which tells the rest of the token; places beyond 65,535 count as that.
POSTING = np.dtype([("token", "<u4"), ("key", "<i8"), ("n", "<u4"), ("place", "<u2")])
#: A class of a token that is known to have many.
MEMBER = np.dtype([("token", "<i8"), ("key", "<i8")])
#: Members in one packed row.
PACKED = 1 << 16


def postings(docs: DataFrame, tiers, buckets: int, many: int) -> DataFrame:
    """Prefix tokens of the first order, packed by bucket of the token: ``bucket, packed``.

    A token's name is its bucket and 32 bits; two tokens of one name only make
    more candidates. A token with over ``many`` classes in a part of a task has
    them at its members' place, buckets from ``buckets`` on that are dealt
    evenly; its own bucket gets just enough to know. So no bucket holds a large
    share of a very common token.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, task = tiers.value, TaskContext.get().partitionId()
        held: list[tuple[np.ndarray, int, int]] = []
        size = turn = 0
        seen: set[int] = set()

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal turn
            tokens = mixed(np.concatenate([f for f, _, _ in held]))
            reps = [len(f) for f, _, _ in held]
            key, n = (np.repeat(np.array([h[k] for h in held], np.int64), reps) for k in (1, 2))
            place = np.concatenate([np.minimum(np.arange(r), 65_535) for r in reps])
            name = (tokens % np.uint64(buckets)).astype(np.int64) << 32 | (tokens >> np.uint64(32)).astype(np.int64)
            order = np.lexsort((place, key, name))
            name, key, n, place = name[order], key[order], n[order], place[order]
            fresh = np.ones(len(name), bool)
            fresh[1:] = (name[1:] != name[:-1]) | (key[1:] != key[:-1])
            name, key, n, place = name[fresh], key[fresh], n[fresh], place[fresh]
            starts = np.flatnonzero(np.concatenate([[True], name[1:] != name[:-1]]))
            sizes = np.diff(starts, append=len(name))
            rank = np.arange(len(name)) - np.repeat(starts, sizes)
            crowd = np.repeat(sizes > many, sizes)
            names, packed = [], []
            if crowd.any():
                rows = np.empty(int(crowd.sum()), MEMBER)
                rows["token"], rows["key"] = name[crowd], key[crowd]
                for at in range(0, len(rows), PACKED):
                    names.append(buckets + (task * 7919 + turn) % buckets)
                    packed.append(rows[at : at + PACKED].tobytes())
                    turn += 1
                stay = ~crowd | (rank <= many)
                name, key, n, place = name[stay], key[stay], n[stay], place[stay]
            rows = np.empty(len(name), POSTING)
            rows["token"], rows["key"], rows["n"], rows["place"] = name & 0xFFFFFFFF, key, n, place
            bucket, first = np.unique(name >> 32, return_index=True)
            raw, cut = rows.tobytes(), [*first.tolist(), len(rows)]
            names += bucket.tolist()
            packed += [raw[a * POSTING.itemsize : b * POSTING.itemsize] for a, b in zip(cut, cut[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([pa.array(names, pa.int64()), pa.array(packed, pa.binary())], ["bucket", "packed"])

        for _, sets in doc_sets(batches, 1):
            for tokens in sets:
                if not len(tokens) or (key := digest(tokens)) in seen:
                    continue
                if len(seen) > 200_000:
                    seen.clear()
                seen.add(key)
                front = prefix(tokens, own, 0)
                held.append((front, key, len(tokens)))
                size += len(front)
            if size > 1_000_000:
                yield from flush()
                held.clear()
                size = 0
        if held:
            yield from flush()

    return docs.mapInArrow(run, "bucket long, packed binary")


def may_link(na: np.ndarray, pa_: np.ndarray, nb: np.ndarray, pb: np.ndarray) -> np.ndarray:
    """Bounds of sizes, and of places at the pair's first shared token."""
    small, large = np.minimum(na, nb), np.maximum(na, nb)
    need = -(-LINK * (na + nb) // (100 + LINK))
    return (100 * small >= LINK * large) & (np.minimum(na - pa_, nb - pb) >= need)


def bucket_candidates(bucket: int, rows: np.ndarray, many: int) -> Iterator[pa.RecordBatch]:
    """Pairs of a bucket's tokens, or members of tokens of many classes.

    Rows are ``token, a, b, home``: pairs have no token and the least key of
    their token's classes as home, members have only token and ``a``.
    """
    order = np.lexsort((rows["place"], rows["key"], rows["token"]))
    rows = rows[order]
    fresh = np.ones(len(rows), bool)
    fresh[1:] = (rows["token"][1:] != rows["token"][:-1]) | (rows["key"][1:] != rows["key"][:-1])
    rows = rows[fresh]
    starts = np.flatnonzero(np.concatenate([[True], rows["token"][1:] != rows["token"][:-1]])) if len(rows) else np.empty(0, np.int64)
    sizes = np.diff(starts, append=len(rows))
    n, place, key = rows["n"].astype(np.int64), rows["place"].astype(np.int64), rows["key"]
    pairs = []
    for g in np.unique(sizes[(sizes > 1) & (sizes <= many)]).tolist():
        x, y = np.triu_indices(g, 1)
        at = starts[sizes == g]
        for some in np.array_split(at, max(1, len(at) * len(x) // 1_000_000)):
            a, b, home = (some[:, None] + x).ravel(), (some[:, None] + y).ravel(), np.repeat(some, len(x))
            ok = may_link(n[a], place[a], n[b], place[b])
            pairs.append(np.unique(np.stack([key[a[ok]], key[b[ok]], key[home[ok]]], 1), axis=0))
    if pairs and len(both := np.concatenate(pairs)):
        both = both[np.lexsort((both[:, 2], both[:, 1], both[:, 0]))]
        one = np.ones(len(both), bool)
        one[1:] = (both[1:, :2] != both[:-1, :2]).any(1)
        both = both[one]
        yield pa.RecordBatch.from_arrays([pa.nulls(len(both), pa.int64()), *(pa.array(np.ascontiguousarray(both[:, k])) for k in range(3))], ["token", "a", "b", "home"])
    big = np.repeat(sizes > many, sizes)
    if big.any():
        m = rows[big]
        yield member_rows(np.int64(bucket) << 32 | m["token"].astype(np.int64), m["key"])


def member_rows(token: np.ndarray, key: np.ndarray) -> pa.RecordBatch:
    gone = pa.nulls(len(token), pa.int64())
    return pa.RecordBatch.from_arrays([pa.array(token), pa.array(np.ascontiguousarray(key)), gone, gone], ["token", "a", "b", "home"])


def meet(packed: DataFrame, buckets: int, many: int) -> DataFrame:
    """All candidates, bucket by bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = ((k, raw) for b in batches for k, raw in zip(b.column(0).to_pylist(), b.column(1), strict=True))
        for k, own in groupby(rows, key=lambda r: r[0]):
            if k < buckets:
                yield from bucket_candidates(k, np.concatenate([np.frombuffer(raw.as_buffer(), POSTING) for _, raw in own]), many)
                continue
            for _, raw in own:
                m = np.frombuffer(raw.as_buffer(), MEMBER)
                yield member_rows(m["token"].copy(), m["key"])

    return packed.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(run, "token long, a long, b long, home long")


def beside(large: DataFrame, few: DataFrame, on: str, uri: str) -> DataFrame:
    """An inner join that leaves the large side where it is if the other, counted, may be broadcast."""
    few = settled(few, uri)
    return large.join(F.broadcast(few) if few.count() <= SMALL else few, on)


def set_table(docs: DataFrame, classes: DataFrame, keys: DataFrame, uri: str) -> DataFrame:
    """The classes that some candidate names: ``key``, packed ``tokens`` (ascending), and its ``front`` in each other order.

    Repeated rows of a document repeat theirs.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, sets in doc_sets(batches, 1):
            keys = [digest(s) for s in sets]
            hit = [k for k, (w, d) in enumerate(zip(part.column(0).to_pylist(), keys, strict=True)) if w == d]
            fronts = [[front(sets[k], o).tobytes() for k in hit] for o in range(1, ORDERS)]
            yield pa.RecordBatch.from_arrays([pa.array([keys[k] for k in hit], pa.int64()), pa.array([sets[k].tobytes() for k in hit], pa.binary()), *(pa.array(f, pa.binary()) for f in fronts)], ["key", "tokens", *FRONTS])

    ids = classes.join(keys, "key").select(F.col("rep").alias("doc_id"), F.col("key").alias("want"))
    rows = beside(docs, ids, "doc_id", f"{uri}/ids").select("want", "text")
    return settled(rows.mapInArrow(run, "key long, tokens binary" + "".join(f", {f} binary" for f in FRONTS)), f"{uri}/sets")


FRONTS = [f"front{k}" for k in range(1, ORDERS)]


def paired(pairs: DataFrame, sets: DataFrame, columns: list[str], keep, uri: str) -> DataFrame:
    """The pairs (``home, a, b``) that ``keep`` accepts, given both classes' ``columns``.

    Each class's columns move once to every home that names it.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        here, held = None, {}
        for batch in batches:
            out = []
            home, a, b = (batch.column(k).to_pylist() for k in range(3))
            raw = [batch.column(3 + k) for k in range(len(columns))]
            for i in range(len(home)):
                if home[i] != here:
                    here, held = home[i], {}
                if b[i] is None:
                    held[a[i]] = [r[i].as_py() for r in raw]
                elif keep(held[a[i]], held[b[i]]):
                    out.append(i)
            yield batch.take(pa.array(out, pa.int64())).select([0, 1, 2])

    need = pairs.select("home", F.explode(F.array("a", "b")).alias("key")).distinct()
    shown = beside(sets.select("key", *columns), need, "key", uri).select("home", F.col("key").alias("a"), F.lit(None).cast("long").alias("b"), *columns)
    both = shown.unionByName(pairs.select("home", "a", "b", *(F.lit(None).cast("binary").alias(c) for c in columns)))
    return both.repartition("home").sortWithinPartitions("home", F.col("b").asc_nulls_first()).mapInArrow(run, "home long, a long, b long")


def fronts_meet(x: list, y: list) -> bool:
    """Whether the sizes allow a link and the prefixes of every other order share enough tokens."""
    for p, q in zip(x, y, strict=True):
        a, b = np.frombuffer(p, np.uint32), np.frombuffer(q, np.uint32)
        n, m = int(a[0]), int(b[0])
        if 100 * min(n, m) < LINK * max(n, m) or overlap(a[1:], b[1:]) < 1 + more_shared(min(n, m)):
            return False
    return True


def sets_link(x: list, y: list) -> bool:
    a, b = np.frombuffer(x[0], np.uint64), np.frombuffer(y[0], np.uint64)
    if 100 * min(len(a), len(b)) < LINK * max(len(a), len(b)):
        return False
    shared = overlap(a, b)
    return 100 * shared >= LINK * (len(a) + len(b) - shared)


def verified(pairs: DataFrame, sets: DataFrame, uri: str) -> DataFrame:
    """The linked ones of ``home, a, b``: those whose other prefixes meet, by their whole sets."""
    left = settled(paired(pairs, sets, FRONTS, fronts_meet, f"{uri}/met-need"), f"{uri}/met")
    return settled(paired(left, sets, ["tokens"], sets_link, f"{uri}/link-need"), f"{uri}/linked")


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Tokens that two ascending arrays share; of repeated ones each counts that the shorter has."""
    if len(a) > len(b):
        a, b = b, a
    if not len(b):
        return 0
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return int((b[at] == a).sum())


def spokes_of(members: DataFrame, classes: DataFrame, block: int) -> DataFrame:
    """``home, a, b, n``: members of crowded tokens beside their leader ``a``, a leader's many members dealt to several homes."""
    leads = members.groupBy("token").agg(F.min("a").alias("lead"))
    spokes = members.join(leads, "token").where("a <> lead").select("lead", F.col("a").alias("key")).distinct().join(classes.select("key", "n"), "key")
    parts = spokes.groupBy("lead").agg(F.ceil(F.sum(F.col("n") + LEAST) / block).alias("parts"))
    home = F.xxhash64("lead", F.pmod(F.xxhash64("key"), F.col("parts")))
    return spokes.join(parts, "lead").select(home.alias("home"), F.col("lead").alias("a"), F.col("key").alias("b"), "n")


def shared_tokens(x: list[np.ndarray], y: list[np.ndarray]) -> np.ndarray:
    """How many tokens each set of ``x`` shares with each of ``y``.

    Tokens of many sets on both sides are counted by products of matrices, the others pair by pair.
    """
    out = np.zeros((len(x), len(y)), np.float32)
    flat_x, flat_y = np.concatenate(x), np.concatenate(y)
    tokens = np.intersect1d(flat_x, flat_y)
    if not len(tokens):
        return out.astype(np.int64)

    def placed(sets: list[np.ndarray], flat: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Tokens' numbers and sets' numbers, by token, and where each token's begin."""
        own = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        at = np.minimum(np.searchsorted(tokens, flat), len(tokens) - 1)
        hit = tokens[at] == flat
        at, own = at[hit], own[hit]
        order = np.argsort(at, kind="stable")
        return at[order], own[order], np.searchsorted(at[order], np.arange(len(tokens) + 1))

    (tx, ox, sx), (ty, oy, sy) = placed(x, flat_x), placed(y, flat_y)
    pairs = np.diff(sx) * np.diff(sy)
    dense = np.flatnonzero(pairs * 64 > len(x) * len(y))
    step = max(1, CELLS // max(len(x), len(y)))
    for k in range(0, len(dense), step):
        column = np.full(len(tokens), -1)
        column[dense[k : k + step]] = np.arange(len(dense[k : k + step]))
        a, b = np.zeros((len(x), step), np.float32), np.zeros((len(y), step), np.float32)
        for m, t, o in ((a, tx, ox), (b, ty, oy)):
            some = column[t] >= 0
            m[o[some], column[t[some]]] = 1
        out += a @ b.T
    few = np.flatnonzero(pairs * 64 <= len(x) * len(y))
    total = np.cumsum(pairs[few])
    flat = out.reshape(-1)
    for part in np.split(few, np.searchsorted(total, np.arange(CELLS, total[-1], CELLS))) if len(few) else []:
        width = np.diff(sy)[part]
        n = pairs[part]
        place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        w = np.repeat(width, n)
        cell = ox[np.repeat(sx[part], n) + place // w] * len(y) + oy[np.repeat(sy[part], n) + place % w]
        cells, times = np.unique(cell, return_counts=True)
        flat[cells] += times
    return out.astype(np.int64)


def spanning(linked: np.ndarray, same: bool) -> list[tuple[int, int]]:
    """A spanning forest of the links between rows and columns (which are the same classes, if ``same``)."""
    out, rows = [], np.flatnonzero(linked.any(1))
    free_x, free_y = np.ones(linked.shape[0], bool), np.ones(linked.shape[1], bool)
    if same:
        free_y = free_x
    for root in rows.tolist():
        if not free_x[root]:
            continue
        free_x[root] = False
        open_ = [(0, root)]
        while open_:
            side, at = open_.pop()
            free = free_x if side else free_y
            new = np.flatnonzero((linked[:, at] if side else linked[at]) & free)
            free[new] = False
            out += [(k, at) if side else (at, k) for k in new.tolist()]
            open_ += [(0 if same else 1 - side, k) for k in new.tolist()]
    return out


def blockwise(named: DataFrame, sets: DataFrame, block: int, forest: bool, uri: str) -> DataFrame:
    """Compare the asking classes of each group (``group, key, n, asks``) with all its classes.

    With ``forest`` a frame ``a, b`` of links that connect what is linked, else
    ``key, n_links``, every link counted once at each end (all must ask). A
    group is dealt to blocks by its tokens, and every two blocks of which one
    asks meet in one group of rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = ((r, raw) for b in batches for r, raw in zip(zip(*(b.column(c).to_pylist() for c in range(5)), strict=True), b.column(5), strict=True))
        first, second = [], []

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(first, pa.int64()), pa.array(second, pa.int64())], ["first", "second"])

        for (_, i, j), own in groupby(rows, key=lambda r: r[0][:3]):
            held: tuple[dict, dict] = {}, {}
            for (_, _, _, at, key), raw in own:
                held[int(at != i)][key] = np.frombuffer(raw.as_buffer().to_pybytes(), np.uint64)
            x, y = (0, 0) if i == j else (0, 1)
            if not held[x] or not held[y]:
                continue
            keys = [list(h) for h in held]
            one, two = list(held[x].values()), list(held[y].values())
            shared = shared_tokens(one, two)
            linked = 100 * shared >= LINK * (np.array([len(s) for s in one])[:, None] + np.array([len(s) for s in two]) - shared)
            if i == j:
                np.fill_diagonal(linked, False)
            if forest:
                for a, b in spanning(linked, i == j):
                    first.append(keys[x][a])
                    second.append(keys[y][b])
            else:
                for side, n in ((x, linked.sum(1)), (y, linked.sum(0)))[: 1 if i == j else 2]:
                    first += keys[side]
                    second += n.tolist()
            if len(first) > 10_000:
                yield out()
                first, second = [], []
        if first:
            yield out()

    named = settled(named, f"{uri}/named")
    blocks = lambda own: F.ceil(F.sum(F.when(own, F.col("n") + LEAST)) / block).cast("int")
    sizes = named.groupBy("group").agg(blocks(F.col("asks")).alias("asking"), F.coalesce(blocks(~F.col("asks")), F.lit(0)).alias("others"), F.count("*").alias("classes")).where("classes > 1 AND asking > 0")
    dealt = named.join(sizes, "group").withColumn("block", F.when(F.col("asks"), F.pmod(F.xxhash64("key"), "asking")).otherwise(F.col("asking") + F.pmod(F.xxhash64("key"), F.greatest("others", F.lit(1)))).cast("int"))
    partner = F.sequence(F.lit(0), F.when(F.col("asks"), F.col("asking") + F.col("others") - 1).otherwise(F.col("asking") - 1))
    meets = dealt.withColumn("other", F.explode(partner)).select("group", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "key")
    shown = beside(sets.select("key", "tokens"), meets, "key", f"{uri}/meets").select("group", "i", "j", "block", "key", "tokens")
    got = shown.repartition("group", "i", "j").sortWithinPartitions("group", "i", "j").mapInArrow(run, "first long, second long")
    if forest:
        return settled(got.select(F.col("first").alias("a"), F.col("second").alias("b")), f"{uri}/forest")
    return settled(got.groupBy(F.col("first").alias("key")).agg(F.sum("second").alias("n_links")), f"{uri}/counted")


def near_duplicates(docs: DataFrame, uri: str | None = None, *, id_col: str = "doc_id", text_col: str = "text", count: bool = True, many: int = MANY, block: int = BLOCK) -> DataFrame:
    """One row for each document: ``doc_id, n_shingles, component_id, n_links``.

    ``component_id`` is the least id that links reach, ``n_links`` the number of
    different sets that the document's set is linked to; without ``count`` there
    is no ``n_links``. A null or empty text has no shingles and stands alone;
    equal texts are linked; rows of one id count as one node; a null id keeps a
    null component; other columns are ignored; an empty table gives no rows.
    """
    spark = docs.sparkSession
    at = uri or work_folder(spark, "near")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    summary = summarise(rows, at)
    tiers = spark.sparkContext.broadcast(sketch_tiers(summary))
    every = summary.where("slice IS NULL").select("doc_id", "n", "key")
    classes = settled(every.where("n > 0 AND doc_id IS NOT NULL").groupBy("key").agg(F.min("doc_id").alias("rep"), F.max("n").alias("n")), f"{at}/classes")
    buckets = 8 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = settled(meet(postings(rows.where("doc_id IS NOT NULL"), tiers, buckets, many), buckets, many), f"{at}/found")
    released(spark)
    spokes = settled(spokes_of(found.where("token IS NOT NULL").select("token", "a"), classes, block), f"{at}/spokes")
    pairs = found.where("token IS NULL").groupBy("a", "b").agg(F.min("home").alias("home"))
    checks = settled(pairs.select("home", "a", "b").unionByName(spokes.select("home", "a", "b")), f"{at}/checks")
    dropped(spark, f"{at}/found")
    sets = set_table(rows, classes, checks.select(F.explode(F.array("a", "b")).alias("key")).distinct(), at)
    released(spark)
    linked = verified(checks, sets, at)
    released(spark)
    links = linked.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    tied_sets = links
    rest = settled(spokes.join(linked.select("a", "b"), ["a", "b"], "left_anti").select(F.col("a").alias("group"), F.col("b").alias("key"), "n", F.lit(True).alias("asks")).distinct(), f"{at}/rest")
    if rest.limit(1).count():
        # the leader itself has been compared with them
        near = spokes.join(linked.select("a", "b"), ["a", "b"], "left_semi").select(F.col("a").alias("group"), F.col("b").alias("key"), "n", F.lit(False).alias("asks")).distinct()
        groups = rest.unionByName(near.join(rest.select("group").distinct(), "group", "left_semi"))
        tied_sets = links.unionByName(blockwise(groups, sets, block, True, f"{at}/rest-blocks"))
        released(spark)
    # classes become their least document, then documents of one id but different sets are tied by that id
    named = tied_sets.join(classes.select(F.col("key").alias("a"), F.col("rep").alias("ra")), "a").join(classes.select(F.col("key").alias("b"), F.col("rep").alias("rb")), "b")
    copies = every.where("n > 0").join(classes.select("key", "rep"), "key").where("doc_id <> rep").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))
    twice = every.where("n > 0").groupBy("doc_id").agg(F.count_distinct("key").alias("k")).where("k > 1").select("doc_id")
    tied = copies.join(twice, F.col("b") == F.col("doc_id"), "left_semi")
    found_components = settled(components(named.select(F.col("ra").alias("a"), F.col("rb").alias("b")).unionByName(tied), at), f"{at}/components")
    alone = F.col("n") == 0
    told = classes.drop("n").join(found_components.withColumnRenamed("node", "rep"), "rep", "left").select("key", F.coalesce("component", "rep").alias("class_component"))
    if count:
        # every link of a class outside components with crowded tokens has been verified
        placed = classes.join(found_components, F.col("rep") == F.col("node")).select(F.col("component").alias("group"), "key", "n", F.lit(True).alias("asks"))
        crowded = placed.join(spokes.select(F.explode(F.array("a", "b")).alias("key")).distinct(), "key", "left_semi").select("group").distinct()
        counted = blockwise(placed.join(crowded, "group"), sets, block, False, f"{at}/count-blocks")
        degree = links.select(F.explode(F.array("a", "b")).alias("key")).groupBy("key").agg(F.count("*").alias("n_found"))
        told = told.join(degree, "key", "left").join(counted, "key", "left").select("key", "class_component", F.coalesce("n_links", "n_found", F.lit(0)).alias("class_links"))
    out = every.join(told, "key", "left").join(found_components.select(F.col("node").alias("doc_id"), "component"), "doc_id", "left")
    own = F.when(alone, F.col("doc_id")).otherwise(F.coalesce(F.least("component", "class_component"), F.col("doc_id"))).alias("component_id")
    return out.select("doc_id", F.col("n").alias("n_shingles"), own, *([F.when(alone, F.lit(0)).otherwise(F.col("class_links")).alias("n_links")] if count else []))
