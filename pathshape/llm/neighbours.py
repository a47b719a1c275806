"""Approximate nearest neighbours by balanced posting lists.

A bounded sample is halved again and again, each time at the median between
two means, so lists are alike in size. Their centres stand in a graph in each
worker's memory, and a beam search there finds a vector's nearest centres. A
vector near a boundary goes into several lists, unless one that it is in
already lies between. A query reads the lists whose centres are at most
``ratio`` times as far as the nearest one, so how many it reads follows from
where it stands; the ratio is measured on the sample's own neighbours.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import settled, work_folder

#: Most vectors that the centres are fitted on, the ones of least id hash, and most bytes of them as doubles.
SAMPLE, SAMPLE_BYTES = 1 << 15, 32 << 20
#: Vectors that a list has on average before replication.
LIST = 128
#: Most centres, so that the graph fits any worker, and vectors of the sample for each; from a million vectors on lists grow.
CENTRES, SEEN = 8192, 4
#: Lists that a vector may be in, and how much farther than its nearest centre theirs may be.
COPIES, CLOSURE = 4, 1.12
#: The share of a sample's neighbours that the ratio must reach, and how many of its vectors are asked.
TARGET, TRIALS = 0.97, 256
#: Links of a centre in the graph, and places of the beam.
LINKS, BEAM = 24, 48
#: A query's nearest lists, which are read first: later ones need only give what beats the k-th score found there.
NEAR = 8
#: Bytes of a block's rows as doubles, and of the scores held while queries meet them.
BLOCK_BYTES, MEET_BYTES = 8 << 20, 16 << 20
#: Queries whose lists are chosen at once, and rows sent to blocks in one batch.
CHOSEN, SENT = 256, 4096
#: Queries of these that walk the graph before the others.
PROBED = 8


@dataclass(frozen=True)
class Centres:
    """List centres and the graph between them."""

    points: np.ndarray
    links: np.ndarray

    @classmethod
    def fitted(cls, sample: np.ndarray, lists: int) -> Centres:
        points = balanced_centres(sample, lists)
        return cls(points, linked(points))

    def search(self, queries: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
        """Each query's nearest centres and squared distances, nearest first, by best-first search on the graph."""
        c = len(self.points)
        beam = min(beam, c)
        norms = (self.points**2).sum(1)
        if beam == c:
            far = np.maximum((queries**2).sum(1)[:, None] + norms - 2 * queries @ self.points.T, 0)
            near = np.argsort(far, axis=1, kind="stable")
            return near, np.take_along_axis(far, near, 1)
        ids, dist = [], []
        for at in range(0, len(queries), 512):
            q = queries[at : at + 512]
            n = len(q)
            own = (q**2).sum(1)
            rows = np.arange(n)[:, None]
            start = np.linspace(0, c - 1, min(c, 16)).astype(np.int64)
            pool = np.full((n, beam), -1)
            far = np.full((n, beam), np.inf)
            seen, opened = np.zeros((n, c + 1), bool), np.zeros((n, c + 1), bool)
            opened[:, c] = True
            fresh = np.broadcast_to(start, (n, len(start)))
            while fresh.shape[1]:
                fresh = np.where(np.take_along_axis(seen, fresh, 1), c, fresh)
                fresh.sort(axis=1)
                fresh[:, 1:][fresh[:, 1:] == fresh[:, :-1]] = c
                seen[rows, fresh] = True
                near = np.minimum(fresh, c - 1)
                d = own[:, None] + norms[near] - 2 * np.einsum("ijk,ik->ij", self.points[near], q)
                d[fresh == c] = np.inf
                pool, far = np.concatenate([pool, np.where(fresh == c, -1, fresh)], 1), np.concatenate([far, d], 1)
                keep = np.argsort(far, axis=1, kind="stable")[:, :beam]
                pool, far = np.take_along_axis(pool, keep, 1), np.take_along_axis(far, keep, 1)
                # open the nearest few that aren't yet
                name = np.where(pool < 0, c, pool)
                shut = np.take_along_axis(opened, name, 1)
                turn = np.argsort(shut, axis=1, kind="stable")[:, :4]
                pick = np.where(np.take_along_axis(shut, turn, 1), c, np.take_along_axis(name, turn, 1))
                if (pick == c).all():
                    break
                opened[rows, pick] = True
                fresh = np.where((pick == c)[:, :, None], c, self.links[np.minimum(pick, c - 1)]).reshape(n, -1)
            ids.append(pool)
            dist.append(np.maximum(far, 0))
        return (np.concatenate(ids), np.concatenate(dist)) if ids else (np.empty((0, beam), np.int64), np.empty((0, beam)))

    def lists_of(self, vectors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """``row, list`` of each vector's lists: within CLOSURE of the nearest, none behind a list it is in."""
        ids, dist = self.search(vectors, max(16, 2 * COPIES))
        take = np.zeros(ids.shape, bool)
        take[:, 0] = ids[:, 0] >= 0
        for j in range(1, ids.shape[1]):
            close = (ids[:, j] >= 0) & (dist[:, j] <= CLOSURE**2 * dist[:, 0]) & (take.sum(1) < COPIES)
            for i in range(j):
                rows = np.flatnonzero(close & take[:, i])
                between = ((self.points[ids[rows, j]] - self.points[ids[rows, i]]) ** 2).sum(1) < 0.25 * dist[rows, j]
                close[rows[between]] = False
            take[:, j] = close
        row, place = np.nonzero(take)
        return row, ids[row, place]

    def lists_for(self, queries: np.ndarray, ratio: float) -> tuple[np.ndarray, np.ndarray]:
        """``row, list`` of the lists that each query reads, the NEAR nearest at least: a beam that all pass is doubled.

        Beyond some hundred centres, or where a few queries pass the beam, comparing all is cheaper than walking the graph.
        """
        beam = BEAM
        if len(queries) > PROBED and self.passed(queries[:PROBED], ratio, beam)[0]:
            beam = len(self.points)
        while True:
            wide, ids, take = self.passed(queries, ratio, beam)
            if beam >= len(self.points) or not wide:
                row, place = np.nonzero(take)
                return row, ids[row, place]
            beam = 2 * beam if 16 * beam < len(self.points) else len(self.points)

    def passed(self, queries: np.ndarray, ratio: float, beam: int) -> tuple[bool, np.ndarray, np.ndarray]:
        """Whether some query's whole beam is within the ratio, the beams, and which of their centres are."""
        ids, dist = self.search(queries, beam)
        take = (ids >= 0) & (dist <= ratio**2 * dist[:, :1] + 1e-12)
        wide = bool(take[:, -1].any())
        take[:, :NEAR] = ids[:, :NEAR] >= 0
        return wide, ids, take


def calibrated(centres: Centres, sample: np.ndarray, k: int, target: float = TARGET) -> float:
    """The distance ratio within which the lists of ``target`` of the neighbours are, for some of the sample's own vectors."""
    asked = sample[:: max(1, len(sample) // TRIALS)][:TRIALS]
    close = sample @ asked.T
    near = np.argsort(-close, axis=0, kind="stable")[1 : k + 1].T
    if not near.size:
        return 1.0
    row, lists = centres.lists_of(sample[near.ravel()])
    far = np.sqrt(np.maximum(((asked[row // near.shape[1]] - centres.points[lists]) ** 2).sum(1), 0))
    least = np.full(near.size, np.inf)
    np.minimum.at(least, row, far)
    first = np.sqrt(centres.search(asked, BEAM)[1][:, 0])
    return float(max(1.0, np.quantile(least / np.maximum(np.repeat(first, near.shape[1]), 1e-12), target)))


def balanced_centres(sample: np.ndarray, lists: int, rounds: int = 6) -> np.ndarray:
    """Means of a sample cut into about ``lists`` equal parts by halving."""
    parts, ready = [np.arange(len(sample))], []
    size = max(1.0, len(sample) / max(1, lists))
    while parts:
        own = parts.pop()
        if len(own) < 1.5 * size or len(own) < 2:
            ready.append(own)
            continue
        x = sample[own]
        axis = x[int(np.argmax(((x - x.mean(0)) ** 2).sum(1)))] - x.mean(0)
        for _ in range(rounds):
            side = x @ axis
            half = np.zeros(len(own), bool)
            half[np.argsort(side, kind="stable")[len(own) // 2 :]] = True
            axis = x[half].mean(0) - x[~half].mean(0)
        parts += [own[half], own[~half]]
    return np.stack([sample[p].mean(0) for p in ready])


def linked(points: np.ndarray, links: int = LINKS) -> np.ndarray:
    """Each centre's nearest ones, and a few spread over all so that every one is reached."""
    c = len(points)
    norms = (points**2).sum(1)
    out = np.empty((c, min(links, c) + 3), np.int64)
    for at in range(0, c, 1024):
        rows = np.arange(at, min(c, at + 1024))
        d = norms[None, :] + norms[rows, None] - 2 * points[rows] @ points.T
        out[rows, : min(links, c)] = np.argsort(d, axis=1, kind="stable")[:, : min(links, c)]
    step = np.arange(c)
    for k in range(3):  # a ring and two long strides
        out[:, -1 - k] = (step + [1, max(1, c // 7), max(1, c // 3)][k]) % c
    return out


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """``vec_id, v`` of the rows that take part."""
    given = vectors.schema[vector_col].dataType.simpleString()
    v = F.col(vector_col) if given == "array<float>" else F.col(vector_col).cast("array<double>")
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).where("vec_id IS NOT NULL AND v IS NOT NULL")
    return rows.where(~F.exists("v", bad) & F.exists("v", lambda x: x != 0))


def matrix(column: pa.Array, dim: int) -> np.ndarray:
    flat = column.flatten() if isinstance(column, pa.ListArray) else column.combine_chunks().flatten()
    return flat.to_numpy(zero_copy_only=False).astype(np.float64, copy=False).reshape(-1, dim)


def unit(x: np.ndarray) -> np.ndarray:
    big = np.abs(x).max(1, keepdims=True)
    x = x / np.where(big > 0, big, 1)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def cosines(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Cosine of each row with one vector or its own, summed the same way wherever the rows stand."""
    q = np.atleast_2d(q)
    x, q = x / np.abs(x).max(1, keepdims=True), q / np.abs(q).max(1, keepdims=True)
    return np.clip((x * q).sum(1) / (np.sqrt((x * x).sum(1)) * np.sqrt((q * q).sum(1))), -1, 1)


def best_ids(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the best ``k`` ids, each once by its best score, ties to the smaller id."""
    order = np.lexsort((ids, -scores))
    first = np.unique(ids[order], return_index=True)[1]
    return order[np.sort(first)[:k]]


def nearest(vectors: DataFrame, *, every: int = 50, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", ratio: float | None = None, lists: int | None = None, uri: str | None = None) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` nearest found by cosine, ties to the smaller id.

    Queries are the rows whose id is divisible by ``every``, candidates all rows
    of another id. Null, zero and non-finite vectors take no part, nor do vectors
    of another length than the most frequent (of these the largest); rows of one id count once,
    with their best score; an empty table gives no rows. Lists and queries meet
    in blocks of bounded size, so a list with very many rows is dealt to many
    tasks. A query that finds fewer than ``k`` reads all lists.
    """
    spark = vectors.sparkSession
    at = uri or work_folder(spark, "neighbours")
    rows = usable(vectors, id_col, vector_col)
    shape = rows.groupBy(F.size("v").alias("dim")).count().orderBy(F.desc("count"), F.desc("dim")).limit(1).collect()
    result = "query_id long, rank int, vec_id long, score double"
    if not shape:
        return spark.createDataFrame([], result)
    dim, total = shape[0]["dim"], shape[0]["count"]
    rows = rows.where(F.size("v") == dim)
    some = unit(matrix(least_hashes(rows, max(1, min(SAMPLE, SAMPLE_BYTES // (8 * dim))), total), dim))
    centres = Centres.fitted(some, lists or int(min(CENTRES, max(1, total // LIST), max(1, len(some) // SEEN))))
    ratio = calibrated(centres, some, k) if ratio is None else ratio
    shared = spark.sparkContext.broadcast(centres)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, own = shared.value.lists_of(unit(matrix(batch.column(1), dim)))
            yield pa.RecordBatch.from_arrays([pa.array(own.astype(np.int32)), *(c.take(pa.array(row)) for c in batch.columns)], ["list", "vec_id", "v"])

    index = settled(rows.mapInArrow(place, f"list int, vec_id long, v {rows.schema['v'].dataType.simpleString()}"), f"{at}/index")
    asked = rows.where(F.col("vec_id") % every == 0)
    first = settled(best_of(read_lists(index, asked.withColumn("least", F.lit(-2.0)), shared, dim, ratio, k, 0, NEAR, f"{at}/met-1"), k), f"{at}/first")
    least = first.where(F.col("rank") == k).select(F.col("query_id").alias("vec_id"), F.col("score").alias("least"))
    rest = asked.join(least, "vec_id", "left").withColumn("least", F.coalesce("least", F.lit(-2.0)))
    later = read_lists(index, rest, shared, dim, ratio, k, NEAR, None, f"{at}/met-2")
    found = settled(best_of(first.select("query_id", "vec_id", "score").unionByName(later), k), f"{at}/found")
    # all rows of other ids, if there are fewer than k
    enough = min(k, rows.select("vec_id").distinct().limit(k + 1).count() - 1)
    short = asked.select("vec_id").distinct().join(found.groupBy(F.col("query_id").alias("vec_id")).agg(F.count_distinct("rank").alias("n")), "vec_id", "left").where(F.coalesce("n", F.lit(0)) < enough).select("vec_id")
    if enough > 0 and short.limit(1).count():
        rest = asked.join(short, "vec_id", "left_semi").withColumn("least", F.lit(-2.0))
        found = found.join(short.withColumnRenamed("vec_id", "query_id"), "query_id", "left_anti").unionByName(best_of(read_lists(index, rest, shared, dim, float("inf"), k, 0, None, f"{at}/met-3"), k))
    return found.select("query_id", "rank", "vec_id", "score")


def least_hashes(rows: DataFrame, n: int, total: int) -> pa.ChunkedArray:
    """Vectors of the ``n`` least id hashes; rows with clearly larger ones aren't sorted."""
    own = rows.withColumn("h", F.xxhash64("vec_id"))
    take = lambda d: d.orderBy("h", "vec_id").limit(n).select("v").toArrow().column("v")
    if total > 4 * n:
        out = take(own.where(F.col("h") < int(-(2**63) + 2**64 * 1.5 * n / total)))
        if len(out) == n:
            return out
    return take(own)


def best_of(met: DataFrame, k: int) -> DataFrame:
    """Each query's best rows, ties to the smaller id."""
    once = met.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return once.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def read_lists(index: DataFrame, asked: DataFrame, shared, dim: int, ratio: float, k: int, begin: int, end: int | None, uri: str) -> DataFrame:
    """Let queries (``vec_id, v, least``) meet their chosen lists from the ``begin``-th to before the ``end``-th nearest, in blocks.

    A block is some neighbouring lists, or a part of a list with very many rows.
    A query goes to a block once, with the names of its lists there, however
    many they are. Gives each block's best ``k`` rows of a query that don't fall
    below ``least``.
    """
    kind = index.schema["v"].dataType.simpleString()
    # one row for each list, of which there are at most CENTRES
    rows_in = sorted((r["list"], r["n"]) for r in index.groupBy("list").agg(F.count("*").alias("n")).collect())
    blocks, parts = packed(rows_in, min(max(256, BLOCK_BYTES // (8 * dim)), max(1024, sum(n for _, n in rows_in) // 48)), len(shared.value.points))
    turns = max(1, -(-asked.count() // max(256, BLOCK_BYTES // (4 * dim))))

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, CHOSEN):
                batch = whole.slice(at, CHOSEN)
                q = unit(matrix(batch.column(1), dim))
                if np.isinf(ratio):
                    n = len(shared.value.points)
                    row, own = np.repeat(np.arange(len(q)), n), np.tile(np.arange(n), len(q))
                else:
                    row, own = shared.value.lists_for(q, ratio)
                # each row's lists stand together, nearest first
                place = np.arange(len(row)) - np.searchsorted(row, row)
                some = (place >= begin) & (place < (len(row) if end is None else end)) & (blocks[own] >= 0)
                row, own = row[some], own[some]
                order = np.lexsort((own, blocks[own], row))
                row, own = row[order], own[order]
                new = np.flatnonzero(np.concatenate([[True], (row[1:] != row[:-1]) | (blocks[own[1:]] != blocks[own[:-1]])])) if len(row) else np.empty(0, np.int64)
                ends = np.append(new, len(row)).astype(np.int32)
                for cut in range(0, len(new), SENT):
                    first = new[cut : cut + SENT]
                    lists = pa.ListArray.from_arrays(pa.array(ends[cut : cut + len(first) + 1]), pa.array(own.astype(np.int32)))
                    yield pa.RecordBatch.from_arrays([pa.array(blocks[own[first]].astype(np.int32)), lists, *(c.take(pa.array(row[first])) for c in batch.columns)], ["block", "lists", "query_id", "q", "least"])

    theirs = asked.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"), "least").mapInArrow(choose, f"block int, lists array<int>, query_id long, q {kind}, least double")
    held = index.sparkSession.createDataFrame([(c, int(blocks[c]), parts[c]) for c, _ in rows_in] or [(-1, -1, 1)], "list int, block int, parts int")
    split = index.sparkSession.createDataFrame([(b, n) for b, n in sorted({(int(blocks[c]), parts[c]) for c, _ in rows_in})] or [(-1, 1)], "block int, parts int")
    mine = index.join(F.broadcast(held), "list").withColumn("part", F.pmod(F.xxhash64("vec_id"), "parts").cast("int"))
    theirs = theirs.join(F.broadcast(split), "block").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    mine = mine.withColumn("turn", F.explode(F.sequence(F.lit(0), F.lit(turns - 1))))
    theirs = theirs.withColumn("turn", F.pmod(F.xxhash64("query_id"), F.lit(turns)).cast("int"))

    def compare(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        if left.num_rows and right.num_rows:
            left = left.sort_by([("list", "ascending"), ("vec_id", "ascending")])
            x, q = matrix(left.column("v"), dim), matrix(right.column("q"), dim)
            own, ids = left.column("list").to_numpy(), left.column("vec_id").to_numpy()
            asking, floor = right.column("query_id").to_numpy(), right.column("least").to_numpy()
            named = right.column("lists").combine_chunks()
            who, lists = np.repeat(np.arange(len(q)), np.diff(named.offsets.to_numpy())), named.flatten().to_numpy()
            step = max(1, MEET_BYTES // (8 * len(x)))
            for at in range(0, len(q), step):
                some = (who >= at) & (who < at + step)
                out.append(met_best(x, ids, own, q[at : at + step], asking[at : at + step], floor[at : at + step], who[some] - at, lists[some], k))
        join = lambda j, t: pa.array(np.concatenate([o[j] for o in out]) if out else [], t)
        return pa.table({"query_id": join(0, pa.int64()), "vec_id": join(1, pa.int64()), "score": join(2, pa.float64())})

    keys = ["block", "part", "turn"]
    met = mine.select(*keys, "list", "vec_id", "v").groupBy(*keys).cogroup(theirs.select(*keys, "lists", "query_id", "q", "least").groupBy(*keys)).applyInArrow(compare, "query_id long, vec_id long, score double")
    return settled(met, uri)


def packed(rows_in: list[tuple[int, int]], most: int, lists: int) -> tuple[np.ndarray, dict[int, int]]:
    """Each list's block (-1 without rows) and in how many parts it stands.

    Neighbouring lists share a block of at most ``most`` rows; a longer list has one of its own, in parts.
    """
    blocks, parts, at, held = np.full(lists, -1, np.int64), {}, -1, most + 1
    for name, n in rows_in:
        if held + n > most:
            at, held = at + 1, 0
        blocks[name], parts[name] = at, max(1, -(-n // most))
        held += n
    return blocks, parts


def met_best(x: np.ndarray, ids: np.ndarray, own: np.ndarray, q: np.ndarray, asking: np.ndarray, floor: np.ndarray, who: np.ndarray, lists: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``query, id, score`` of each query's best ``k`` ids in its lists; rows stand list by list, ``who`` reads ``lists``."""
    ux, uq = unit(x), unit(q)
    rough = np.full((len(q), len(x)), -np.inf)
    order = np.argsort(lists, kind="stable")
    who, lists = who[order], lists[order]
    begin = np.flatnonzero(np.concatenate([[True], lists[1:] != lists[:-1]])) if len(lists) else np.empty(0, np.int64)
    for a, b in zip(begin, np.append(begin[1:], len(lists)), strict=True):
        lo, hi = np.searchsorted(own, lists[a]), np.searchsorted(own, lists[a], "right")
        rough[who[a:b], lo:hi] = uq[who[a:b]] @ ux[lo:hi].T
    by_id = np.argsort(ids, kind="stable")
    first, last = np.searchsorted(ids[by_id], asking), np.searchsorted(ids[by_id], asking, "right")
    for i in np.flatnonzero(last > first):
        rough[i, by_id[first[i] : last[i]]] = -np.inf
    least = floor.copy()
    able = rough >= np.maximum(least, -2)[:, None] - 1e-9
    if able.sum() > 16 * k * len(q):
        # an id counts once, by its best row
        starts = np.flatnonzero(np.concatenate([[True], ids[by_id][1:] != ids[by_id][:-1]]))
        if len(starts) > k:
            best = np.maximum.reduceat(rough[:, by_id], starts, axis=1)
            best.partition(len(starts) - k, axis=1)
            least = np.maximum(least, best[:, len(starts) - k])
            able = rough >= np.maximum(least, -2)[:, None] - 1e-9
    row, place = np.nonzero(able)
    step = max(1, MEET_BYTES // (32 * x.shape[1]))
    exact = np.concatenate([cosines(x[place[i : i + step]], q[row[i : i + step]]) for i in range(0, len(row), step)] or [np.empty(0)])
    # each query's ids once, best first, ties to the smaller id
    order = np.lexsort((-exact, ids[place], row))
    row, name, exact = row[order], ids[place[order]], exact[order]
    once = np.concatenate([[True], (row[1:] != row[:-1]) | (name[1:] != name[:-1])]) if len(row) else np.empty(0, bool)
    row, name, exact = row[once], name[once], exact[once]
    order = np.lexsort((name, -exact, row))
    row, name, exact = row[order], name[order], exact[order]
    top = np.arange(len(row)) - np.searchsorted(row, row) < k
    return asking[row[top]], name[top], exact[top]


def recall(found: DataFrame, vectors: DataFrame, *, every: int = 50, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", most: int = 200) -> float:
    """The share of true neighbours that were found, for at most ``most`` queries, by comparing all vectors."""
    spark = vectors.sparkSession
    rows = usable(vectors, id_col, vector_col)
    asked = rows.where(F.col("vec_id") % every == 0).orderBy(F.xxhash64("vec_id"), "vec_id").limit(most).toArrow()
    names, q = asked.column("vec_id").to_pylist(), [np.array(v) for v in asked.column("v").to_pylist()]
    held = spark.sparkContext.broadcast((names, q))

    def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = np.array([len(v) for v in batch.column(1)])
            for dim in np.unique(sizes).tolist():
                part = batch.filter(pa.array(sizes == dim))
                ids, x = part.column(0).to_numpy(zero_copy_only=False), matrix(part.column(1), dim)
                for name, own in zip(*held.value, strict=True):
                    if len(own) != dim or not (ids != name).any():
                        continue
                    s = np.where(ids == name, -np.inf, cosines(x, own))
                    top = best_ids(ids, s, k)
                    top = top[ids[top] != name]
                    yield pa.RecordBatch.from_pydict({"query_id": np.full(len(top), name), "vec_id": ids[top], "score": s[top]})

    truth = best_of(rows.mapInArrow(best, "query_id long, vec_id long, score double"), k).select("query_id", "vec_id")
    hit = truth.join(found.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi").count()
    return hit / max(1, truth.count())
