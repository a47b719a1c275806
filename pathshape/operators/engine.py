"""Many models, one scan for each round.

A model turns a block of unit vectors into a flat array of sums, and advances
on the total. Two ways run the same code: *data-parallel*, where every task
sums its rows for all unfinished models and sums are added up in two small
small shuffles; and *model-parallel*, where the rows are few enough to broadcast and
whole fits are dealt to the tasks. No row-sized state is written by either.
Equal vectors may stand together as one row with the keys of all: each counts for
as many in all sums, and draws of seeds see every key.
"""

from __future__ import annotations

import copy
import math
import pickle
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shape import unit_vectors

#: Bytes of rows that may be broadcast for the model-parallel way.
BROADCAST = 32 << 20
#: Tasks' sums meet in so many first-level groups for each model.
SALT = 32
#: Whole fits are dealt to so many tasks for each core: the longest first, every task some of each length.
TASKS = 16
#: Keys that one row of equal vectors holds, on average at most.
KEYS = 1 << 20


def mixed(x: np.ndarray) -> np.ndarray:
    x = np.asarray(x).astype(np.uint64, copy=True)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return x ^ x >> np.uint64(32)


def uniform(rows: np.ndarray, *salts: int) -> np.ndarray:
    """A number in (0, 1) for each row key, the same in whatever partition the row is."""
    x = rows.astype(np.int64).view(np.uint64)
    for s in salts:
        x = mixed(x + np.uint64((s * 0x9E3779B97F4A7C15 + 1) % (1 << 64)))
    return (mixed(x) >> np.uint64(11)).astype(np.float64) / (1 << 53) + 2.0**-54


@dataclass
class Model:
    """What all fits have: their number of clusters, rounds and whether they ended."""

    k: int
    restart: int = 0
    seed: int = 42
    max_iter: int = 200
    iters: int = 0
    done: bool = False
    converged: bool = False
    objective: float = float("nan")
    loglik: float = float("nan")
    numeric_issue: bool = False
    history: list = field(default_factory=list)
    #: What a fit on rows in memory keeps of them from round to round; None where rows come in blocks.
    held: dict | None = field(default=None, repr=False, compare=False)
    method = "model"
    #: How a fit on rows in memory wants them: 'F' has each coordinate of all rows together.
    order = "F"

    #: Flat positions that are merged by taking the larger block, as (start of key, length); the rest adds up.
    def largest_block(self) -> int | None:
        return None

    def begin(self, seeds: np.ndarray) -> None:
        raise NotImplementedError

    def partial(self, x: np.ndarray, n: np.ndarray | None = None) -> np.ndarray:
        """Sums over the rows, each of which counts ``n`` times."""
        raise NotImplementedError

    def advance(self, total: np.ndarray, rows: int) -> None:
        raise NotImplementedError

    def label(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Cluster and score of each row."""
        raise NotImplementedError

    def merge(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        cut = self.largest_block()
        if cut is None:
            return a + b
        return np.concatenate([a[:cut] + b[:cut], a[cut:] if a[cut] >= b[cut] else b[cut:]])


def prepared(shapes: DataFrame) -> DataFrame:
    """``path_id, cs, row``: unit vectors with a key for hashed draws; merged ones as they are."""
    if "rows" in shapes.columns:
        return shapes
    base = shapes if "cs" in shapes.columns else unit_vectors(shapes)
    return base.select("path_id", "cs", F.xxhash64("path_id").alias("row"))


def counted(data: DataFrame) -> tuple[int, int, int]:
    """Rows, length of their vectors and about how many different ones; merged ones count for all."""
    each = F.size("rows") if "rows" in data.columns else F.lit(1)
    r = data.agg(F.sum(each).alias("n"), F.max(F.size("cs")).alias("d"), F.approx_count_distinct(F.xxhash64("cs")).alias("kinds")).first()
    return r["n"] or 0, r["d"] or 0, r["kinds"]


def merged(data: DataFrame, rows: int) -> DataFrame:
    """``path_id, cs, row, rows``: equal vectors as one row with all their keys in order, or as several if they are very many."""
    by = [F.xxhash64("cs").alias("hash"), "cs", F.pmod("row", F.lit(max(1, math.ceil(rows / KEYS)))).alias("part")]
    own = data.groupBy(*by).agg(F.min("path_id").alias("path_id"), F.sort_array(F.collect_list("row")).alias("rows"))
    return own.select("path_id", "cs", F.col("rows")[0].alias("row"), "rows")


def merged_if_alike(shapes: DataFrame) -> DataFrame | None:
    """Merged vectors if at most half of them differ, else None."""
    if "rows" in shapes.columns:
        return None
    data = prepared(shapes)
    n, _, kinds = counted(data)
    return merged(data, n) if 2 * kinds <= n else None


def classes(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray | None, np.ndarray | None]:
    """All keys of a batch; of merged rows also the first place of each among them, and how many each has."""
    if "rows" not in batch.schema.names:
        return batch.column("row").to_numpy(zero_copy_only=False), None, None
    own = batch.column("rows")
    ends = own.offsets.to_numpy()
    return own.flatten().to_numpy(zero_copy_only=False), ends[:-1] - ends[0], np.diff(ends).astype(float)


def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    for batch in batches:
        if batch.num_rows:
            x = batch.column("cs").flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
            yield batch, x, batch.column("row").to_numpy(zero_copy_only=False)


def race_step(x: np.ndarray, rows: np.ndarray, chosen: np.ndarray, seed: int, restart: int, power: int = 1, starts: np.ndarray | None = None) -> np.ndarray:
    """Scores of an exponential race: the least one is a draw in proportion to the distance to the chosen rows.

    Merged rows run with the best of their keys, which begin at ``starts``.
    """
    u = -np.log(uniform(rows, seed, restart, len(chosen)))
    if starts is not None:
        u = np.minimum.reduceat(u, starts)
    if not len(chosen):
        return u
    gap = np.maximum(x.shape[1] / 2 - (chosen @ x.T).max(0), 0)
    gap = np.where(gap < 1e-9, 0, gap) ** power
    # rows at no distance come last, in the order of their draws
    return np.where(gap > 0, u / np.where(gap > 0, gap, 1), 1e300 + u * 1e290)


def pick_local(x: np.ndarray, rows: np.ndarray, model: Model, seeding: str, power: int, starts: np.ndarray | None = None) -> np.ndarray:
    chosen, least = np.empty((0, x.shape[1])), rows if starts is None else rows[starts]
    if seeding == "first":
        return x[: model.k]
    for step in range(model.k):
        score = race_step(x, rows, chosen if seeding == "plusplus" else np.empty((0, 0)), model.seed, model.restart if seeding == "plusplus" else model.restart * 1000 + step, power, starts)
        at = np.lexsort((least, score))[0]
        chosen = np.concatenate([chosen, x[at : at + 1]])
    return chosen


def pick_spread(data: DataFrame, models: list[Model], seeding: str, power: int) -> list[np.ndarray]:
    """Seeds of all models by one small aggregate for each step."""
    spark = data.sparkSession
    dim = len(data.select("cs").first()["cs"])
    if seeding == "first":
        rows = data.orderBy("path_id").limit(max(m.k for m in models)).collect()
        return [np.array([r["cs"] for r in rows[: m.k]]) for m in models]
    chosen = [np.empty((0, dim)) for _ in models]
    for step in range(max(m.k for m in models)):
        shared = spark.sparkContext.broadcast([(i, chosen[i], m.seed, m.restart) for i, m in enumerate(models) if m.k > step])

        def run(batches: Iterator[pa.RecordBatch], shared=shared, step=step) -> Iterator[pa.RecordBatch]:
            best: dict[int, tuple] = {}
            for batch, x, least in blocks(batches):
                rows, starts, _ = classes(batch)
                for i, got, seed, restart in shared.value:
                    score = race_step(x, rows, got if seeding == "plusplus" else np.empty((0, 0)), seed, restart if seeding == "plusplus" else restart * 1000 + step, power, starts)
                    at = np.lexsort((least, score))[0]
                    mine = (float(score[at]), int(least[at]), x[at])
                    if i not in best or mine[:2] < best[i][:2]:
                        best[i] = mine
            if best:
                yield pa.RecordBatch.from_arrays([pa.array(list(best), pa.int32()), pa.array([b[0] for b in best.values()]), pa.array([b[1] for b in best.values()], pa.int64()), pa.array([b[2] for b in best.values()], pa.list_(pa.float64()))], ["model", "score", "row", "cs"])

        won = data.mapInArrow(run, "model int, score double, row long, cs array<double>").groupBy("model").agg(F.min(F.struct("score", "row", "cs")).alias("w"))
        for r in won.collect():
            chosen[r["model"]] = np.concatenate([chosen[r["model"]], np.array([r["w"]["cs"]])])
        shared.unpersist()
    return chosen


def one_pass(data: DataFrame, models: dict[int, Model]) -> dict[int, tuple[np.ndarray, int]]:
    """Totals of all given models over all rows."""
    spark = data.sparkSession
    shared = spark.sparkContext.broadcast(models)
    out = "model int, salt int, part int, rows long, sums array<double>"

    def send(rows: dict[int, list], part: int) -> pa.RecordBatch:
        ids = list(rows)
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int32()), pa.array([part % SALT] * len(ids), pa.int32()), pa.array([part] * len(ids), pa.int32()), pa.array([rows[i][0] for i in ids], pa.int64()), pa.array([rows[i][1] for i in ids], pa.list_(pa.float64()))], ["model", "salt", "part", "rows", "sums"])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        held: dict[int, list] = {}
        for batch, x, _ in blocks(batches):
            rows, _, n = classes(batch)
            for i, m in shared.value.items():
                s = m.partial(x, n)
                held[i] = [held[i][0] + len(rows), m.merge(held[i][1], s)] if i in held else [len(rows), s]
        if held:
            yield send(held, TaskContext.get().partitionId())

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        part = 0
        for batch in batches:
            for i, salt, n, s in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(3).to_pylist(), batch.column(4), strict=True):
                s, part = s.values.to_numpy(zero_copy_only=False), salt
                held[i] = [held[i][0] + n, shared.value[i].merge(held[i][1], s)] if i in held else [n, s]
        if held:
            yield send(held, part)

    sums = data.mapInArrow(scan, out)
    first = sums.repartition(SALT, "salt").sortWithinPartitions("model", "part").mapInArrow(add, out)
    second = first.repartition(min(SALT, len(models)), "model").sortWithinPartitions("model", "part").mapInArrow(add, out)
    got = {r["model"]: (np.array(r["sums"]), r["rows"]) for r in second.collect()}
    shared.unpersist()
    return got


def fit_local(x: np.ndarray, rows: np.ndarray, model: Model, seeding: str = "plusplus", power: int = 1, seeds: np.ndarray | None = None, starts: np.ndarray | None = None) -> Model:
    """One whole fit on rows in memory; of merged rows, ``rows`` has all keys and ``starts`` where each one's begin."""
    if not len(x):
        model.done = True
        return model
    x = np.asarray(x, order=model.order)
    n = None if starts is None else np.diff(np.append(starts, len(rows))).astype(float)
    for first in model.stages():
        if first.done:
            continue
        first.begin(pick_local(x, rows, first, seeding, power, starts) if seeds is None else seeds) if not first.started() else first.resume(x)
        first.held = {}
        while not first.done:
            first.advance(first.partial(x, n), len(rows))
        first.held = None
    return model


def alike(models: list[Model]) -> list[list[int]]:
    """Places of the models that begin with one and the same fit, as a mixture with its k-means; more clusters first."""
    own: dict[object, list[int]] = {}
    for i, m in enumerate(models):
        first = m.stages()[0]
        own.setdefault(i if first.started() else repr(first), []).append(i)
    return sorted(own.values(), key=lambda at: (-models[at[0]].k, at))


def fit_alike(x: np.ndarray, rows: np.ndarray, models: list[Model], seeding: str, power: int, seeds: np.ndarray | None, starts: np.ndarray | None = None) -> list[Model]:
    """Whole fits of models that begin alike: what they share is done once."""
    if len(models) > 1 and len(x):
        first = fit_local(x, rows, copy.deepcopy(models[0].stages()[0]), seeding, power, seeds, starts)
        for m in models:
            vars(m.stages()[0]).update(vars(copy.deepcopy(first)))
    return [fit_local(x, rows, m, seeding, power, seeds, starts) for m in models]


def choose_axis(rows: int, dim: int, models: int) -> str:
    """Few rows and many models are dealt by model, all else by rows."""
    return "models" if rows * dim * 8 <= BROADCAST and models > 1 else "rows"


def fit_many(shapes: DataFrame, models: list[Model], *, seeding: str = "plusplus", power: int = 1, axis: str = "auto", seeds: np.ndarray | None = None) -> list[Model]:
    """Fit all models. ``seeding`` is 'plusplus', 'random' or 'first'; given ``seeds`` (unit vectors) serve every model.

    If at most half of the vectors differ, equal ones are merged first.
    """
    spark = shapes.sparkSession
    data = prepared(shapes)
    if axis == "auto":
        n, d, kinds = counted(data)
        if "rows" in data.columns or (2 * kinds <= n and seeding != "first"):
            data = data if "rows" in data.columns else merged(data, n)
            # the keys of all rows are moved too
            axis = choose_axis(kinds + n // max(1, d), d, len(models))
        else:
            axis = choose_axis(n, d, len(models))
    return by_models(spark, data, models, seeding, power, seeds) if axis == "models" else by_rows(data, models, seeding, power, seeds)


def by_models(spark: SparkSession, data: DataFrame, models: list[Model], seeding: str, power: int, seeds: np.ndarray | None) -> list[Model]:
    table = data.orderBy("path_id").toArrow()
    n = table.num_rows
    x = table.column("cs").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(n, -1) if n else np.empty((0, 0))
    if "rows" in data.columns and n:
        keys, starts, _ = classes(table.combine_chunks().to_batches()[0])
    else:
        keys, starts = table.column("row").to_numpy(), None
    shared = spark.sparkContext.broadcast((x, keys, starts, models))

    groups = alike(models)
    tasks = max(1, min(len(groups), TASKS * spark.sparkContext.defaultParallelism))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        x, rows, starts, all_models = shared.value
        laid = {"C": x, "F": np.asfortranarray(x)}
        for batch in batches:
            for task in batch.column(0).to_pylist():
                for own in groups[task::tasks]:
                    made = fit_alike(laid[all_models[own[0]].order], rows, [copy.deepcopy(all_models[i]) for i in own], seeding, power, seeds, starts)
                    yield pa.RecordBatch.from_pydict({"id": pa.array(own, pa.int64()), "state": pa.array([pickle.dumps(m) for m in made], pa.binary())})

    got = {r["id"]: pickle.loads(r["state"]) for r in spark.range(0, tasks, 1, tasks).mapInArrow(run, "id long, state binary").collect()}
    return [got[i] for i in range(len(models))]


def by_rows(data: DataFrame, models: list[Model], seeding: str, power: int, seeds: np.ndarray | None) -> list[Model]:
    """Round by round over all rows; ended models leave the scan. The rows are cached: every round reads them."""
    data = data.persist()
    try:
        if not data.limit(1).count():
            for m in models:
                m.done = True
            return models
        staged = [m.stages() for m in models]
        # what models share at their start is fitted once, for the first of them
        groups = {at[0]: at[1:] for at in alike(models)}
        starts = [staged[i][0] for i in groups]
        picked = [seeds] * len(starts) if seeds is not None else pick_spread(data, starts, seeding, power)
        for first, own in zip(starts, picked, strict=True):
            first.begin(own)
        open_ = {i: 0 for i in groups}
        while open_:
            for i, (total, rows) in one_pass(data, {i: staged[i][j] for i, j in open_.items()}).items():
                staged[i][open_[i]].advance(total, rows)
            ended = [i for i, j in open_.items() if staged[i][j].done]
            for i in [i for i in ended if open_[i] == 0]:
                for other in groups[i]:
                    vars(staged[other][0]).update(vars(copy.deepcopy(staged[i][0])))
                    open_[other] = 0
                    ended.append(other)
            for i in ended:
                open_[i] += 1
                if open_[i] == len(staged[i]):
                    del open_[i]
                else:
                    staged[i][open_[i]].resume(None)
    finally:
        data.unpersist()
    return models


def assign(shapes: DataFrame, models: Model | list[Model]) -> DataFrame:
    """``path_id, model_id, cluster, score`` of every shape under each model, in one scan; of merged shapes also ``n``, how many they are."""
    own = models if isinstance(models, list) else [models]
    data = prepared(shapes)
    shared = data.sparkSession.sparkContext.broadcast(own)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, x, _ in blocks(batches):
            for i, m in enumerate(shared.value):
                cluster, score = m.label(x)
                told = {"path_id": batch.column(0), "model_id": pa.array([i] * len(x), pa.int32()), "cluster": pa.array(cluster.astype(np.int32)), "score": pa.array(score.astype(float))}
                yield pa.RecordBatch.from_pydict(told | ({} if (n := classes(batch)[2]) is None else {"n": pa.array(n.astype(np.int64))}))

    kind = dict(data.dtypes)["path_id"]
    return data.mapInArrow(run, f"path_id {kind}, model_id int, cluster int, score double" + (", n long" if "rows" in data.columns else ""))


RUNS = "model_id int, method string, k int, restart int, iters int, objective double, loglik double, mdl double, converged boolean, numeric_issue boolean"


def run_records(spark: SparkSession, models: list[Model], rows: int, dim: int) -> DataFrame:
    """One row for each fit: what the selection criteria read."""
    from .selection import mdl_value

    def record(i: int, m: Model) -> tuple:
        number = lambda v: None if np.isnan(v) else float(v)
        length = mdl_value(m.loglik, m.n_params(dim), rows) if hasattr(m, "n_params") and not np.isnan(m.loglik) else None
        return i, m.method, m.k, m.restart, m.iters, number(m.objective), number(m.loglik), length, m.converged, m.numeric_issue

    return spark.createDataFrame([record(i, m) for i, m in enumerate(models)], RUNS)
