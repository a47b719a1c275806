"""Seeds for the clusterers beside the engine's race."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import circular as C
from .engine import blocks, prepared, uniform

#: Most rows that an oversampling step brings to the driver, as a multiple of k on average.
TIMES = 2


def seed_parallel(shapes: DataFrame, k: int, seed: int = 42, rounds: int = 5) -> np.ndarray:
    """k seeds (unit vectors) from a few passes: each keeps rows with chances in proportion to their distance, about
    ``TIMES * k`` of them, and the driver draws k of the kept ones by the rows that each stands for."""
    data = prepared(shapes).persist()
    spark = data.sparkSession
    first = data.orderBy(F.xxhash64("row"), "row").limit(1).collect()
    if not first:
        return np.empty((0, 0))
    chosen = np.array([first[0]["cs"]])
    for step in range(rounds):
        shared = spark.sparkContext.broadcast(chosen)

        def cost(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            total = 0.0
            for _, x, _ in blocks(batches):
                total += float(np.maximum(x.shape[1] / 2 - (x @ shared.value.T).max(1), 0).sum())
            yield pa.RecordBatch.from_pydict({"s": [total]})

        whole = data.mapInArrow(cost, "s double").agg(F.sum("s")).first()[0]
        if not whole or whole < 1e-9:
            break

        def keep(batches: Iterator[pa.RecordBatch], shared=shared, step=step, whole=whole) -> Iterator[pa.RecordBatch]:
            for batch, x, rows in blocks(batches):
                gap = np.maximum(x.shape[1] / 2 - (x @ shared.value.T).max(1), 0)
                won = uniform(rows, seed, step) < TIMES * k * gap / whole
                yield pa.RecordBatch.from_arrays([batch.column("row").filter(pa.array(won)), batch.column("cs").filter(pa.array(won))], ["row", "cs"])

        more = sorted(data.mapInArrow(keep, "row long, cs array<double>").collect())
        if more:
            chosen = np.concatenate([chosen, np.array([r["cs"] for r in more])])
    shared = spark.sparkContext.broadcast(chosen)

    def share(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = np.zeros(len(shared.value), np.int64)
        for _, x, _ in blocks(batches):
            n += np.bincount((x @ shared.value.T).argmax(1), minlength=len(n))
        yield pa.RecordBatch.from_pydict({"i": np.arange(len(n)), "n": n})

    weight = np.zeros(len(chosen))
    for r in data.mapInArrow(share, "i long, n long").groupBy("i").agg(F.sum("n").alias("n")).collect():
        weight[r["i"]] = r["n"]
    data.unpersist()
    out = [int(weight.argmax())]
    rng = np.random.default_rng(seed)
    while len(out) < min(k, len(chosen)):
        gap = np.maximum(chosen.shape[1] / 2 - (chosen @ chosen[out].T).max(1), 0) * weight
        if gap.sum() <= 1e-9:
            out.append(next(i for i in range(len(chosen)) if i not in out))
        else:
            out.append(int(rng.choice(len(chosen), p=gap / gap.sum())))
    return chosen[out]


def seed_native(shapes: DataFrame, k: int) -> DataFrame:
    """``step, path_id, mu``: seeds by an exponential race on portable numbers, one small aggregate a step."""
    first = shapes.orderBy("path_id").limit(1).select(F.lit(0).alias("step"), "path_id", F.col("omega").alias("mu"))
    chosen = first
    for step in range(1, k):
        gap = F.min(C.shape_distance("omega", "mu"))
        far = shapes.crossJoin(F.broadcast(chosen.select("mu"))).groupBy("path_id").agg(gap.alias("gap"), F.first("omega").alias("omega"))
        draw = -F.ln(F.greatest(C.portable_uniform("path_id", step), F.lit(1e-12)))
        best = far.where("gap > 1e-9").select("path_id", "omega", F.round(draw / F.col("gap"), 10).alias("score")).orderBy("score", "path_id").limit(1)
        chosen = chosen.unionByName(best.select(F.lit(step).alias("step"), "path_id", F.col("omega").alias("mu")))
    return chosen
