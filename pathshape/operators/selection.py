"""How many clusters: elbow, description length, consistency."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import engine
from .factorize import SparseFactor
from .kmeans import CircularKMeans
from .mixture import CNMixture, n_params

#: A drop must be so many times the one after it to be an elbow.
CLEAR = 2.0


def mdl_value(loglik: float, params: int, rows: int) -> float:
    return -loglik + params / 2 * math.log(rows)


def mdl(loglik: Column, params: Column, rows: Column) -> Column:
    """Negative log-likelihood and half the parameters' log of the rows, in nats."""
    return -loglik + params / 2 * F.ln(rows)


def best_restart(runs: DataFrame) -> DataFrame:
    """One run for each method and k: the largest likelihood, or the least objective."""
    score = F.coalesce(F.col("loglik"), -F.col("objective"))
    return runs.groupBy("method", "k").agg(F.max_by(F.struct(*[c for c in runs.columns if c not in ("method", "k")]), F.struct(score, -F.col("restart"))).alias("r")).select("method", "k", "r.*")


def best_mdl(runs: DataFrame) -> DataFrame:
    """``method, k``: the description length's choice."""
    return best_restart(runs).where("mdl IS NOT NULL").groupBy("method").agg(F.min_by("k", F.struct("mdl", "k")).alias("k"))


def elbow_scores(runs: DataFrame) -> DataFrame:
    """``method, k, objective, drop, sharpness``: how much larger each drop is than the next one."""
    own = runs.groupBy("method", "k").agg(F.min("objective").alias("objective"))
    by_k = Window.partitionBy("method").orderBy("k")
    own = own.withColumn("drop", F.lag("objective").over(by_k) - F.col("objective"))
    after = F.col("objective") - F.lead("objective").over(by_k)
    return own.withColumn("sharpness", F.when(after > 1e-12, F.col("drop") / after).when(after.isNotNull() & (F.col("drop") > 1e-12), F.lit(1e12)))


def elbow(runs: DataFrame, clear: float = CLEAR) -> DataFrame:
    """``method, k``: the sharpest bend of the least objectives, null if none is clear."""
    spread = Window.partitionBy("method")
    scored = elbow_scores(runs).withColumn("whole", F.max("objective").over(spread) - F.min("objective").over(spread))
    # a bend in the flat tail is none
    able = scored.where((F.col("sharpness").isNotNull()) & (F.col("drop") > 0.02 * F.col("whole")))
    top = able.groupBy("method").agg(F.max(F.struct("sharpness", -F.col("k"))).alias("b")).select("method", F.when(F.col("b.sharpness") >= clear, -F.col("b.col2")).cast("int").alias("k"))
    return runs.select("method").distinct().join(top, "method", "left")


def consistency(assignments: DataFrame) -> DataFrame:
    """``k, rho`` from ``path_id, k, restart, cluster``, and ``n`` where a row stands for so many paths.

    The dispersion of mean co-membership, without pairs of paths: with the
    contingency counts n_ab of two runs, ``rho = 1 + 4 / m**2 * (mean over run
    pairs of sum n_ab**2 - mean over runs of sum n_a**2)``. Labels of all runs
    make a path's signature, so the runs meet on counts of signatures.
    """
    each = F.max("n") if "n" in assignments.columns else F.lit(1)
    signature = assignments.groupBy("k", "path_id").agg(F.array_sort(F.collect_list(F.struct("restart", "cluster"))).alias("sig"), each.alias("each")).groupBy("k", "sig").agg(F.sum("each").alias("n"))
    pairs = signature.select("k", "n", F.explode("sig").alias("x"), "sig").select("k", "n", "x", F.explode("sig").alias("y"))
    cells = pairs.groupBy("k", F.col("x.restart").alias("r"), F.col("y.restart").alias("s"), F.col("x.cluster").alias("a"), F.col("y.cluster").alias("b")).agg(F.sum("n").alias("n"))
    sums = cells.groupBy("k").agg(F.sum(F.col("n") * F.col("n")).alias("both"), F.sum(F.when((F.col("r") == F.col("s")) & (F.col("a") == F.col("b")), F.col("n") * F.col("n"))).alias("own"), F.count_distinct("r").alias("runs"))
    total = signature.groupBy("k").agg(F.sum("n").alias("m"))
    m, r = F.col("m").cast("double"), F.col("runs").cast("double")
    return sums.join(total, "k").select("k", (1 + 4 / (m * m) * (F.col("both") / (r * r) - F.col("own") / r)).alias("rho"))


def comembership(assignments: DataFrame) -> DataFrame:
    """``k, i, j, together``: the share of runs in which two paths are together. All pairs: for small sets and tests."""
    runs = assignments.groupBy("k").agg(F.count_distinct("restart").alias("runs"))
    a, b = assignments.alias("a"), assignments.alias("b")
    pairs = a.join(b, F.expr("a.k = b.k AND a.restart = b.restart AND a.cluster = b.cluster")).groupBy(F.col("a.k").alias("k"), F.col("a.path_id").alias("i"), F.col("b.path_id").alias("j")).agg(F.count("*").alias("n"))
    return pairs.join(runs, "k").select("k", "i", "j", (F.col("n") / F.col("runs")).alias("together"))


#: Classes on each side of a block of the co-membership matrix.
CLASSES = 1024


def consistency_direct(assignments: DataFrame, block: int = CLASSES) -> DataFrame:
    """``k, rho`` from the co-membership matrix itself, between classes of paths that all runs label alike.

    A cell of two classes counts for all pairs of their members. Blocks of the
    matrix are made and summed in tasks, so its cells are never moved or written.
    """
    known = assignments.where("path_id IS NOT NULL AND k IS NOT NULL")
    label = F.when(F.col("restart").isNotNull() & F.col("cluster").isNotNull(), F.struct("restart", "cluster"))
    own = known.groupBy("k", "path_id").agg(F.array_sort(F.collect_list(label)).alias("sig")).groupBy("k", "sig").agg(F.count("*").alias("n"))
    sizes = own.groupBy("k").agg(F.sum("n").cast("double").alias("m"), F.ceil(F.count("*") / block).cast("int").alias("turns"))
    runs = known.groupBy("k").agg(F.count_distinct("restart").alias("runs"))
    dealt = own.join(F.broadcast(sizes), "k").withColumn("side", F.pmod(F.xxhash64("sig"), "turns").cast("int"))
    # a block and its mirror image have the same sum
    left = dealt.select("k", F.col("side").alias("i"), F.explode(F.sequence("side", F.col("turns") - 1)).alias("j"), "sig", "n")
    right = dealt.select("k", F.explode(F.sequence(F.lit(0), F.col("side"))).alias("i"), F.col("side").alias("j"), "sig", "n")

    def cells(one: pa.Table, two: pa.Table) -> pa.Table:
        names = {"k": pa.int32(), "same": pa.int64(), "pairs": pa.int64()}
        if not one.num_rows or not two.num_rows:
            return pa.table({c: pa.array([], t) for c, t in names.items()})
        sigs = one.column("sig").to_pylist() + two.column("sig").to_pylist()
        column = {x: i for i, x in enumerate(sorted({(x["restart"], x["cluster"]) for s in sigs for x in s}))}
        has = np.zeros((len(sigs), len(column)))
        for r, s in enumerate(sigs):
            for x in s:
                has[r, column[x["restart"], x["cluster"]]] += 1
        same = (has[: one.num_rows] @ has[one.num_rows :].T).astype(np.int64)
        n, m = one.column("n").to_numpy(), two.column("n").to_numpy()
        values, where = np.unique(same, return_inverse=True)
        pairs = np.zeros(len(values), np.int64)
        np.add.at(pairs, where.ravel(), np.outer(n, m).ravel())
        twice = 1 if one.column("i")[0] == one.column("j")[0] else 2
        return pa.table({"k": pa.array(np.full(len(values), one.column("k")[0].as_py()), names["k"]), "same": values, "pairs": twice * pairs})

    keys = ["k", "i", "j"]
    # new names of the columns, since both sides come from the same rows
    met = left.groupBy(*keys).cogroup(right.toDF("k", "i", "j", "sig", "n").groupBy(*keys)).applyInArrow(cells, "k int, same long, pairs long")
    shares = met.groupBy("k", "same").agg(F.sum("pairs").alias("pairs")).join(F.broadcast(runs), "k").withColumn("off", F.col("same") / F.col("runs") - 0.5)
    sums = shares.groupBy("k").agg(F.sum(4 * F.col("off") * F.col("off") * F.col("pairs")).alias("s"))
    return sums.join(F.broadcast(sizes), "k").select("k", (F.col("s") / (F.col("m") * F.col("m"))).alias("rho"))


def consistency_drop(rhos: DataFrame) -> DataFrame:
    """``k, drop``: the k after which consistency falls most."""
    by_k = Window.orderBy("k")
    drops = rhos.withColumn("drop", F.col("rho") - F.lead("rho").over(by_k)).where("drop IS NOT NULL AND k > 1")
    return drops.orderBy(F.desc("drop"), "k").limit(1).select("k", "drop")


def make(method: str, k: int, restart: int, seed: int = 42, **options) -> engine.Model:
    """A model of one of the four methods by name."""
    if method == "kmeans":
        return CircularKMeans(k, restart, seed, **options)
    if method == "factor":
        return SparseFactor(k, restart, seed, **options)
    return CNMixture(k, restart, seed, kappa=method.removeprefix("mixture_"), **options)


def sweep(shapes: DataFrame, ks: list[int], restarts: int, method: str, seed: int = 42, **options) -> tuple[DataFrame, list[engine.Model]]:
    """Fits for every k and restart in the same scans; their records and models."""
    return sweep_many(shapes, ks, restarts, (method,), seed, **options)


def sweep_many(shapes: DataFrame, ks: list[int], restarts: int, methods: tuple[str, ...], seed: int = 42, **options) -> tuple[DataFrame, list[engine.Model]]:
    """The sweeps of several methods, all in the same scans."""
    models = [make(method, k, r, seed, **options) for method in methods for k in ks for r in range(restarts)]
    data = engine.prepared(shapes).persist()
    n, d, _ = engine.counted(data)
    models = engine.fit_many(data if "rows" in data.columns else data.drop("row"), models)
    runs = engine.run_records(shapes.sparkSession, models, n, d // 2)
    data.unpersist()
    return runs, models


def labels(shapes: DataFrame, models: list[engine.Model]) -> DataFrame:
    """``path_id, k, restart, cluster, score`` under every model, and ``n`` of merged shapes."""
    spark = shapes.sparkSession
    names = spark.createDataFrame([(i, m.k, m.restart) for i, m in enumerate(models)], "model_id int, k int, restart int")
    return engine.assign(shapes, models).join(F.broadcast(names), "model_id").select("path_id", "k", "restart", "cluster", "score", *(["n"] if "rows" in shapes.columns else []))


__all__ = ["best_mdl", "best_restart", "comembership", "consistency", "consistency_direct", "consistency_drop", "elbow", "elbow_scores", "labels", "make", "mdl", "mdl_value", "n_params", "sweep", "sweep_many"]
