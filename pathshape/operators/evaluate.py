"""Measures of a labelling against the truth, from contingency counts."""

from __future__ import annotations

from itertools import permutations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def contingency(assigned: DataFrame, truth: DataFrame, by: list[str] | None = None) -> DataFrame:
    """``by..., label, cluster, n``."""
    return assigned.join(truth, "path_id").groupBy(*(by or []), "label", "cluster").agg(F.count("*").alias("n"))


def exact_recovery(assigned: DataFrame, truth: DataFrame, by: list[str]) -> DataFrame:
    """``by..., exact``: whether the partitions are equal, one filled cell in each row and column."""
    cells = contingency(assigned, truth, by)
    return cells.groupBy(*by).agg(((F.count("*") == F.count_distinct("label")) & (F.count("*") == F.count_distinct("cluster"))).alias("exact"))


def recovery_rate(assigned: DataFrame, truth: DataFrame, trial: str = "restart", by: list[str] | None = None) -> DataFrame:
    """``by..., trials, percent`` of exact recovery."""
    own = by or []
    return exact_recovery(assigned, truth, [*own, trial]).groupBy(*own).agg(F.count("*").alias("trials"), (100 * F.avg(F.col("exact").cast("double"))).alias("percent"))


def purity(cells: DataFrame, by: list[str] | None = None) -> DataFrame:
    """``by..., purity``: paths in their cluster's most frequent class."""
    own = by or []
    return cells.groupBy(*own, "cluster").agg(F.max("n").alias("top"), F.sum("n").alias("n")).groupBy(*own).agg((F.sum("top") / F.sum("n")).alias("purity"))


def adjusted_rand(cells: DataFrame) -> DataFrame:
    """``ari`` of one labelling."""
    two = lambda c: F.col(c) * (F.col(c) - 1) / 2
    both = cells.agg(F.sum(two("n")).alias("s"), F.sum("n").alias("n"))
    rows = cells.groupBy("label").agg(F.sum("n").alias("n")).agg(F.sum(two("n")).alias("r"))
    cols = cells.groupBy("cluster").agg(F.sum("n").alias("n")).agg(F.sum(two("n")).alias("c"))
    # three frames of one row each
    one = both.crossJoin(rows).crossJoin(cols)
    chance = F.col("r") * F.col("c") / two("n")
    return one.select(F.when((F.col("r") + F.col("c")) / 2 == chance, F.lit(1.0)).otherwise((F.col("s") - chance) / ((F.col("r") + F.col("c")) / 2 - chance)).alias("ari"))


def mutual_information(cells: DataFrame) -> DataFrame:
    """``nmi``: mutual information over the mean of both entropies."""
    total = cells.agg(F.sum("n").cast("double").alias("t"))
    p = cells.crossJoin(total).withColumn("p", F.col("n") / F.col("t"))
    rows, cols = p.groupBy("label").agg(F.sum("p").alias("pr")), p.groupBy("cluster").agg(F.sum("p").alias("pc"))
    info = p.join(rows, "label").join(cols, "cluster").agg(F.sum(F.col("p") * F.ln(F.col("p") / (F.col("pr") * F.col("pc")))).alias("i"))
    hr, hc = rows.agg((-F.sum(F.col("pr") * F.ln("pr"))).alias("hr")), cols.agg((-F.sum(F.col("pc") * F.ln("pc"))).alias("hc"))
    return info.crossJoin(hr).crossJoin(hc).select(F.when(F.col("hr") + F.col("hc") > 0, 2 * F.col("i") / (F.col("hr") + F.col("hc"))).otherwise(F.lit(1.0)).alias("nmi"))


def matched_accuracy(cells: DataFrame) -> float:
    """The share of paths that the best one-to-one naming of clusters gets right; the counts are as many as clusters times classes."""
    rows = cells.collect()
    labels, clusters = sorted({r["label"] for r in rows}), sorted({r["cluster"] for r in rows})
    size = max(len(labels), len(clusters))
    table = np.zeros((size, size))
    for r in rows:
        table[labels.index(r["label"]), clusters.index(r["cluster"])] += r["n"]
    return float(table[np.arange(size), best_matching(table)].sum() / max(1, table.sum()))


def best_matching(gain: np.ndarray) -> np.ndarray:
    """The column of each row in an assignment of the largest sum (shortest augmenting paths)."""
    n = len(gain)
    if n <= 3:
        return np.array(max(permutations(range(n)), key=lambda p: sum(gain[i, j] for i, j in enumerate(p))))
    cost = gain.max() - gain
    u, v, owner = np.zeros(n + 1), np.zeros(n + 1), np.zeros(n + 1, int)
    for i in range(1, n + 1):
        owner[0], j0 = i, 0
        low, used, back = np.full(n + 1, np.inf), np.zeros(n + 1, bool), np.zeros(n + 1, int)
        while True:
            used[j0] = True
            i0 = owner[j0]
            free = np.flatnonzero(~used[1:]) + 1
            slack = cost[i0 - 1, free - 1] - u[i0] - v[free]
            better = slack < low[free]
            low[free[better]], back[free[better]] = slack[better], j0
            j1 = free[low[free].argmin()]
            step = low[j1]
            u[owner[used]] += step
            v[used] -= step
            low[free] -= step
            j0 = j1
            if owner[j0] == 0:
                break
        while j0:
            owner[j0] = owner[back[j0]]
            j0 = back[j0]
    out = np.empty(n, int)
    out[owner[1:] - 1] = np.arange(n)
    return out
