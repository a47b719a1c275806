"""k-means on the circle: chord distances, circular means."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import circular as C
from .engine import Model, fit_many


@dataclass
class CircularKMeans(Model):
    """Rounds until no row changes its cluster. An empty cluster keeps its centre, or takes the farthest row."""

    empty: str = "keep"
    mu: np.ndarray | None = None
    old: np.ndarray | None = None
    counts: np.ndarray | None = None
    method = "kmeans"

    def stages(self) -> list[Model]:
        return [self]

    def started(self) -> bool:
        return self.mu is not None

    def begin(self, seeds: np.ndarray) -> None:
        d = seeds.shape[1] // 2
        self.mu = np.arctan2(seeds[:, d:], seeds[:, :d])
        while len(self.mu) < self.k:  # fewer rows than clusters: the rest stays empty
            self.mu = np.concatenate([self.mu, self.mu[-1:]])

    @staticmethod
    def unit(mu: np.ndarray) -> np.ndarray:
        return np.concatenate([np.cos(mu), np.sin(mu)], 1)

    def distances(self, x: np.ndarray, mu: np.ndarray) -> np.ndarray:
        """One row for each centre: what goes along the many paths is fast."""
        return np.maximum(mu.shape[1] - self.unit(mu) @ x.T, 0)

    def nearest(self, x: np.ndarray, mu: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        far = self.distances(x, mu)
        # of centres that are equally near but for rounding, the first
        least, at = far.min(0) + 1e-12, np.zeros(len(x), np.int64)
        for j in range(len(far) - 1, 0, -1):
            at[far[j] <= least] = j
        at[far[0] <= least] = 0
        return at, far[at, np.arange(len(x))]

    def moved(self, x: np.ndarray, at: np.ndarray, n: np.ndarray | None = None) -> int:
        """Rows that weren't in these clusters in the round before."""
        before = None if self.old is None or self.held is None else self.held.get("at")
        if before is None and self.old is not None:
            before = self.nearest(x, self.old)[0]
        if self.held is not None:
            self.held["at"] = at
        other = np.ones(len(x), bool) if before is None else before != at
        return int(other.sum() if n is None else n[other].sum())

    def label(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.nearest(x, self.mu)

    def largest_block(self) -> int | None:
        return 2 + self.k * (1 + 2 * self.mu.shape[1])

    def partial(self, x: np.ndarray, n: np.ndarray | None = None) -> np.ndarray:
        at, far = self.nearest(x, self.mu)
        changed = self.moved(x, at, n)
        hot = np.zeros((self.k, len(x)))
        hot[at, np.arange(len(x))] = 1 if n is None else n
        worst = int(far.argmax())
        return np.concatenate([[far.sum() if n is None else n @ far, changed], hot.sum(1), (hot @ x).ravel(), [far[worst]], x[worst]])

    def advance(self, total: np.ndarray, rows: int) -> None:
        k, d = self.mu.shape
        self.objective = float(total[0])
        self.history.append(self.objective)
        self.counts = total[2 : 2 + k]
        if total[1] == 0:
            self.done = self.converged = True
            return
        sums = total[2 + k : 2 + k + 2 * k * d].reshape(k, 2 * d)
        c, s = sums[:, :d], sums[:, d:]
        new = np.where(np.hypot(s, c) > 1e-12, np.arctan2(s, c), self.mu)
        gone = np.flatnonzero(self.counts == 0)
        if self.empty == "farthest" and len(gone):
            row = total[self.largest_block() + 1 :]
            new[gone[0]] = np.arctan2(row[d:], row[:d])
        self.old, self.mu = self.mu, new
        self.iters += 1
        if self.iters >= self.max_iter:
            self.done = True


@dataclass
class EuclideanKMeans(CircularKMeans):
    """The plain form, on rows as they are: raw angles or resampled positions."""

    method = "euclid_kmeans"

    def begin(self, seeds: np.ndarray) -> None:
        self.mu = seeds.copy()
        while len(self.mu) < self.k:
            self.mu = np.concatenate([self.mu, self.mu[-1:]])

    def distances(self, x: np.ndarray, mu: np.ndarray) -> np.ndarray:
        return np.maximum((x * x).sum(1) + (mu * mu).sum(1)[:, None] - 2 * mu @ x.T, 0)

    def largest_block(self) -> int | None:
        return None

    def partial(self, x: np.ndarray, n: np.ndarray | None = None) -> np.ndarray:
        at, far = self.nearest(x, self.mu)
        changed = self.moved(x, at, n)
        hot = np.zeros((self.k, len(x)))
        hot[at, np.arange(len(x))] = 1 if n is None else n
        return np.concatenate([[far.sum() if n is None else n @ far, changed], hot.sum(1), (hot @ x).ravel()])

    def advance(self, total: np.ndarray, rows: int) -> None:
        k, d = self.mu.shape
        self.objective = float(total[0])
        self.history.append(self.objective)
        self.counts = total[2 : 2 + k]
        if total[1] == 0:
            self.done = self.converged = True
            return
        sums = total[2 + k :].reshape(k, d)
        self.old = self.mu
        self.mu = np.where(self.counts[:, None] > 0, sums / np.maximum(self.counts[:, None], 1), self.mu)
        self.iters += 1
        if self.iters >= self.max_iter:
            self.done = True


def fit_circular_kmeans(shapes: DataFrame, k: int, restarts: int = 1, seed: int = 42, *, max_iter: int = 200, empty: str = "keep", **how) -> list[CircularKMeans]:
    """Fits from ``restarts`` draws of seeds, all in the same scans; ``best`` picks one."""
    return fit_many(shapes, [CircularKMeans(k, r, seed, max_iter, empty=empty) for r in range(restarts)], **how)


def best(models: list[Model]) -> Model:
    """The least objective, or the largest likelihood where models have one."""
    return min(enumerate(models), key=lambda im: (-im[1].loglik if not np.isnan(im[1].loglik) else im[1].objective, im[0]))[1]


# One round as DataFrame operations, for small models and for SQL twins.
def literal_models(models: DataFrame) -> Column:
    """A few models (``cluster, mu, ...``) as one array of structs, in order of cluster, so that each row meets them without a join."""
    rows = models.orderBy("cluster").collect()
    kinds = dict(models.dtypes)
    each = lambda r: F.struct(*(F.lit(r[c]).cast(kinds[c]).alias(c) for c in models.columns))
    return F.array(*map(each, rows))


def assign_native(shapes: DataFrame, centroids: DataFrame, digits: int = 10) -> DataFrame:
    """``path_id, omega, cluster, score``: the nearest of a few centroids, ties to the lowest number; nothing is shuffled."""
    far = lambda m: F.struct(F.round(C.shape_distance(F.col("omega"), m["mu"]), digits).alias("score"), m["cluster"].alias("cluster"))
    near = F.array_min(F.transform(literal_models(centroids.select("cluster", "mu")), far))
    return shapes.select("path_id", "omega", near.alias("w")).select("path_id", "omega", F.col("w.cluster").alias("cluster"), F.col("w.score").alias("score"))


def recentre_native(assigned: DataFrame) -> DataFrame:
    """``cluster, mu, n``: circular means of the clusters."""
    means = C.circ_mean_vector(assigned, "cluster")
    return means.groupBy("cluster").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "mu"))), lambda p: p["mu"]).alias("mu"), F.max("n").alias("n"))


def first_centroids(shapes: DataFrame, k: int) -> DataFrame:
    """The shapes of the ``k`` least path ids as centroids 0 .. k - 1."""
    few = shapes.orderBy("path_id").limit(k)
    return few.select((F.row_number().over(Window.orderBy("path_id")) - 1).alias("cluster"), F.col("omega").alias("mu"))


def iterate_native(shapes: DataFrame, k: int, rounds: int) -> DataFrame:
    """A fixed number of rounds from the first shapes; gives the last assignment."""
    centroids = first_centroids(shapes, k)
    for _ in range(rounds):
        centroids = recentre_native(assign_native(shapes, centroids))
    return assign_native(shapes, centroids)
