"""Mixtures of independent circular normal densities, fitted by EM."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import bessel
from ..functions import circular as C
from .engine import Model, fit_many
from .kmeans import CircularKMeans

LOG_2PI = float(np.log(2 * np.pi))
#: Strength of the concentrations' prior, and its resultant. Fixed values of the experiments.
PRIOR = (5e-5, -5e-5)


@dataclass
class CNMixture(Model):
    """``kappa='free'``: one concentration for each cluster and coordinate; ``'tied'``: one for each cluster.

    ``prior`` is ``(c, r0)`` or None; ``prior_mode='per_mass'`` adds it to the mean
    resultant, ``'map'`` to the sums. ``count='print'`` counts every weight as a
    parameter, ``'free'`` one fewer.
    """

    kappa: str = "free"
    prior: tuple[float, float] | None = PRIOR
    prior_mode: str = "per_mass"
    eps: float = 1e-4
    count: str = "print"
    init_kappa: str = "per_dimension"
    start: CircularKMeans | None = None
    alpha: np.ndarray | None = None
    mu: np.ndarray | None = None
    conc: np.ndarray | None = None
    global_sums: np.ndarray | None = field(default=None, repr=False)
    method = "mixture"

    def __post_init__(self) -> None:
        self.method = f"mixture_{self.kappa}"
        if self.start is None:
            self.start = CircularKMeans(self.k, self.restart, self.seed, self.max_iter)

    def stages(self) -> list[Model]:
        return [self.start, self]

    def started(self) -> bool:
        return self.start.mu is not None

    def resume(self, x: np.ndarray | None) -> None:
        """Take the centres of the k-means start; the first pass only sums for the global concentration."""
        self.mu = self.start.mu.copy()

    def n_params(self, d: int) -> int:
        return n_params(self.kappa, self.k, d, self.count)

    def log_joint(self, x: np.ndarray) -> np.ndarray:
        b = np.concatenate([self.conc * np.cos(self.mu), self.conc * np.sin(self.mu)], 1)
        const = np.log(np.maximum(self.alpha, 1e-300)) - (LOG_2PI + bessel.log_i0(self.conc)).sum(1)
        return (b @ x.T + const[:, None]).T

    def responsibilities(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Weights of the clusters for each row, and the rows' log-likelihoods."""
        # one row for each cluster: what goes along the many paths is fast
        e = self.log_joint(x).T
        top = e.max(0)
        e -= top
        np.exp(e, out=e)
        s = e.sum(0)
        e /= s
        return e.T, top + np.log(s)

    def partial(self, x: np.ndarray, n: np.ndarray | None = None) -> np.ndarray:
        if self.conc is None:
            return x.sum(0) if n is None else n @ x
        w, ll = self.responsibilities(x)
        if n is not None:
            w, ll = w * n[:, None], ll * n
        return np.concatenate([[ll.sum()], w.sum(0), (w.T @ x).ravel()])

    def advance(self, total: np.ndarray, rows: int) -> None:
        if self.conc is None:
            d = len(total) // 2
            r = np.hypot(total[:d], total[d:]) / rows
            if self.init_kappa == "one_mean":
                # one direction for all coordinates
                r = np.array([np.hypot(total[:d].sum(), total[d:].sum()) / (rows * d)])
            self.conc = np.full((self.k, d), float(bessel.inverse_bessel_ratio(self.bounded(r.mean()))))
            self.alpha = np.full(self.k, 1 / self.k)
            return
        last, self.loglik = self.loglik, float(total[0])
        self.objective = -self.loglik
        self.history.append(self.loglik)
        if not np.isfinite(self.loglik):
            self.numeric_issue = self.done = True
            return
        if not np.isnan(last) and abs(self.loglik - last) < self.eps * abs(self.loglik):
            self.done = self.converged = True
            return
        k, d = self.mu.shape
        mass = total[1 : 1 + k]
        sums = total[1 + k :].reshape(k, 2 * d)
        self.alpha = update_weight(mass, rows)
        self.mu = update_mean(sums, self.mu)
        some = mass > 1e-9
        length = np.hypot(sums[:, :d], sums[:, d:])
        mean = length / np.maximum(mass, 1e-300)[:, None]
        if self.kappa == "tied":
            mean = np.repeat(mean.mean(1, keepdims=True), d, 1)
        if self.prior is None:
            # without a prior a cluster of equal rows has no finite concentration
            self.numeric_issue |= bool((mean[some] > 1 - 1e-9).any())
            r = np.minimum(mean, 1 - 1e-10)
        else:
            c, r0 = self.prior
            r = (mean + r0) / (1 + c) if self.prior_mode == "per_mass" else (mean * mass[:, None] + r0) / (mass[:, None] + c)
            self.numeric_issue |= bool((mean[some] > 1 - 1e-9).any())
        self.conc = np.where(some[:, None], bessel.inverse_bessel_ratio(self.bounded(r), self.conc), self.conc)
        self.iters += 1
        if self.iters >= self.max_iter:
            self.done = True

    @staticmethod
    def bounded(r: np.ndarray) -> np.ndarray:
        return np.clip(r, 0, 1 - 1e-10)

    def label(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        w, _ = self.responsibilities(x)
        return w.argmax(1), w.max(1)


def update_mean(sums: np.ndarray, before: np.ndarray) -> np.ndarray:
    """Directions of weighted sums ``[cos, sin]``; where they cancel, the direction before."""
    d = before.shape[1]
    c, s = sums[:, :d], sums[:, d:]
    return np.where(np.hypot(s, c) > 1e-12, np.arctan2(s, c), before)


def update_weight(mass: np.ndarray, rows: int) -> np.ndarray:
    return mass / rows


def n_params(kappa: str, k: int, d: int, count: str = "print") -> int:
    """Weights, means and concentrations."""
    each = 2 * d if kappa == "free" else d + 1
    return k * (each + 1) - (0 if count == "print" else 1)


def fit_cn_mixture(shapes: DataFrame, k: int, restarts: int = 1, seed: int = 42, *, kappa: str = "free", prior: tuple[float, float] | None = PRIOR, prior_mode: str = "per_mass", eps: float = 1e-4, max_iter: int = 200, **how) -> list[CNMixture]:
    return fit_many(shapes, [CNMixture(k, r, seed, max_iter, kappa=kappa, prior=prior, prior_mode=prior_mode, eps=eps) for r in range(restarts)], **how)


def log_likelihood(shapes: DataFrame, model: CNMixture) -> float:
    from .engine import one_pass, prepared

    return float(one_pass(prepared(shapes), {0: model})[0][0][0])


def em_objective(x: np.ndarray, w: np.ndarray, model: CNMixture) -> float:
    """The M step's objective for fixed responsibilities."""
    return float((w * model.log_joint(x)).sum())


def prior_log_density(kappa: np.ndarray, c: float, r0: float) -> np.ndarray:
    """Log density of the conjugate prior of a concentration, normalised by quadrature on a grid."""
    grid = np.concatenate([np.linspace(0, 50, 20001), np.geomspace(50.01, 1e7, 20000)])
    raw = r0 * grid - c * bessel.log_i0(grid)
    top = raw.max()
    norm = top + np.log(np.trapezoid(np.exp(raw - top), grid))
    k = np.asarray(kappa, float)
    return np.where(k >= 0, r0 * np.maximum(k, 0) - c * bessel.log_i0(np.maximum(k, 0)) - norm, -np.inf)


# Columns
def cn_log_density(omega: Column, mu: Column, kappa: Column) -> Column:
    """Sum of independent circular normal log densities over the coordinates."""
    terms = F.zip_with(F.zip_with(omega, mu, lambda a, m: a - m), kappa, lambda g, k: k * F.cos(g) - F.lit(LOG_2PI) - C.log_i0(k))
    return F.aggregate(terms, F.lit(0.0), lambda s, t: s + t)


def cn_full_log_kernel(omega: Column, mu: Column, kappa: Column, lam: Column) -> Column:
    """Unnormalised log density with dependence: kappa' cos + half of sin' Lambda sin. Its normaliser has no closed form beyond two coordinates."""
    gap = F.zip_with(omega, mu, lambda a, m: a - m)
    line = F.aggregate(F.zip_with(kappa, gap, lambda k, g: k * F.cos(g)), F.lit(0.0), lambda s, t: s + t)
    s = F.transform(gap, F.sin)
    rows = F.zip_with(lam, s, lambda row, si: si * F.aggregate(F.zip_with(row, s, lambda l, sj: l * sj), F.lit(0.0), lambda a, t: a + t))
    return line + F.aggregate(rows, F.lit(0.0), lambda a, t: a + t) / 2


def cn_full_log_normaliser(kappa: np.ndarray, lam: np.ndarray, terms: int = 60) -> float:
    """For one or two coordinates; two by the series in the dependence."""
    kappa = np.asarray(kappa, float)
    if len(kappa) == 1:
        return LOG_2PI + float(bessel.log_i0(kappa)[0])
    if len(kappa) != 2:
        raise ValueError("no closed form for more than two coordinates")
    from math import lgamma

    def order_m(m: int, k: float) -> float:
        j = np.arange(200)
        if k == 0:
            return 1.0 if m == 0 else 0.0
        return float(np.exp((2 * j + m) * np.log(k / 2) - np.array([lgamma(i + 1) + lgamma(i + m + 1) for i in j])).sum())

    l = float(lam[0][1])
    total = 0.0
    for m in range(terms):
        shape = [order_m(m, k) / k**m if k > 0 else 2.0**-m / np.exp(lgamma(m + 1)) for k in kappa]
        total += np.exp(lgamma(2 * m + 1) - 2 * lgamma(m + 1)) * (l * l / 4) ** m * shape[0] * shape[1]
    return 2 * LOG_2PI + float(np.log(total))


# One round as DataFrame operations
def model_frame(shapes: DataFrame, k: int, kappa: float = 1.0) -> DataFrame:
    """A start: equal weights, the first shapes as means, one concentration."""
    from .kmeans import first_centroids

    return first_centroids(shapes, k).select("cluster", "mu", F.transform("mu", lambda _: F.lit(kappa)).alias("kappa"), F.lit(1.0 / k).alias("alpha"))


def weights_native(shapes: DataFrame, model: DataFrame) -> DataFrame:
    """``path_id, omega, cluster, w, ll``: responsibilities by log-sum-exp under a few components, row by row without a shuffle."""
    from .kmeans import literal_models

    joint = F.transform(literal_models(model.select("cluster", "mu", "kappa", "alpha")), lambda m: F.struct(m["cluster"].alias("cluster"), (F.ln(m["alpha"]) + cn_log_density(F.col("omega"), m["mu"], m["kappa"])).alias("j")))
    rows = shapes.select("path_id", "omega", joint.alias("joint")).withColumn("top", F.array_max(F.transform("joint", lambda c: c["j"])))
    total = F.aggregate("joint", F.lit(0.0), lambda s, c: s + F.exp(c["j"] - F.col("top")))
    each = rows.withColumn("ll", F.col("top") + F.ln(total)).select("path_id", "omega", "ll", F.explode("joint").alias("c"))
    return each.select("path_id", "omega", F.col("c.cluster").alias("cluster"), F.exp(F.col("c.j") - F.col("ll")).alias("w"), "ll")


def em_round_native(shapes: DataFrame, model: DataFrame, kappa: str = "free", prior: tuple[float, float] | None = None) -> DataFrame:
    """``cluster, pos, alpha, mu, kappa`` after one round."""
    from ..functions.sqlapi import inverse_bessel_ratio

    rows = weights_native(shapes, model)
    mass = rows.groupBy("cluster").agg(F.sum("w").alias("mass"))
    paths = rows.agg(F.count_distinct("path_id").alias("m"))
    each = rows.select("cluster", "w", F.posexplode("omega").alias("pos", "a"))
    own = each.groupBy("cluster", "pos").agg(C.circ_mean("a", F.col("w")).alias("mu"), C.resultant("a", F.col("w")).alias("r"))
    own = own.join(F.broadcast(mass), "cluster").crossJoin(F.broadcast(paths))
    if kappa == "tied":
        from pyspark.sql import Window

        own = own.withColumn("r", F.avg("r").over(Window.partitionBy("cluster")))
    if prior is not None:
        own = own.withColumn("r", F.greatest((F.col("r") + prior[1]) / (1 + prior[0]), F.lit(0.0)))
    return own.select("cluster", "pos", (F.col("mass") / F.col("m")).alias("alpha"), "mu", inverse_bessel_ratio("r").alias("kappa"))
