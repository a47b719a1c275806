"""What the circular methods are compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .engine import fit_many
from .factorize import SparseFactor, fit_sparse_factor
from .kmeans import EuclideanKMeans
from .mixture import CNMixture, fit_cn_mixture
from .shape import resample


def linear_mean(angle: Column | str) -> Column:
    """The plain mean, wrong where angles meet at the back of the circle."""
    return F.avg(angle)


def features(source: DataFrame, space: str, d: int = 30, smooth: float | None = 1.0) -> DataFrame:
    """``path_id, cs`` for the plain k-means: raw angles, positions, or positions about each path's mean."""
    if space == "angles":
        return source.where("NOT degenerate").select("path_id", F.col("omega").alias("cs"))
    at = resample(source, d, smooth)
    rows = at.groupBy("path_id").agg(F.array_sort(F.collect_list(F.struct("pos", "x", "y"))).alias("p"), F.avg("x").alias("mx"), F.avg("y").alias("my"))
    mx, my = (F.col("mx"), F.col("my")) if space == "centred_xy" else (F.lit(0.0), F.lit(0.0))
    return rows.select("path_id", F.concat(F.transform("p", lambda q: q["x"] - mx), F.transform("p", lambda q: q["y"] - my)).alias("cs"))


def euclid_kmeans(source: DataFrame, k: int, space: str = "angles", restarts: int = 1, seed: int = 42, **how) -> tuple[DataFrame, list[EuclideanKMeans]]:
    """Fits, and the features that they read (``assign`` takes both)."""
    rows = features(source, space)
    return rows, fit_many(rows, [EuclideanKMeans(k, r, seed) for r in range(restarts)], **({"seeding": "random"} | how))


def nonnegative_factor(shapes: DataFrame, k: int, **options) -> list[SparseFactor]:
    """Both factors nonnegative; unit vectors are shifted by 1 to be so."""
    shifted = shapes.select("path_id", F.transform("cs", lambda v: v + 1).alias("cs"))
    return fit_sparse_factor(shifted, k, beta=0.0, sign="both", **options)


def semi_factor(shapes: DataFrame, k: int, **options) -> list[SparseFactor]:
    """No sparsity, no ridge."""
    return fit_sparse_factor(shapes, k, beta=0.0, eta=0.0, **options)


def mixture_without_prior(shapes: DataFrame, k: int, **options) -> list[CNMixture]:
    return fit_cn_mixture(shapes, k, prior=None, **options)


def mllib_kmeans(shapes: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """``path_id, cluster`` by the library's k-means on unit vectors, whose centres leave the circle."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = shapes.select("path_id", array_to_vector("cs").alias("features"))
    model = KMeans(k=k, seed=seed).fit(rows)
    return model.transform(rows).select("path_id", F.col("prediction").alias("cluster"))
