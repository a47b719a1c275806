"""The experiments, on the given tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import breakpoints, evaluate, selection
from .operators.engine import assign, fit_many, merged_if_alike
from .operators.mixture import PRIOR
from .operators.shape import shape_vectors, smoothing_sweep, unit_vectors
from .sources import paths, synthetic
from .sources.files import scratch_folder

METHODS = ("kmeans", "mixture_free", "mixture_tied", "factor")
#: Smoothing values of the noisy set. Fixed values.
SMOOTHS = (1.0, 0.5, 0.1, 0.01, 1e-5, 0.0)
#: Sparsity values. Fixed values.
BETAS = (0.0, 1e-3, 0.01, 0.1, 0.2, 0.5, 1.0, 2.0, 5.0, 10.0)
TRUE_K = {"roundabout": 4, "circles": 2, "noisy": 4, "concentration": 2}


def shapes_of(spark: SparkSession, sf_dir: str, name: str, smooth: float = 1.0) -> DataFrame:
    """Shape vectors of a synthetic set under its settings: 50 angles without smoothing, or 30."""
    points = getattr(synthetic, name)(spark, sf_dir)
    d = 50 if name in ("roundabout", "circles") else 30
    return shape_vectors(points, d, smooth, rotation_free=name == "circles")


def settled(frame: DataFrame, name: str) -> DataFrame:
    """A frame written to the shared folder and read back: what comes after doesn't compute it again."""
    at = scratch_folder(frame.sparkSession, name)
    frame.write.parquet(at)
    return frame.sparkSession.read.schema(frame.schema).parquet(at)


def settled_units(shapes: DataFrame) -> DataFrame:
    """Unit vectors in files: every fit reads them."""
    return settled(unit_vectors(shapes), "units")


def rates(units: DataFrame, truth: DataFrame, groups: list[tuple[tuple, list]], names: str) -> DataFrame:
    """``names..., trials, percent, trouble``: exact recovery of groups of models, all fitted and scored together.

    A group is the values of ``names`` and its models, one for each trial.
    """
    spark = units.sparkSession
    models = fit_many(units, [m for _, own in groups for m in own])
    owner = [(g, r) for g, (_, own) in enumerate(groups) for r in range(len(own))]
    places = spark.createDataFrame([(i, g, r) for i, (g, r) in enumerate(owner)], "model_id int, grp int, restart int")
    labelled = assign(units, models).join(F.broadcast(places), "model_id")
    trouble = [sum(models[i].numeric_issue for i, (own, _) in enumerate(owner) if own == g) for g in range(len(groups))]
    told = spark.createDataFrame([(g, *values, trouble[g]) for g, (values, _) in enumerate(groups)], f"grp int, {names}, trouble long")
    return evaluate.recovery_rate(labelled, truth, by=["grp"]).join(F.broadcast(told), "grp").select(*(n.split()[0] for n in names.split(", ")), "trials", "percent", "trouble")


def trial_rates(units: DataFrame, truth: DataFrame, k: int, trials: int, seed: int = 42, methods=METHODS, **options) -> DataFrame:
    """``method, trials, percent, trouble``: exact recovery with the true k over trials of different seeds."""
    return rates(units, truth, [((m,), [selection.make(m, k, r, seed, **options) for r in range(trials)]) for m in methods], "method string")


def recovery_table(spark: SparkSession, sf_dir: str, trials: int = 20, noisy: tuple[float, ...] = SMOOTHS) -> DataFrame:
    """Exact recovery of the four methods on every set; the noisy one by smoothing value."""
    out = []
    for name in ("roundabout", "circles", "concentration"):
        units = settled_units(shapes_of(spark, sf_dir, name))
        out.append(trial_rates(units, synthetic.truth(spark, sf_dir, name), TRUE_K[name], trials).withColumn("dataset", F.lit(name)).withColumn("smooth", F.lit(1.0)))
    swept = settled(smoothing_sweep(synthetic.noisy(spark, sf_dir), list(noisy), 30), "swept")
    for p in noisy:
        units = settled_units(swept.where(F.col("smooth") == p))
        out.append(trial_rates(units, synthetic.truth(spark, sf_dir, "noisy"), 4, trials).withColumn("dataset", F.lit("noisy")).withColumn("smooth", F.lit(p)))
    return reduce(DataFrame.unionByName, out).select("dataset", "smooth", "method", "trials", "percent", "trouble")


def beta_study(spark: SparkSession, sf_dir: str, trials: int = 100, betas: tuple[float, ...] = BETAS, normalise: str = "unit_norm") -> DataFrame:
    """``beta, trials, percent`` of the factorisation on the noisy set with p = 0.01."""
    units = settled_units(shapes_of(spark, sf_dir, "noisy", 0.01))
    groups = [((b,), [selection.make("factor", 4, r, 42, beta=b, normalise=normalise) for r in range(trials)]) for b in betas]
    return rates(units, synthetic.truth(spark, sf_dir, "noisy"), groups, "beta double").select("beta", "trials", "percent")


def criteria(spark: SparkSession, units: DataFrame, ks: list[int], restarts: int, seed: int = 42) -> DataFrame:
    """``criterion, k``: what each criterion chooses for a set. Equal shapes are fitted and labelled as one that counts for all."""
    units = settled(alike, "classes") if (alike := merged_if_alike(units)) is not None else units
    runs, models = selection.sweep_many(units, ks, restarts, METHODS, seed)
    factors = [m for m in models if m.method == "factor"]
    by_mdl = selection.best_mdl(runs).select(F.concat(F.lit("mdl_"), "method").alias("criterion"), "k")
    by_elbow = selection.elbow(runs.where("method IN ('kmeans', 'factor')")).select(F.concat(F.lit("elbow_"), "method").alias("criterion"), "k")
    rho = selection.consistency(selection.labels(units, factors))
    by_drop = selection.consistency_drop(rho).select(F.lit("consistency_factor").alias("criterion"), "k")
    return by_mdl.unionByName(by_elbow).unionByName(by_drop)


def selection_table(spark: SparkSession, sf_dir: str, ks: list[int] | None = None, restarts: int = 20, sets: tuple[str, ...] = ("roundabout", "circles", "concentration")) -> DataFrame:
    """What each criterion chooses on the sets without smoothing."""
    out = [criteria(spark, settled_units(shapes_of(spark, sf_dir, name)), ks or list(range(1, 11)), restarts).withColumn("dataset", F.lit(name)).withColumn("true_k", F.lit(TRUE_K[name])) for name in sets]
    return reduce(DataFrame.unionByName, out)


def selection_by_smoothing(spark: SparkSession, sf_dir: str, ks: list[int] | None = None, restarts: int = 20, smooths: tuple[float, ...] = SMOOTHS) -> DataFrame:
    """What each criterion chooses on the noisy set, by smoothing value."""
    swept = settled(smoothing_sweep(synthetic.noisy(spark, sf_dir), list(smooths), 30), "swept")
    out = [criteria(spark, settled_units(swept.where(F.col("smooth") == p)), ks or list(range(1, 11)), restarts).withColumn("smooth", F.lit(p)) for p in smooths]
    return reduce(DataFrame.unionByName, out)


def field_set(spark: SparkSession, sf_dir: str, ks: list[int] | None = None, restarts: int = 20) -> DataFrame:
    """The walks of all users, 100 angles, p = 0.001; the number of clusters is unknown."""
    units = settled_units(shape_vectors(paths.events_walk(spark, sf_dir), 100, 0.001))
    return criteria(spark, units, ks or list(range(1, 21)), restarts)


def stair_set(spark: SparkSession, sf_dir: str, ks: list[int] | None = None, restarts: int = 20) -> DataFrame:
    """All customers' order curves with at least four orders, 50 angles, p = 0.01."""
    curves = paths.orders_curve(spark, sf_dir)
    long = curves.groupBy("path_id").agg(F.count("*").alias("n")).where("n >= 4")
    units = settled_units(shape_vectors(curves.join(long, "path_id", "left_semi"), 50, 0.01))
    return criteria(spark, units, ks or list(range(1, 13)), restarts)


def prior_ablation(spark: SparkSession, sf_dir: str, trials: int = 10) -> DataFrame:
    """``prior, method, percent, trouble`` on nearly identical paths."""
    units = settled_units(shape_vectors(synthetic.near_identical(spark, sf_dir), 50, 1.0, rotation_free=True))
    truth = synthetic.truth(spark, sf_dir, "circles")
    groups = [((p is not None, m), [selection.make(m, 2, r, 42, prior=p) for r in range(trials)]) for p in (PRIOR, None) for m in ("mixture_free", "mixture_tied")]
    return rates(units, truth, groups, "prior boolean, method string")


def auto_dimension(spark: SparkSession, sf_dir: str, smooth: float = 0.01) -> DataFrame:
    """``source, most, d``: suggested dimensions, with steps scaled so that costs don't depend on the unit."""
    sources = {"events_walk": paths.events_walk, "supplier_curve": paths.supplier_curve}
    rows = [breakpoints.suggest_dimension(f(spark, sf_dir), smooth, unit="min_step").withColumn("source", F.lit(n)) for n, f in sources.items()]
    return reduce(DataFrame.unionByName, rows).select("source", "most", "d")
