"""The registered queries: methods, variants, baselines, measures and workloads over the given tables."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads
from .functions import circular as C
from .operators import baselines, breakpoints, evaluate, geometry, kmeans, mixture, relational, selection
from .operators.engine import assign
from .operators.factorize import fit_sparse_factor
from .operators.kmeans import fit_circular_kmeans
from .operators.shape import shape_vectors, smoothing_sweep, unit_vectors
from .sources import paths
from .sources.paths import table

R = C.rounded
#: Places of the polyline and grid queries, clusters of the clock queries, rounds of the iterated one.
PLACES, CLOCK_K, ROUNDS = 12, 3, 5


def points_query(name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return getattr(paths, name)(spark, sf_dir).select("path_id", "seq", R("t").alias("t"), R("x").alias("x"), R("y").alias("y"))

    run.__name__ = f"points_{name}"
    return run


def chord_parameter_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return geometry.chord_parameter(paths.events_walk(spark, sf_dir)).select("path_id", "seq", R("tau").alias("tau"))


def time_parameter_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return geometry.time_parameter(paths.events_walk(spark, sf_dir)).select("path_id", "seq", R("tau").alias("tau"))


def unit_parameter_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return geometry.unit_parameter(geometry.chord_parameter(paths.events_walk(spark, sf_dir))).select("path_id", "seq", R("tau").alias("tau"))


def tie_merge_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    merged = geometry.merge_ties(geometry.time_parameter(paths.orders_curve(spark, sf_dir)))
    return merged.select("path_id", "tau", R("x").alias("x"), R("y").alias("y"), "w")


def resample_grid_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return geometry.resample_grid(geometry.time_parameter(paths.events_walk(spark, sf_dir)), PLACES).select("path_id", "pos", R("tau").alias("tau"))


def line_angles_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Full smoothing in SQL sums; the kernel's p = 0 agrees."""
    return geometry.line_angles(geometry.time_parameter(paths.orders_curve(spark, sf_dir))).select("path_id", R("angle").alias("angle"))


def polyline_angles_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return geometry.polyline_angles(geometry.time_parameter(paths.events_walk(spark, sf_dir)), PLACES).select("path_id", "pos", R("angle").alias("angle"))


def exploded(shapes: DataFrame) -> DataFrame:
    return shapes.select("path_id", F.posexplode("omega").alias("pos", "angle")).select("path_id", "pos", R("angle", 5).alias("angle"))


def spline_query(name: str, smooth: float):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return exploded(shape_vectors(paths.embedding_steps(spark, sf_dir), 16, smooth, tau="time"))

    run.__name__ = f"spline_angles_embeddings_{name}"
    return run


#: Smoothing values of the spline queries.
SPLINES = {"p1": 1.0, "p05": 0.5, "p001": 0.01, "p0": 0.0}


def spline_angles_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shape_vectors(paths.events_walk(spark, sf_dir), 50, 0.01)


def spline_angles_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shape_vectors(paths.part_walk(spark, sf_dir), 50, 0.01)


def spline_angles_typed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shape_vectors(paths.events_typed(spark, sf_dir), 20, 0.1)


def spline_angles_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shape_vectors(paths.turn_path(spark, sf_dir), 10, 0.5, tau_scale="unit")


def spline_angles_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shape_vectors(paths.text_walk(spark, sf_dir), 20, 0.5)


def smoothing_sweep_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return smoothing_sweep(paths.events_walk(spark, sf_dir), list(workloads.SMOOTHS), 30)


def rotation_free_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shape_vectors(paths.embedding_steps(spark, sf_dir), 16, 0.5, tau="time", rotation_free=True, rotation_features="keep_d")


def step_headings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``path_id, omega``: directions of the labelled paths' steps."""
    return table(spark, sf_dir, "embeddings").select(
        F.col("vec_id").alias("path_id"),
        F.transform(F.sequence(F.lit(0), F.lit(31)), lambda i: C.heading(F.element_at("embedding", 2 * i + 2).cast("double"), F.element_at("embedding", 2 * i + 1).cast("double"))).alias("omega"),
        F.lit(False).alias("degenerate"),
    )


def angle_differences_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return step_headings(spark, sf_dir).select("path_id", F.posexplode(C.angle_differences("omega")).alias("pos", "a")).select("path_id", "pos", R("a").alias("angle"))


def moved(points: DataFrame, size: float, dx: float, dy: float, turn: float = 0.0) -> DataFrame:
    x = size * (F.cos(F.lit(turn)) * F.col("x") - F.sin(F.lit(turn)) * F.col("y")) + dx
    y = size * (F.sin(F.lit(turn)) * F.col("x") + F.cos(F.lit(turn)) * F.col("y")) + dy
    return points.withColumns({"x": x, "y": y})


def largest_change(before: DataFrame, after: DataFrame, turn: float = 0.0) -> DataFrame:
    gap = F.array_max(F.zip_with("omega", "other", lambda a, b: F.abs(2 * F.sin((b - a - turn) / 2))))
    both = before.where("NOT degenerate").join(after.where("NOT degenerate").select("path_id", F.col("omega").alias("other")), "path_id")
    return both.agg(F.count("*").alias("paths"), (F.max(gap) < 1e-6).alias("same"))


def translation_scale_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shift and size don't move the angles at p = 1, or at any p with a unit parameter."""
    p = paths.part_walk(spark, sf_dir)
    rows = [largest_change(shape_vectors(p, 20, s, tau_scale=t), shape_vectors(moved(p, 7.5, 100.0, -40.0), 20, s, tau_scale=t)).withColumn("smooth", F.lit(s)) for s, t in ((1.0, "raw"), (0.3, "unit"))]
    return reduce(DataFrame.unionByName, rows)


def rotation_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A turn adds itself to every angle and leaves the differences."""
    p = paths.part_walk(spark, sf_dir)
    q = moved(p, 1.0, 0.0, 0.0, 0.7)
    plain = largest_change(shape_vectors(p, 20, 0.5), shape_vectors(q, 20, 0.5), 0.7).withColumn("form", F.lit("angles"))
    free = largest_change(shape_vectors(p, 20, 0.5, rotation_free=True), shape_vectors(q, 20, 0.5, rotation_free=True)).withColumn("form", F.lit("differences"))
    return plain.unionByName(free)


def segment_distances_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return geometry.segment_distances(paths.events_walk(spark, sf_dir)).select("path_id", "seq", R("perp", 5).alias("perp"), R("turn", 5).alias("turn"))


def mdl_terms_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = geometry.mdl_terms(paths.events_walk(spark, sf_dir))
    return t.select("path_id", R("raw", 4).alias("raw"), R("model", 4).alias("model"), R("residual", 4).alias("residual"))


def mdl_terms_plus_one_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = geometry.mdl_terms(paths.events_walk(spark, sf_dir), "plus_one")
    return t.select("path_id", R("raw", 4).alias("raw"), R("model", 4).alias("model"), R("residual", 4).alias("residual"))


def characteristic_points_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return breakpoints.characteristic_points(paths.events_walk(spark, sf_dir))


def characteristic_points_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return breakpoints.characteristic_points(paths.supplier_curve(spark, sf_dir), unit="min_step")


def optimal_points_typed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return breakpoints.characteristic_points(paths.events_typed(spark, sf_dir), unit="min_step", method="optimal")


def suggested_dimension(spark: SparkSession, sf_dir: str) -> DataFrame:
    return breakpoints.suggest_dimension(paths.events_walk(spark, sf_dir), 0.01, unit="min_step")


def clock_angles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return paths.clock_angles(spark, sf_dir).select("path_id", F.posexplode("omega").alias("pos", "a")).select("path_id", "pos", R("a").alias("angle"))


def time_angle() -> Column:
    return 2 * math.pi * F.pmod(paths.micros("ts"), F.lit(relational.DAY)) / float(relational.DAY)


def circular_mean_by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_type", "value", time_angle().alias("a"))
    return e.groupBy("event_type").agg(R(C.circ_mean("a")).alias("mean"), R(C.circ_mean("a", F.col("value"))).alias("weighted"), R(baselines.linear_mean("a")).alias("linear"))


def resultant_by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_type", "value", time_angle().alias("a"))
    return e.groupBy("event_type").agg(R(C.resultant("a")).alias("resultant"), R(C.resultant("a", F.col("value"))).alias("weighted"))


def pair_distance_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nearest shapes of the first three, by the summed gaps."""
    s = paths.clock_angles(spark, sf_dir)
    return relational.nearest_paths(s, s.orderBy("path_id").limit(3)).select("query_id", "place", "path_id", R("score").alias("score"))


def pair_distance_every_50(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nearest shapes of every shape whose id is divisible by 50, against all rows."""
    s = paths.clock_angles(spark, sf_dir)
    return relational.nearest_in_blocks(s, s.where("path_id % 50 = 0")).select("query_id", "place", "path_id", R("score").alias("score"))


def kmeans_assign_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = paths.clock_angles(spark, sf_dir)
    return kmeans.assign_native(s, kmeans.first_centroids(s, CLOCK_K)).select("path_id", F.col("cluster").cast("long").alias("cluster"), R("score").alias("score"))


def kmeans_iterate_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = kmeans.iterate_native(workloads.settled(paths.clock_angles(spark, sf_dir), "clock"), CLOCK_K, ROUNDS)
    return out.select("path_id", F.col("cluster").cast("long").alias("cluster"), R("score").alias("score"))


def kmeans_engine_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pass engine, by rows, from the same start and as many rounds."""
    s = paths.clock_angles(spark, sf_dir)
    models = fit_circular_kmeans(s, CLOCK_K, max_iter=ROUNDS, seeding="first", axis="rows")
    return assign(s, models).select("path_id", F.col("cluster").cast("long").alias("cluster"), R("score").alias("score"))


def kmeans_distortion_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distortion of the first assignment, summed over rows."""
    s = paths.clock_angles(spark, sf_dir)
    return kmeans.assign_native(s, kmeans.first_centroids(s, CLOCK_K)).groupBy(F.col("cluster").cast("long").alias("cluster")).agg(F.count("*").alias("n"), R(F.sum("score"), 5).alias("distortion"))


def kmeans_recentre_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = paths.clock_angles(spark, sf_dir)
    means = kmeans.recentre_native(kmeans.assign_native(s, kmeans.first_centroids(s, CLOCK_K)))
    return means.select(F.col("cluster").cast("long").alias("cluster"), "n", F.posexplode("mu").alias("pos", "m")).select("cluster", "n", "pos", R("m").alias("mu"))


def kmeans_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = step_headings(spark, sf_dir)
    return assign(s, kmeans.best(fit_circular_kmeans(s, 10, restarts=5)))


def kmeans_empty_farthest(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = step_headings(spark, sf_dir)
    return assign(s, fit_circular_kmeans(s, 12, empty="farthest", seeding="first"))


def kmeans_random_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = step_headings(spark, sf_dir)
    return assign(s, kmeans.best(fit_circular_kmeans(s, 10, restarts=3, seeding="random")))


def kmeans_squared_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = step_headings(spark, sf_dir)
    return assign(s, kmeans.best(fit_circular_kmeans(s, 10, restarts=3, power=2)))


def kmeans_oversampled_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .operators.seeding import seed_parallel

    s = step_headings(spark, sf_dir)
    return assign(s, fit_circular_kmeans(s, 10, seeds=seed_parallel(s, 10)))


def kmeanspp_seeds_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two draws in proportion to distance, by numbers that every engine repeats."""
    from .operators.seeding import seed_native

    return seed_native(paths.clock_angles(spark, sf_dir), 2).select("step", "path_id")


def euclid_kmeans_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One round of the plain form on raw angles, from the first shapes."""
    s = paths.clock_angles(spark, sf_dir)
    c = kmeans.first_centroids(s, CLOCK_K)
    pairs = s.select("path_id", "omega").crossJoin(F.broadcast(c))
    near = pairs.groupBy("path_id").agg(F.min(F.struct(F.round(C.euclid2("omega", "mu"), 10).alias("score"), "cluster")).alias("w"))
    return near.select("path_id", F.col("w.cluster").cast("long").alias("cluster"), R("w.score").alias("score"))


def euclid_kmeans_space(space: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        source = step_headings(spark, sf_dir) if space == "angles" else paths.embedding_steps(spark, sf_dir)
        rows, models = baselines.euclid_kmeans(source, 10, space, restarts=3)
        return assign(rows, kmeans.best(models))

    run.__name__ = f"euclid_kmeans_{space}"
    return run


def mllib_kmeans_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.mllib_kmeans(unit_vectors(step_headings(spark, sf_dir)), 10)


def cn_logdensity_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Log densities of all shapes under three components of concentration 1."""
    s = paths.clock_angles(spark, sf_dir)
    pairs = s.crossJoin(F.broadcast(mixture.model_frame(s, CLOCK_K)))
    return pairs.select("path_id", F.col("cluster").cast("long").alias("cluster"), R(mixture.cn_log_density(F.col("omega"), F.col("mu"), F.col("kappa"))).alias("log_density"))


def responsibilities_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = paths.clock_angles(spark, sf_dir)
    return mixture.weights_native(s, mixture.model_frame(s, CLOCK_K)).select("path_id", F.col("cluster").cast("long").alias("cluster"), R("w").alias("w"), R("ll").alias("ll"))


def em_query(name: str, kappa: str, prior: tuple[float, float] | None):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = paths.clock_angles(spark, sf_dir)
        out = mixture.em_round_native(s, mixture.model_frame(s, CLOCK_K), kappa, prior)
        return out.select(F.col("cluster").cast("long").alias("cluster"), "pos", R("alpha", 5).alias("alpha"), R("mu", 5).alias("mu"), R("kappa", 5).alias("kappa"))

    run.__name__ = f"em_step_{name}_clock"
    return run


#: The EM queries: concentration form and prior; a strong prior, so that it shows.
EMS = {"free": ("free", None), "tied": ("tied", None), "prior": ("free", (0.05, -0.05)), "prior_tied": ("tied", (0.05, -0.05))}


def cn_full_kernel_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dependent kernel about angle 1, with concentration 2 and dependence 0.3 between neighbours."""
    s = paths.clock_angles(spark, sf_dir)
    const = lambda v: F.transform("omega", lambda _: F.lit(v))
    lam = F.transform("omega", lambda _, i: F.transform("omega", lambda _, j: F.when(F.abs(i - j) == 1, F.lit(0.3)).otherwise(F.lit(0.0))))
    return s.select("path_id", R(mixture.cn_full_log_kernel(F.col("omega"), const(1.0), const(2.0), lam)).alias("log_kernel"))


def fitted_query(name: str, fit):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        units = workloads.settled_units(shape_vectors(paths.events_walk(spark, sf_dir), 50, 0.01))
        return assign(units, kmeans.best(fit(units)))

    run.__name__ = name
    return run


FITS = {
    "kmeans_events": lambda u: fit_circular_kmeans(u, 4, 5),
    "cn_mixture_events": lambda u: mixture.fit_cn_mixture(u, 4, 3),
    "cn_mixture_tied_events": lambda u: mixture.fit_cn_mixture(u, 4, 3, kappa="tied"),
    "cn_mixture_map_events": lambda u: mixture.fit_cn_mixture(u, 4, 3, prior_mode="map"),
    "cn_mixture_no_prior_events": lambda u: baselines.mixture_without_prior(u, 4, restarts=3),
    "cn_mixture_by_rows_events": lambda u: mixture.fit_cn_mixture(u, 4, 1, axis="rows"),
    "sparse_factor_events": lambda u: fit_sparse_factor(u, 4, 3),
    "sparse_factor_ridge_events": lambda u: fit_sparse_factor(u, 4, 3, eta=1.0),
    "sparse_factor_unit_events": lambda u: fit_sparse_factor(u, 4, 3, normalise="unit_columns"),
    "semi_factor_events": lambda u: baselines.semi_factor(u, 4, restarts=3),
    "nonnegative_factor_events": lambda u: baselines.nonnegative_factor(u, 4, restarts=3),
}


def factor_centroids(spark: SparkSession, sf_dir: str) -> DataFrame:
    units = workloads.settled_units(shape_vectors(paths.events_walk(spark, sf_dir), 50, 0.01))
    best = kmeans.best(fit_sparse_factor(units, 4, 3))
    return spark.createDataFrame([(j, row.tolist()) for j, row in enumerate(best.centroids())], "cluster int, mu array<double>")


def mixture_state_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    units = workloads.settled_units(shape_vectors(paths.events_walk(spark, sf_dir), 50, 0.01))
    m = kmeans.best(mixture.fit_cn_mixture(units, 4, 3))
    return spark.createDataFrame([(j, float(m.alpha[j]), m.mu[j].tolist(), m.conc[j].tolist(), m.loglik) for j in range(m.k)], "cluster int, alpha double, mu array<double>, kappa array<double>, loglik double")


def unit_vectors_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    u = unit_vectors(paths.clock_angles(spark, sf_dir))
    return u.select("path_id", F.posexplode("cs").alias("pos", "v")).select("path_id", "pos", R("v").alias("v"))


def factor_w_step_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The W step for weights fixed by the path: (1, p mod 3) with a ridge of 0.5, solved in closed form."""
    u = unit_vectors(paths.clock_angles(spark, sf_dir)).withColumn("h2", F.pmod("path_id", F.lit(3)).cast("double"))
    g = u.agg((F.count("*") + 0.5).alias("a"), F.sum("h2").alias("b"), (F.sum(F.col("h2") * F.col("h2")) + 0.5).alias("c"))
    v = u.select("h2", F.posexplode("cs").alias("pos", "v")).groupBy("pos").agg(F.sum("v").alias("v1"), F.sum(F.col("v") * F.col("h2")).alias("v2")).crossJoin(F.broadcast(g))
    det = F.col("a") * F.col("c") - F.col("b") * F.col("b")
    return v.select("pos", R((F.col("v1") * F.col("c") - F.col("v2") * F.col("b")) / det).alias("w1"), R((F.col("v2") * F.col("a") - F.col("v1") * F.col("b")) / det).alias("w2"))


def fixed_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Run records of fixed labellings, the path's number modulo k."""
    s = paths.clock_angles(spark, sf_dir)
    rows = s.crossJoin(F.broadcast(spark.range(1, 7).select(F.col("id").cast("int").alias("k"))))
    sums = rows.select("k", F.pmod("path_id", "k").alias("cluster"), F.posexplode("omega").alias("pos", "a")).groupBy("k", "cluster", "pos").agg((F.count("*") * (1 - C.resultant("a"))).alias("j"))
    return sums.groupBy("k").agg(F.sum("j").alias("objective")).withColumn("method", F.lit("fixed"))


def elbow_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return selection.elbow_scores(fixed_runs(spark, sf_dir)).select("method", "k", R("objective", 5).alias("objective"), R("drop", 5).alias("drop"))


def mdl_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = fixed_runs(spark, sf_dir).crossJoin(paths.clock_angles(spark, sf_dir).agg(F.count("*").alias("m")))
    free, tied = F.col("k") * 11, F.col("k") * 7
    return rows.select("k", R(selection.mdl(-F.col("objective"), free, F.col("m")), 4).alias("mdl_free"), R(selection.mdl(-F.col("objective"), tied, F.col("m")), 4).alias("mdl_tied"))


def fixed_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = paths.clock_angles(spark, sf_dir).select("path_id")
    grid = spark.range(2, 5).select(F.col("id").cast("int").alias("k")).crossJoin(spark.range(4).select(F.col("id").cast("int").alias("restart")))
    return s.crossJoin(F.broadcast(grid)).withColumn("cluster", F.pmod(F.floor(F.col("path_id") / (F.col("restart") + 1)), "k").cast("int"))


def consistency_direct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return selection.consistency_direct(fixed_labels(spark, sf_dir)).select("k", R("rho").alias("rho"))


def consistency_contingency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return selection.consistency(fixed_labels(spark, sf_dir)).select("k", R("rho").alias("rho"))


def fake_assignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("path_id"), F.pmod(F.col("vec_id"), F.lit(7)).cast("int").alias("cluster"))


def exact_recovery_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trial 0 renames the classes, trial 1 mixes them."""
    e = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("path_id"), "label")
    trials = e.select("path_id", F.lit(0).alias("restart"), F.pmod(F.col("label") + 3, F.lit(10)).alias("cluster")).unionByName(e.select("path_id", F.lit(1).alias("restart"), F.pmod(F.col("path_id"), F.lit(10)).cast("int").alias("cluster")))
    return evaluate.exact_recovery(trials, e, ["restart"])


def cells_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.contingency(fake_assignment(spark, sf_dir), paths.embedding_truth(spark, sf_dir))


def purity_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.purity(cells_of(spark, sf_dir)).select(R("purity").alias("purity"))


def ari_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.adjusted_rand(cells_of(spark, sf_dir)).select(R("ari").alias("ari"))


def nmi_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return evaluate.mutual_information(cells_of(spark, sf_dir)).select(R("nmi").alias("nmi"))


def recovery_table_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.recovery_table(spark, sf_dir, 10, (1.0, 0.01, 0.0))


def beta_study_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.beta_study(spark, sf_dir, 6, (0.0, 0.1, 1.0))


def selection_table_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.selection_table(spark, sf_dir, [1, 2, 3, 4, 5], 3, ("roundabout", "circles"))


def selection_by_smoothing_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.selection_by_smoothing(spark, sf_dir, [2, 3, 4, 5], 3, (0.01,))


def field_set_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.field_set(spark, sf_dir, [1, 2, 3, 4], 2)


def stair_set_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.stair_set(spark, sf_dir, [1, 2, 3, 4], 2)


def prior_ablation_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.prior_ablation(spark, sf_dir, 3)


def auto_dimension(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.auto_dimension(spark, sf_dir)


def fake_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("path_id"), F.pmod("c_custkey", F.lit(4)).cast("int").alias("cluster"))


def cluster_profile_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda n: table(spark, sf_dir, n)
    return relational.profile_rollup(fake_customers(spark, sf_dir), t("customer"), t("nation"), t("region")).select("r_name", "cluster", "n", R("balance", 4).alias("balance"))


def profile_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = relational.profile_pivot(fake_customers(spark, sf_dir), table(spark, sf_dir, "customer"))
    return out.select("c_mktsegment", *(F.coalesce(F.col(str(k)), F.lit(0)).alias(f"cluster_{k}") for k in range(4)))


def cluster_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = relational.profile_cube(fake_customers(spark, sf_dir), table(spark, sf_dir, "customer"))
    return out.select("c_mktsegment", "cluster", "level", "n", R("total", 2).alias("total"), R("spread", 4).alias("spread"))


def cluster_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.profile_sets(fake_customers(spark, sf_dir), table(spark, sf_dir, "customer")).select("c_mktsegment", "cluster", "c_nationkey", "n")


def rough_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct customers and median balances from sketches."""
    return relational.rough_profile(fake_customers(spark, sf_dir), table(spark, sf_dir, "customer"))


def users_on_both_sides(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events and orders of each user, also where one is missing."""
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("who"))
    return relational.both_sides(e, table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("who")), "who")


def score_ranks_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = relational.ranked_scores(kmeans_assign_clock(spark, sf_dir))
    return out.select("cluster", "path_id", "part", "rank", "dense", R("share").alias("share"))


def last_day_direction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.direction_of_last_hours(spark, sf_dir).select("event_id", "n", R("angle", 5).alias("angle"))


def props_map_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.props_as_map(spark, sf_dir)


def matched_accuracy_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The share of paths right under the best one-to-one naming."""
    return spark.createDataFrame([(evaluate.matched_accuracy(cells_of(spark, sf_dir)),)], "accuracy double")


def asof_event_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("who"), paths.micros("ts").alias("us"), F.col("event_id").alias("id"))
    o = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("who"), paths.micros("o_orderdate").alias("us"), "o_orderkey")
    return relational.asof_latest(e, o, "who", "us", "o_orderkey").select(F.col("id").alias("event_id"), "latest")


def interval_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.overlap_counts(relational.sessions(spark, sf_dir))


def semi_long_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    long = o.groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 4")
    return table(spark, sf_dir, "customer").join(long, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey", "c_mktsegment")


def anti_short_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    long = o.groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 4")
    return table(spark, sf_dir, "customer").join(long, F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey", "c_mktsegment")


def set_ops_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "customer")
    a = c.select("c_custkey", F.pmod("c_custkey", F.lit(3)).alias("cluster"))
    b = c.select("c_custkey", F.pmod(F.col("c_custkey") * 2, F.lit(3)).alias("cluster"))
    return a.intersect(b).withColumn("kind", F.lit("same")).unionByName(a.exceptAll(b).withColumn("kind", F.lit("only_first")))


def moving_direction_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.moving_direction(spark, sf_dir).select("event_id", R("angle").alias("angle"))


def session_gap_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.sessions(spark, sf_dir)


def top_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.outliers(paths.clock_angles(spark, sf_dir), 4).select(F.col("cluster").cast("long").alias("cluster"), "place", "path_id", R("score").alias("score"))


def json_props_angles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.props_by_type(spark, sf_dir).select("event_type", "n", "k_sum", R("resultant").alias("resultant"))


def stream_daily_direction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .streaming import paths as streams

    out = streams.once(streams.daily_direction(streams.event_stream(spark, sf_dir)))
    return out.select("day", "event_type", "n", R("mu", 5).alias("mu"), R("resultant", 5).alias("resultant"))


def stream_sliding_direction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .streaming import paths as streams

    return streams.once(streams.daily_direction(streams.event_stream(spark, sf_dir), "6 hours"))


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .streaming import paths as streams

    return streams.once(streams.session_paths(streams.event_stream(spark, sf_dir), late=None)).select("user_id", "first", "n")


def sql_functions_clock(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The SQL functions at work, inlined by the optimiser."""
    from .functions import sqlapi

    sqlapi.register(spark)
    sqlapi.shape_view(paths.clock_angles(spark, sf_dir), "clock_shapes")
    zero = "array(0D, 0D, 0D, 0D, 0D)"
    return spark.sql(f"SELECT path_id, round(shape_distance(omega, {zero}), 6) + 0D AS score, round(portable_uniform(path_id), 9) AS u FROM clock_shapes")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Walks to shapes, shapes to clusters, clusters to a profile."""
    units = workloads.settled_units(shape_vectors(paths.events_walk(spark, sf_dir), 50, 0.01))
    best = kmeans.best(fit_circular_kmeans(units, 4, 5))
    return assign(units, best).groupBy("cluster").agg(F.count("*").alias("paths"), F.avg("score").alias("mean_distance"), F.max("score").alias("farthest"))


#: The experiments with all their sets, values, numbers of clusters and runs.
EXPERIMENTS = [workloads.recovery_table, workloads.beta_study, workloads.selection_table, workloads.selection_by_smoothing, workloads.field_set, workloads.stair_set, workloads.prior_ablation]
#: Shrunken forms, for tests only.
SMALL = [recovery_table_small, beta_study_small, selection_table_small, selection_by_smoothing_small, field_set_small, stair_set_small, prior_ablation_small]


def all_queries() -> dict:
    named = [
        chord_parameter_events, time_parameter_events, unit_parameter_events, tie_merge_orders, resample_grid_events, line_angles_orders, polyline_angles_events, spline_angles_events, spline_angles_parts,
        spline_angles_typed, spline_angles_turns, spline_angles_texts, smoothing_sweep_events, rotation_free_embeddings, angle_differences_embeddings, translation_scale_check, rotation_check, segment_distances_events,
        mdl_terms_events, mdl_terms_plus_one_events, characteristic_points_events, characteristic_points_suppliers, optimal_points_typed, suggested_dimension, clock_angles, circular_mean_by_type, resultant_by_type,
        pair_distance_topk, pair_distance_every_50, kmeans_assign_clock, kmeans_iterate_clock, kmeans_engine_clock, kmeans_distortion_clock, kmeans_recentre_clock, kmeans_embeddings, kmeans_empty_farthest, kmeans_random_seeds,
        kmeans_squared_seeds, kmeans_oversampled_seeds, kmeanspp_seeds_clock, euclid_kmeans_clock, mllib_kmeans_embeddings, cn_logdensity_clock, responsibilities_clock, cn_full_kernel_clock, factor_centroids, mixture_state_events,
        unit_vectors_clock, factor_w_step_clock, elbow_table, mdl_table, consistency_direct, consistency_contingency, exact_recovery_embeddings, purity_embeddings, ari_embeddings, nmi_embeddings, *EXPERIMENTS,
        cluster_cube, cluster_grouping_sets, rough_profile, users_on_both_sides, score_ranks_clock, last_day_direction, props_map_json, matched_accuracy_embeddings,
        auto_dimension, cluster_profile_rollup, profile_pivot, asof_event_order,
        interval_overlap, semi_long_paths, anti_short_paths, set_ops_runs, moving_direction_window, session_gap_paths, top_outliers, json_props_angles, stream_daily_direction, stream_sliding_direction, stream_sessions,
        sql_functions_clock,
    ]
    out = {"flagship": flagship}
    out |= {f"points_{n}": points_query(n) for n in ("events_walk", "events_typed", "orders_curve", "supplier_curve", "part_walk", "embedding_steps")}
    out |= {f.__name__: f for f in named}
    out |= {f"spline_angles_embeddings_{n}": spline_query(n, p) for n, p in SPLINES.items()}
    out |= {f"em_step_{n}_clock": em_query(n, *how) for n, how in EMS.items()}
    out |= {n: fitted_query(n, f) for n, f in FITS.items()}
    return out | {f"euclid_kmeans_{s}": euclid_kmeans_space(s) for s in ("angles", "xy", "centred_xy")}
