"""Pre-processing as DataFrame operations: the forms that SQL can repeat."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import circular as C
from .breakpoints import angle_distance, model_bits, perp_distance, residual_bits, segment, segment_length


def by_path(order: str = "seq"):
    return Window.partitionBy("path_id").orderBy(order)


def chord_parameter(points: DataFrame) -> DataFrame:
    """Points with ``tau``: running chord length from 0."""
    w = by_path()
    step = F.hypot(F.col("x") - F.lag("x").over(w), F.col("y") - F.lag("y").over(w))
    return points.withColumn("step", F.coalesce(step, F.lit(0.0))).withColumn("tau", F.sum("step").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("step")


def time_parameter(points: DataFrame) -> DataFrame:
    """Points with ``tau``: time since the first."""
    return points.withColumn("tau", F.col("t") - F.first("t").over(by_path().rowsBetween(Window.unboundedPreceding, 0)))


def unit_parameter(points: DataFrame) -> DataFrame:
    """``tau`` scaled to end at 1."""
    return points.withColumn("tau", F.try_divide("tau", F.max("tau").over(Window.partitionBy("path_id"))))


def merge_ties(points: DataFrame) -> DataFrame:
    """``path_id, tau, x, y, w``: points of one parameter value as their mean, with their number."""
    return points.groupBy("path_id", "tau").agg(F.avg("x").alias("x"), F.avg("y").alias("y"), F.count("*").alias("w"))


def resample_grid(points: DataFrame, d: int) -> DataFrame:
    """``path_id, pos, tau``: d even parameters of each path, ends included."""
    ends = points.groupBy("path_id").agg(F.min("tau").alias("a"), F.max("tau").alias("b"))
    grid = ends.withColumn("pos", F.explode(F.sequence(F.lit(0), F.lit(d - 1))))
    return grid.select("path_id", "pos", (F.col("a") + (F.col("b") - F.col("a")) * F.col("pos") / (d - 1)).alias("tau"))


def knots(points: DataFrame) -> DataFrame:
    """Merged points with the next one: the chords of each path."""
    w = by_path("tau")
    merged = merge_ties(points)
    return merged.select("path_id", "tau", "x", "y", F.lead("tau").over(w).alias("tau2"), F.lead("x").over(w).alias("x2"), F.lead("y").over(w).alias("y2")).where("tau2 IS NOT NULL")


def polyline_angles(points: DataFrame, d: int) -> DataFrame:
    """``path_id, pos, angle`` without a spline: a range join of the grid with the chords."""
    chords, grid = knots(points).alias("c"), resample_grid(points, d).alias("g")
    last = knots(points).groupBy("path_id").agg(F.max("tau").alias("last"))
    inside = F.expr("g.path_id = c.path_id AND g.tau >= c.tau AND (g.tau < c.tau2 OR c.tau = l.last)")
    joined = grid.join(last.alias("l"), F.expr("g.path_id = l.path_id")).join(chords, inside)
    return joined.select("g.path_id", "g.pos", C.heading(F.col("c.y2") - F.col("c.y"), F.col("c.x2") - F.col("c.x")).alias("angle"))


def line_angles(points: DataFrame) -> DataFrame:
    """``path_id, angle`` at full smoothing: the direction of the least-squares line."""
    fit = points.groupBy("path_id").agg(F.regr_slope("y", "tau").alias("sy"), F.regr_slope("x", "tau").alias("sx"), F.count("*").alias("n"))
    return fit.where("n >= 4 AND sx IS NOT NULL").select("path_id", C.heading("sy", "sx").alias("angle"))


def segments(points: DataFrame) -> DataFrame:
    """``path_id, seq, s``: each step as a segment."""
    w = by_path()
    ends = points.select("path_id", "seq", "x", "y", F.lead("x").over(w).alias("x2"), F.lead("y").over(w).alias("y2")).where("x2 IS NOT NULL")
    return ends.select("path_id", "seq", segment("x", "y", "x2", "y2").alias("s"))


def segment_distances(points: DataFrame) -> DataFrame:
    """``path_id, seq, perp, turn``: distances of each segment from the one before."""
    pairs = segments(points).withColumn("base", F.lag("s").over(by_path())).where("base IS NOT NULL")
    return pairs.select("path_id", "seq", perp_distance(F.col("base"), F.col("s")).alias("perp"), angle_distance(F.col("base"), F.col("s")).alias("turn"))


def mdl_terms(points: DataFrame, floor: str = "one") -> DataFrame:
    """``path_id, raw, model, residual``: bits of the polyline, and of one chord in its place."""
    all_ = Window.partitionBy("path_id")
    own = segments(points)
    ends = own.select("path_id", "seq", "s", F.min_by("s", "seq").over(all_).alias("a"), F.max_by("s", "seq").over(all_).alias("b"))
    rows = ends.select("path_id", "s", segment(F.col("a.sx"), F.col("a.sy"), F.col("b.ex"), F.col("b.ey")).alias("chord"))
    return rows.groupBy("path_id").agg(F.sum(model_bits(segment_length(F.col("s")), floor)).alias("raw"), F.max(model_bits(segment_length(F.col("chord")), floor)).alias("model"), F.sum(residual_bits(F.col("chord"), F.col("s"), floor)).alias("residual"))
