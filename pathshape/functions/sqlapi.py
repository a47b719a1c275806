"""Functions for SQL: macros that are inlined, vectorised functions, table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult
from pyspark.sql import types as T

from ..operators import breakpoints, spline
from ..operators.factorize import nonnegative
from . import bessel
from .circular import portable_uniform_sql

#: Bodies of the SQL functions; Spark inlines them, so codegen applies.
MACROS = {
    "wrap_angle(a DOUBLE) RETURNS DOUBLE": "CASE WHEN a - 2 * pi() * ceil((a - pi()) / (2 * pi())) <= -pi() THEN pi() ELSE a - 2 * pi() * ceil((a - pi()) / (2 * pi())) END",
    "angle_gap(a DOUBLE, b DOUBLE) RETURNS DOUBLE": "1 - cos(a - b)",
    "shape_distance(u ARRAY<DOUBLE>, v ARRAY<DOUBLE>) RETURNS DOUBLE": "aggregate(zip_with(u, v, (a, b) -> 1 - cos(a - b)), 0D, (s, g) -> s + g)",
    "circ_mean_of_array(u ARRAY<DOUBLE>) RETURNS DOUBLE": "atan2(aggregate(transform(u, a -> sin(a)), 0D, (s, x) -> s + x), aggregate(transform(u, a -> cos(a)), 0D, (s, x) -> s + x))",
    "portable_uniform(k BIGINT) RETURNS DOUBLE": portable_uniform_sql("k", 0),
}


@F.pandas_udf(T.DoubleType())
def inverse_bessel_ratio(r: pd.Series) -> pd.Series:
    return pd.Series(bessel.inverse_bessel_ratio(r.to_numpy(float)))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def spline_angles(tau: pd.Series, x: pd.Series, y: pd.Series, d: pd.Series, smooth: pd.Series) -> pd.Series:
    """Tangent directions of paths given as arrays; the first row's smoothing holds for the batch's rows of its value."""
    out: list = [None] * len(tau)
    for p in smooth.unique():
        rows = np.flatnonzero((smooth == p).to_numpy())
        made = spline.resampled([(np.asarray(tau[i], float), np.stack([x[i], y[i]], 1)) for i in rows], [int(d[i]) for i in rows], float(p))
        for i, (_, slope, _) in zip(rows, made, strict=True):
            out[i] = spline.tangent_angles(slope).tolist()
    return pd.Series(out)


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def nnls_weights(v: pd.Series, w: pd.Series, beta: pd.Series) -> pd.Series:
    """Nonnegative weights of vectors on columns ``w`` (an array of columns), with a sparsity penalty."""
    out = []
    for x, cols, b in zip(v, w, beta, strict=True):
        m = np.stack([np.asarray(c, float) for c in cols], 1)
        out.append(nonnegative(m.T @ m + b, np.asarray(x, float)[None] @ m)[0].tolist())
    return pd.Series(out)


@F.udtf(returnType="place int, x double, y double")
class BreakPoints:
    """``break_points(xs, ys)``: the characteristic points of one path."""

    def eval(self, xs: list, ys: list):
        xy = np.stack([np.asarray(xs, float), np.asarray(ys, float)], 1)
        for i in breakpoints.greedy_breaks(xy):
            yield i, float(xy[i, 0]), float(xy[i, 1])


@F.udtf
class ResampledPoints:
    """``resampled_points(xs, ys, d, smooth)``: even points of the smoothed path, with angles."""

    @staticmethod
    def analyze(xs: AnalyzeArgument, ys: AnalyzeArgument, d: AnalyzeArgument, smooth: AnalyzeArgument) -> AnalyzeResult:
        return AnalyzeResult(T.StructType([T.StructField("pos", T.IntegerType()), T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType()), T.StructField("angle", T.DoubleType())]))

    def eval(self, xs: list, ys: list, d: int, smooth: float):
        xy = np.stack([np.asarray(xs, float), np.asarray(ys, float)], 1)
        value, slope, _ = spline.resampled([(spline.chord_length(xy), xy)], int(d), float(smooth))[0]
        for i, (v, a) in enumerate(zip(value, spline.tangent_angles(slope), strict=True)):
            yield i, float(v[0]), float(v[1]), None if np.isnan(a) else float(a)


def register(spark: SparkSession) -> None:
    """Make all functions known to SQL."""
    for head, body in MACROS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udf.register("inverse_bessel_ratio", inverse_bessel_ratio)
    spark.udf.register("spline_angles", spline_angles)
    spark.udf.register("nnls_weights", nnls_weights)
    spark.udtf.register("break_points", BreakPoints)
    spark.udtf.register("resampled_points", ResampledPoints)


def shape_view(shapes: DataFrame, name: str) -> None:
    shapes.createOrReplaceTempView(name)
