"""The synthetic path sets of the experiments, seeded by keys and vectors of the given tables."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.circular import portable_uniform
from .paths import table


def keyed(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """``key, rank``: the n least customer keys, ranks from 0."""
    least = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("key")).orderBy("key").limit(n)
    return least.withColumn("rank", F.row_number().over(Window.orderBy("key")) - 1)


def spread(base: DataFrame, points: int) -> DataFrame:
    """One row for each path and point, ``u`` from 0 to 1."""
    return base.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(points - 1)))).withColumn("u", F.col("i") / (points - 1))


def as_points(rows: DataFrame, x: Column, y: Column) -> DataFrame:
    return rows.select(F.col("rank").cast("long").alias("path_id"), (F.col("i") + 1).alias("seq"), F.col("i").cast("double").alias("t"), x.alias("x"), y.alias("y"))


def placed(rows: DataFrame, x: Column, y: Column, salt: int) -> DataFrame:
    """Scaled and shifted by amounts of each path's own."""
    size = 5 + 10 * portable_uniform("key", salt)
    return as_points(rows, size * x + 100 * portable_uniform("key", salt + 1), size * y + 100 * portable_uniform("key", salt + 2))


def truth(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """``path_id, label`` of a set."""
    rules = {"roundabout": (80, lambda r: r % 4), "circles": (100, lambda r: F.when(r % 4 < 2, 0).otherwise(1)), "noisy": (200, lambda r: r % 4), "concentration": (100, lambda r: r % 2)}
    n, rule = rules[name]
    return spark.range(n).select(F.col("id").alias("path_id"), rule(F.col("id")).cast("int").alias("label"))


def roundabout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """80 paths that enter at the bottom, drive counter-clockwise and leave by one of four exits."""
    rows = spread(keyed(spark, sf_dir, 80), 60)
    way = F.pmod("rank", F.lit(4))
    # a quarter of the way in, half of it round, a quarter out
    turn = (way + 1) * math.pi / 2 - 0.3
    u = F.col("u")
    a = -math.pi / 2 + turn * (u - 0.25) * 2
    end = -math.pi / 2 + turn
    out = 1 + (u - 0.75) * 6
    x = F.when(u < 0.25, F.lit(0.0)).when(u <= 0.75, F.cos(a)).otherwise(F.cos(end) * out)
    y = F.when(u < 0.25, -1 - (0.25 - u) * 6).when(u <= 0.75, F.sin(a)).otherwise(F.sin(end) * out)
    return placed(rows, x, y, 10)


def circles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """100 closed paths from any point of a circle, half of them each way round."""
    rows = spread(keyed(spark, sf_dir, 100), 50)
    way = F.when(F.pmod("rank", F.lit(4)) < 2, 1.0).otherwise(-1.0)
    a = 2 * math.pi * portable_uniform("key", 20) + way * 2 * math.pi * F.col("u")
    return placed(rows, F.cos(a), F.sin(a), 21)


def noise(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """``rank, i, ex, ey``: 30 pairs of nearly standard normal numbers for each path, from the vectors' entries."""
    e = table(spark, sf_dir, "embeddings").where(F.col("vec_id") < n)
    v = lambda k: F.element_at("embedding", k).cast("double") * 8
    return e.select(F.col("vec_id").cast("int").alias("rank"), F.explode(F.sequence(F.lit(0), F.lit(29))).alias("i"), "embedding").select("rank", "i", v(F.col("i") + 1).alias("ex"), v(F.col("i") + 31).alias("ey"))


def mean_curve(kind: Column, t: Column) -> Column:
    """Heights of four curves over t from 0 to 60."""
    return F.when(kind == 0, F.lit(0.0)).when(kind == 1, t / 2 + 8 * F.sin(math.pi * t / 60)).when(kind == 2, 1.6 * F.greatest(t - 30, F.lit(0.0))).otherwise(-F.greatest(t - 30, F.lit(0.0)))


def noisy(spark: SparkSession, sf_dir: str, sd: float = 1.5) -> DataFrame:
    """200 noisy paths about four curves."""
    rows = noise(spark, sf_dir, 200)
    t = F.col("i") * (60 / 29)
    return as_points(rows, t + sd * F.col("ex"), mean_curve(F.pmod("rank", F.lit(4)), t) + sd * F.col("ey"))


def concentration(spark: SparkSession, sf_dir: str) -> DataFrame:
    """100 paths about one curve, half of them four times as noisy."""
    rows = noise(spark, sf_dir, 100)
    t = F.col("i") * (60 / 29)
    sd = F.when(F.pmod("rank", F.lit(2)) == 0, 0.5).otherwise(2.0)
    return as_points(rows, t + sd * F.col("ex"), mean_curve(F.lit(1), t) + sd * F.col("ey"))


def near_identical(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Circles without differences in start: paths whose shapes agree almost wholly."""
    rows = spread(keyed(spark, sf_dir, 40), 50)
    way = F.when(F.pmod("rank", F.lit(4)) < 2, 1.0).otherwise(-1.0)
    a = way * 2 * math.pi * F.col("u")
    return placed(rows, F.cos(a), F.sin(a), 30)
