"""The given tables as points ``path_id, seq, t, x, y``."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Order of the event types on the circle. A fixed list.
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(ts: Column | str) -> Column:
    """Microseconds since 1970 of a timestamp with or without zone."""
    c = F.col(ts) if isinstance(ts, str) else ts
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), c.cast("timestamp_ntz"))


def type_number(event_type: Column | str) -> Column:
    c = F.col(event_type) if isinstance(event_type, str) else event_type
    return F.array_position(F.array(*map(F.lit, EVENT_TYPES)), c) - 1


def walk(rows: DataFrame, path: str, order: list[Column | str], dx: Column, dy: Column, t: Column | None = None) -> DataFrame:
    """Running sums of steps, one window over one shuffle.

    The key has its last name before the window, so that gathering by it needs no second shuffle.
    """
    rows = rows.withColumnRenamed(path, "path_id")
    w = Window.partitionBy("path_id").orderBy(*order)
    run = w.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seconds = F.row_number().over(w).cast("double") if t is None else (t - F.first(t).over(run)) / 1e6
    return rows.select("path_id", F.row_number().over(w).alias("seq"), seconds.alias("t"), F.sum(dx).over(run).alias("x"), F.sum(dy).over(run).alias("y"))


def events_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One path for each user: steps as long as the value, headed by the event type."""
    e = table(spark, sf_dir, "events").select("user_id", "event_id", "event_type", "value", micros("ts").alias("us"))
    turn = 2 * math.pi * type_number("event_type") / len(EVENT_TYPES)
    return walk(e, "user_id", ["us", "event_id"], F.col("value") * F.cos(turn), F.col("value") * F.sin(turn), F.col("us"))


def events_typed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One curve (time, running value) for each user and event type; ``path_id`` is ``user * 5 + type``."""
    e = table(spark, sf_dir, "events").select((F.col("user_id") * len(EVENT_TYPES) + type_number("event_type")).alias("path_id"), "event_id", "value", micros("ts").alias("us"))
    w = Window.partitionBy("path_id").orderBy("us", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    t = (F.col("us") - F.first("us").over(w)) / 1e6
    return e.select("path_id", F.row_number().over(Window.partitionBy("path_id").orderBy("us", "event_id")).alias("seq"), t.alias("t"), t.alias("x"), F.sum("value").over(w).alias("y"))


def orders_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One curve for each customer: days since the first order, running price in ten thousands."""
    o = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("path_id"), "o_orderkey", F.to_date("o_orderdate").alias("day"), "o_totalprice")
    by = Window.partitionBy("path_id").orderBy("day", "o_orderkey")
    run = by.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    t = F.datediff("day", F.first("day").over(run)).cast("double")
    return o.select("path_id", F.row_number().over(by).alias("seq"), t.alias("t"), t.alias("x"), (F.sum("o_totalprice").over(run) / 1e4).alias("y"))


def supplier_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One long curve for each supplier: days since the first shipment, running surplus of the day's mean quantity over 25.5."""
    daily = table(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("path_id"), F.to_date("l_shipdate").alias("day")).agg(F.avg("l_quantity").alias("q"))
    by = Window.partitionBy("path_id").orderBy("day")
    run = by.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    t = F.datediff("day", F.first("day").over(run)).cast("double")
    return daily.select("path_id", F.row_number().over(by).alias("seq"), t.alias("t"), t.alias("x"), F.sum(F.col("q") - 25.5).over(run).alias("y"))


def part_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One path for each part: steps as long as the quantity, headed by the line number."""
    l = table(spark, sf_dir, "lineitem").select("l_partkey", "l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "l_extendedprice", "l_quantity")
    turn = 2 * math.pi * F.col("l_linenumber") / 7
    return walk(l, "l_partkey", ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "l_extendedprice", "l_quantity"], F.col("l_quantity") * F.cos(turn), F.col("l_quantity") * F.sin(turn))


def embedding_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of entries as steps, from the origin: labelled paths in integer time."""
    e = table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode(F.transform("embedding", lambda v: v.cast("double"))).alias("i", "v"))
    pairs = e.groupBy("vec_id", F.floor(F.col("i") / 2).cast("int").alias("step")).agg(F.sum(F.when(F.col("i") % 2 == 0, F.col("v"))).alias("dx"), F.sum(F.when(F.col("i") % 2 == 1, F.col("v"))).alias("dy"))
    w = Window.partitionBy("vec_id").orderBy("step").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    points = pairs.select(F.col("vec_id").alias("path_id"), (F.col("step") + 2).alias("seq"), (F.col("step") + 1.0).alias("t"), F.sum("dx").over(w).alias("x"), F.sum("dy").over(w).alias("y"))
    start = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("path_id"), F.lit(1).alias("seq"), F.lit(0.0).alias("t"), F.lit(0.0).alias("x"), F.lit(0.0).alias("y"))
    return start.unionByName(points)


def embedding_truth(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("path_id"), "label")


def clock_angles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shapes without a spline: each user's mean time of day for each event type, as angles. Users without some type are left out."""
    from ..functions import circular as C

    e = table(spark, sf_dir, "events")
    a = 2 * math.pi * F.pmod(micros("ts"), F.lit(86_400_000_000)) / 86_400_000_000.0
    means = e.select("user_id", type_number("event_type").alias("kind"), a.alias("a")).groupBy("user_id", "kind").agg(C.circ_mean("a").alias("mu"))
    full = means.where("mu IS NOT NULL").groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("kind", "mu"))).alias("m"))
    return full.where(F.size("m") == len(EVENT_TYPES)).select(F.col("user_id").alias("path_id"), F.transform("m", lambda x: x["mu"]).alias("omega"), F.lit(False).alias("degenerate"))


def turn_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations: steps as long as the text, headed by role and turn. Short and often degenerate."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.length("text").cast("double").alias("n"), F.coalesce("role", F.lit("")).alias("role"))
    angle = 2 * math.pi * (F.pmod(F.crc32("role"), F.lit(3)) + F.col("turn")) / 8
    return walk(c, "conv_id", ["turn", "role", "n"], F.col("n") * F.cos(angle), F.col("n") * F.sin(angle))


def text_walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents: steps as long as the words, headed by the word's number modulo 8."""
    d = table(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", r"\s+")).alias("i", "w"))
    angle = 2 * math.pi * F.pmod("i", F.lit(8)) / 8
    return walk(d.select("doc_id", "i", F.length("w").cast("double").alias("n")), "doc_id", ["i"], F.col("n") * F.cos(angle), F.col("n") * F.sin(angle))


def long_steps(points: DataFrame, most: float) -> DataFrame:
    """Points without those reached by a step longer than ``most``: a filter for sparse large outliers."""
    w = Window.partitionBy("path_id").orderBy("seq")
    step = F.hypot(F.col("x") - F.lag("x").over(w), F.col("y") - F.lag("y").over(w))
    return points.withColumn("step", step).where("step IS NULL OR step <= " + repr(float(most))).drop("step")


def split_long(points: DataFrame, most: int) -> DataFrame:
    """Paths cut into pieces of at most ``most`` points; ``path_id`` becomes ``path_id, piece``."""
    w = Window.partitionBy("path_id").orderBy("seq")
    return points.withColumn("piece", F.floor((F.row_number().over(w) - 1) / most).cast("int"))


def gap_paths(spark: SparkSession, sf_dir: str, hours: float = 6.0) -> DataFrame:
    """Events cut into sessions at gaps: ``user_id, session, seq, us, value``."""
    e = table(spark, sf_dir, "events").select("user_id", "event_id", "value", micros("ts").alias("us"))
    w = Window.partitionBy("user_id").orderBy("us", "event_id")
    new = F.when(F.col("us") - F.lag("us").over(w) > int(hours * 3_600_000_000), 1).otherwise(0)
    cut = e.withColumn("new", new).withColumn("session", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return cut.select("user_id", "session", F.row_number().over(Window.partitionBy("user_id", "session").orderBy("us", "event_id")).alias("seq"), "us", "value")
