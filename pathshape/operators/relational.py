"""What stands around the clusterers: profiles, as-of and interval joins, sets, windows, nearest paths."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import circular as C
from ..sources.files import scratch_folder
from ..sources.paths import EVENT_TYPES, gap_paths, micros, table, type_number


def profile_rollup(assigned: DataFrame, customers: DataFrame, nations: DataFrame, regions: DataFrame) -> DataFrame:
    """Counts and mean balances by region and cluster, with subtotals; the dimension tables have fixed sizes."""
    rows = assigned.join(customers, F.col("path_id") == F.col("c_custkey")).join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(regions), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.rollup("r_name", "cluster").agg(F.count("*").alias("n"), F.avg("c_acctbal").alias("balance"))


def profile_pivot(assigned: DataFrame, customers: DataFrame) -> DataFrame:
    rows = assigned.join(customers, F.col("path_id") == F.col("c_custkey"))
    return rows.groupBy("c_mktsegment").pivot("cluster", [0, 1, 2, 3]).agg(F.count("path_id"))


def profile_cube(assigned: DataFrame, customers: DataFrame) -> DataFrame:
    """``c_mktsegment, cluster, level, n, total, spread``: all subtotals by segment and cluster; ``level`` tells which are subtotals."""
    rows = assigned.join(customers, F.col("path_id") == F.col("c_custkey"))
    return rows.cube("c_mktsegment", "cluster").agg(F.grouping_id().cast("int").alias("level"), F.count("*").alias("n"), F.sum("c_acctbal").alias("total"), F.stddev_samp("c_acctbal").alias("spread"))


def profile_sets(assigned: DataFrame, customers: DataFrame) -> DataFrame:
    """``c_mktsegment, cluster, c_nationkey, n``: counts by segment, by cluster and nation, and of all, in one pass."""
    rows = assigned.join(customers, F.col("path_id") == F.col("c_custkey"))
    each, one, none = [F.col("c_mktsegment")], [F.col("cluster"), F.col("c_nationkey")], []
    return rows.groupingSets([each, one, none], "c_mktsegment", "cluster", "c_nationkey").agg(F.count("*").alias("n"))


def rough_profile(assigned: DataFrame, customers: DataFrame, error: float = 0.02, accuracy: int = 10_000) -> DataFrame:
    """``cluster, customers, median``: sketches of fixed size for each cluster, a distinct count within ``error`` and a median within one rank in ``accuracy``."""
    rows = assigned.join(customers, F.col("path_id") == F.col("c_custkey"))
    return rows.groupBy("cluster").agg(F.approx_count_distinct("c_custkey", error).alias("customers"), F.percentile_approx("c_acctbal", 0.5, accuracy).alias("median"))


def both_sides(left: DataFrame, right: DataFrame, key: str) -> DataFrame:
    """``key, n_left, n_right``: how many rows either side has of each key, also where the other has none."""
    count = lambda d, n: d.groupBy(key).agg(F.count("*").alias(n))
    out = count(left, "n_left").join(count(right, "n_right"), key, "full_outer")
    return out.select(key, F.coalesce("n_left", F.lit(0)).alias("n_left"), F.coalesce("n_right", F.lit(0)).alias("n_right"))


def ranked_scores(scores: DataFrame, parts: int = 4) -> DataFrame:
    """``cluster, path_id, part, rank, dense, share``: where each path's score stands in its cluster; ``part`` settles ties by the path."""
    by_score = Window.partitionBy("cluster").orderBy("score")
    return scores.select("cluster", "path_id", F.ntile(parts).over(Window.partitionBy("cluster").orderBy("score", "path_id")).alias("part"), F.rank().over(by_score).alias("rank"), F.dense_rank().over(by_score).alias("dense"), F.percent_rank().over(by_score).alias("share"))


def direction_of_last_hours(spark: SparkSession, sf_dir: str, hours: int = 24) -> DataFrame:
    """``event_id, n, angle``: events of a user in the hours up to each event, by value of the clock, and their circular mean."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", micros("ts").alias("us"), (2 * math.pi * type_number("event_type") / len(EVENT_TYPES)).alias("a"))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-hours * 3_600_000_000, 0)
    s, c = F.sum(F.sin("a")).over(w), F.sum(F.cos("a")).over(w)
    return e.select("event_id", F.count("*").over(w).alias("n"), F.when(F.hypot(s, c) > 1e-9, C.heading(s, c)).alias("angle"))


def asof_latest(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """Each left row (``by, at, id``) with the latest right ``value`` at or before it: one union, one window.

    A time with several values gives the largest.
    """
    both = left.select(by, at, "id", F.lit(1).alias("side"), F.lit(None).cast("long").alias("v")).unionByName(right.select(by, at, F.lit(None).cast("long").alias("id"), F.lit(0).alias("side"), F.col(value).cast("long").alias("v")))
    w = Window.partitionBy(by).orderBy(at, "side", "v", "id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("latest", F.last("v", ignorenulls=True).over(w)).where("side = 1").select("id", by, "latest")


def sessions(spark: SparkSession, sf_dir: str, hours: float = 6.0) -> DataFrame:
    """``user_id, session, first_us, last_us, n``."""
    return gap_paths(spark, sf_dir, hours).groupBy("user_id", "session").agg(F.min("us").alias("first_us"), F.max("us").alias("last_us"), F.count("*").alias("n"))


DAY = 86_400_000_000


def overlapping(intervals: DataFrame) -> DataFrame:
    """Pairs of intervals of different users that meet, joined on the days they touch; a pair counts on its first common day."""
    cut = intervals.withColumn("day", F.explode(F.sequence(F.floor(F.col("first_us") / DAY), F.floor(F.col("last_us") / DAY))))
    a, b = cut.alias("a"), cut.alias("b")
    meet = F.expr(f"a.day = b.day AND a.user_id < b.user_id AND a.first_us <= b.last_us AND b.first_us <= a.last_us AND a.day = floor(greatest(a.first_us, b.first_us) / {DAY})")
    return a.join(b, meet).select(F.col("a.user_id").alias("a_user"), F.col("a.session").alias("a_session"), F.col("b.user_id").alias("b_user"), F.col("b.session").alias("b_session"))


#: Ends of intervals that are counted together in a task.
ENDS = 1 << 18


def overlap_counts(intervals: DataFrame, most: int = ENDS) -> DataFrame:
    """``a_user, n``: how many intervals of larger users a user's intervals meet, counted without listing the pairs.

    An interval meets those that begin until its end, less those that end before
    its beginning. Both are counts of points in a quarter of the plane of times and
    users: time and users are cut at quantiles, pairs of one piece of time are counted there,
    pairs of different ones in their piece of the users, or from a table of counts.
    """
    spark = intervals.sparkSession
    at = scratch_folder(spark, "intervals")
    intervals.select(F.col("user_id").cast("long").alias("user_id"), "first_us", "last_us").dropna().write.parquet(at)
    own = spark.read.schema("user_id long, first_us long, last_us long").parquet(at)
    rows = own.count()
    pieces = max(1, -(-4 * rows // most))
    cuts = [i / pieces for i in range(1, pieces)]
    if cuts:
        found = own.agg(F.percentile_approx("first_us", cuts).alias("us"), F.percentile_approx("user_id", cuts).alias("user")).first()
        times, users = np.unique(found["us"]), np.unique(found["user"])
    else:
        times = users = np.empty(0, np.int64)

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # way 0: beginnings, asked by ends; way 1: ends, asked by beginnings. Odd places come after even ones of the same time.
        for batch in batches:
            user, first, last = (c.to_numpy() for c in batch.columns)
            for way, us, asks, odd in ((0, first, False, 0), (0, last, True, 1), (1, last, False, 1), (1, first, True, 0)):
                cell, part = np.searchsorted(times, us, "right"), np.searchsorted(users, user, "right")
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(us), way, np.int32)), pa.array(cell.astype(np.int32)), pa.array(part.astype(np.int32)), pa.array(user), pa.array(2 * us + odd), pa.array(np.full(len(us), asks))], ["way", "cell", "part", "user", "place", "asks"])

    dealt = own.mapInArrow(ends, "way int, cell int, part int, user long, place long, asks boolean")
    # pieces of time times pieces of users
    table_ = np.zeros((2, len(times) + 1, len(users) + 1), np.int64)
    for r in dealt.where("NOT asks").groupBy("way", "cell", "part").agg(F.count("*").alias("n")).collect():
        table_[r["way"], r["cell"], r["part"]] = r["n"]
    below = np.zeros_like(table_)
    # in earlier pieces of time and later ones of the users
    below[:, 1:, :-1] = table_.cumsum(1)[:, :-1, ::-1].cumsum(2)[:, :, ::-1][:, :, 1:]

    def counted(group: pa.Table, place: np.ndarray, more: np.ndarray | int) -> pa.Table:
        asks, user = group.column("asks").to_numpy(), group.column("user").to_numpy()
        n = (points_past(place, user, asks) + more)[asks] * (1 - 2 * group.column("way")[0].as_py())
        names, where = np.unique(user[asks], return_inverse=True)
        total = np.zeros(len(names), np.int64)
        np.add.at(total, where, n)
        return pa.table({"a_user": pa.array(names, pa.int64()), "n": total})

    def in_time(group: pa.Table) -> pa.Table:
        return counted(group, group.column("place").to_numpy(), 0)

    def in_users(group: pa.Table) -> pa.Table:
        cell = group.column("cell").to_numpy().astype(np.int64)
        far = below[group.column("way")[0].as_py(), cell, group.column("part")[0].as_py()]
        return counted(group, 2 * cell + ~group.column("asks").to_numpy(), far)

    one = dealt.groupBy("way", "cell").applyInArrow(in_time, "a_user long, n long")
    if pieces > 1:
        one = one.unionByName(dealt.groupBy("way", "part").applyInArrow(in_users, "a_user long, n long"))
    return one.groupBy("a_user").agg(F.sum("n").alias("n")).where("n > 0")


def points_past(place: np.ndarray, user: np.ndarray, asks: np.ndarray) -> np.ndarray:
    """For each row that asks, the other rows of a smaller place and a larger user, by halving the places again and again."""
    n = len(place)
    rank = np.empty(n, np.int64)
    rank[np.argsort(place, kind="stable")] = np.arange(n)
    # larger users first, of one user those that ask
    order = np.lexsort((~asks, -user))
    rank, asking = rank[order], asks[order]
    out = np.zeros(n, np.int64)
    for bit in range(max(0, n - 1).bit_length()):
        by = np.argsort(rank >> (bit + 1), kind="stable")
        node, late = rank[by] >> (bit + 1), (rank[by] >> bit & 1).astype(bool)
        seen = np.cumsum(~late & ~asking[by])
        start = np.searchsorted(node, node)
        before = np.where(start > 0, seen[start - 1], 0)
        out[by] += np.where(late & asking[by], seen - before, 0)
    result = np.empty(n, np.int64)
    result[order] = out
    return result


def moving_direction(spark: SparkSession, sf_dir: str, last: int = 5) -> DataFrame:
    """``event_id, angle``: circular mean of the headings of each user's last events."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", micros("ts").alias("us"), (2 * math.pi * type_number("event_type") / len(EVENT_TYPES)).alias("a"))
    w = Window.partitionBy("user_id").orderBy("us", "event_id").rowsBetween(1 - last, 0)
    s, c = F.sum(F.sin("a")).over(w), F.sum(F.cos("a")).over(w)
    # sums that cancel but for rounding have no direction
    return e.select("event_id", F.when(F.hypot(s, c) > 1e-9, C.heading(s, c)).alias("angle"))


def outliers(shapes: DataFrame, groups: int, top: int = 3) -> DataFrame:
    """``cluster, path_id, score, place``: the shapes farthest from the mean of their group."""
    own = shapes.select("path_id", "omega", F.pmod("path_id", F.lit(groups)).alias("cluster"))
    from .kmeans import recentre_native

    far = own.join(F.broadcast(recentre_native(own)), "cluster").select("cluster", "path_id", F.round(C.shape_distance("omega", "mu"), 9).alias("score"))
    w = Window.partitionBy("cluster").orderBy(F.desc("score"), "path_id")
    return far.withColumn("place", F.row_number().over(w)).where(F.col("place") <= top)


def nearest_paths(shapes: DataFrame, queries: DataFrame, k: int = 3) -> DataFrame:
    """``query_id, place, path_id, score``: nearest shapes of a stated, small query set against all rows."""
    q = F.broadcast(queries.select(F.col("path_id").alias("query_id"), F.col("omega").alias("q")))
    pairs = shapes.crossJoin(q).where("path_id <> query_id").select("query_id", "path_id", F.round(C.shape_distance("omega", "q"), 9).alias("score"))
    w = Window.partitionBy("query_id").orderBy("score", "path_id")
    return pairs.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def nearest_in_blocks(shapes: DataFrame, queries: DataFrame, k: int = 3, block: int = 4096) -> DataFrame:
    """``query_id, place, path_id, score``: nearest shapes of any number of queries, which meet parts of all rows in blocks."""
    turns = max(1, -(-queries.count() // block))
    parts = int(shapes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    q = queries.select(F.col("path_id").alias("query_id"), F.col("omega").alias("q"), F.pmod(F.xxhash64("path_id"), F.lit(turns)).cast("int").alias("turn"))
    q = q.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    rows = shapes.withColumn("part", F.pmod(F.xxhash64("path_id"), F.lit(parts)).cast("int")).withColumn("turn", F.explode(F.sequence(F.lit(0), F.lit(turns - 1))))
    pairs = rows.join(q, ["part", "turn"]).where("path_id <> query_id").select("query_id", "path_id", F.round(C.shape_distance("omega", "q"), 9).alias("score"))
    w = Window.partitionBy("query_id").orderBy("score", "path_id")
    return pairs.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def props_as_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``event_type, shown``: how many events each type has by ``k`` modulo 3, as a map in JSON, and in all."""
    e = table(spark, sf_dir, "events").select("event_type", F.pmod(F.from_json("props", "k INT")["k"], F.lit(3)).cast("string").alias("k")).where("k IS NOT NULL")
    own = e.groupBy("event_type", "k").agg(F.count("*").alias("n")).groupBy("event_type").agg(F.array_sort(F.collect_list(F.struct("k", "n"))).alias("kn"))
    made = F.map_from_arrays(F.transform("kn", lambda x: x["k"]), F.transform("kn", lambda x: x["n"]))
    return own.select("event_type", F.to_json(made).alias("shown"), F.aggregate(F.map_entries(made), F.lit(0).cast("long"), lambda s, x: s + x["value"]).alias("n"))


def props_by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_type", F.from_json("props", "k INT")["k"].alias("k"))
    a = 2 * math.pi * F.pmod("k", F.lit(12)) / 12
    return e.where("k IS NOT NULL").groupBy("event_type").agg(F.count("*").alias("n"), F.sum("k").alias("k_sum"), C.resultant(a).alias("resultant"))
