import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathshape.operators import spline
from pathshape.operators.kmeans import CircularKMeans
from pathshape.sources import paths
from pathshape.streaming import paths as streams


def test_windows_equal_the_batch(spark, sf_dir):
    got = {(r["day"], r["event_type"]): r["n"] for r in streams.once(streams.daily_direction(streams.event_stream(spark, sf_dir))).collect()}
    e = paths.table(spark, sf_dir, "events")
    want = {(r["day"], r["event_type"]): r["n"] for r in e.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day"), "event_type").agg(F.count("*").alias("n")).collect()}
    assert got == want


@pytest.fixture
def in_files(spark, sf_dir, tmp_path):
    """Events in three files, the last one of old events again."""
    e = paths.table(spark, sf_dir, "events").orderBy("ts").limit(300).collect()
    for k, rows in enumerate([e[:150], e[150:], e[:20]]):
        spark.createDataFrame(rows, streams.EVENTS).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in/{k}")
    return tmp_path / "in"


def read(spark, folder):
    rows = spark.readStream.schema(streams.EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").option("latestFirst", "false").parquet(str(folder))
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def test_repeated_events_count_once(spark, in_files):
    got = streams.once(streams.deduplicated(read(spark, in_files), "3650 days").groupBy("user_id").count())
    assert sum(r["count"] for r in got.collect()) == 300


def test_late_events_are_dropped(spark, in_files):
    kept = streams.once(streams.deduplicated(read(spark, in_files), "1 second"), "append")
    assert kept.select("event_id").distinct().count() == kept.count() == 300


def test_all_sessions_come_out(spark, sf_dir, in_files):
    from pathshape import queries

    told = lambda rows: sorted((r["user_id"], r["first"], r["n"]) for r in rows.collect())
    batch = lambda e: told(e.withColumn("ts", F.col("ts").cast("timestamp")).groupBy(F.session_window("ts", "12 hours").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("first"), "n"))
    assert told(queries.stream_sessions(spark, sf_dir)) == batch(paths.table(spark, sf_dir, "events"))
    files = spark.read.option("recursiveFileLookup", "true").parquet(str(in_files))
    assert told(streams.once(streams.session_paths(read(spark, in_files), late=None))) == batch(files)


def test_built_paths_equal_the_batch(spark, in_files):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = streams.once(streams.built_paths(read(spark, in_files / "0"), 4, 6, 0.5), "append").collect()
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    e = spark.read.parquet(str(in_files / "0")).select("user_id", paths.micros("ts").alias("us"), "event_id", "value", (2 * math.pi * paths.type_number("event_type") / 5).alias("a")).collect()
    want = {}
    for user in {r["user_id"] for r in e}:
        own = sorted((r["us"], r["event_id"], r["value"] * math.cos(r["a"]), r["value"] * math.sin(r["a"])) for r in e if r["user_id"] == user)
        for k in range(0, len(own) - 3, 4):
            xy = np.cumsum([s[2:] for s in own[k : k + 4]], axis=0)
            want[user, own[k + 3][1]] = spline.tangent_angles(spline.resampled([(spline.chord_length(xy), xy)], 6, 0.5)[0][1])
    assert {(r["user_id"], r["last_event"]) for r in got} == set(want)
    assert all(np.allclose(r["omega"], want[r["user_id"], r["last_event"]]) for r in got)


def test_scoring_and_following(spark, tmp_path):
    m = CircularKMeans(2)
    m.mu = np.array([[0.0, 0.0], [2.0, 2.0]])
    rows = [(i, [0.1, 0.2]) if i % 2 else (i, [2.2, 2.4]) for i in range(20)]
    spark.createDataFrame(rows, "path_id long, omega array<double>").write.parquet(f"{tmp_path}/s")
    stream = spark.readStream.schema("path_id long, omega array<double>").parquet(f"{tmp_path}/s")
    got = streams.once(streams.score_stream(stream, m), "append").collect()
    assert all(r["cluster"] == (0 if r["path_id"] % 2 else 1) for r in got) and len(got) == 20
    batch = spark.read.parquet(f"{tmp_path}/s").selectExpr("path_id", "omega", "false AS degenerate")
    streams.mini_batch_centres(m)(batch, 0)
    assert np.allclose(m.mu, [[0.1, 0.2], [2.2, 2.4]])


def test_static_side(spark, sf_dir):
    out = streams.once(streams.with_customers(streams.event_stream(spark, sf_dir), paths.table(spark, sf_dir, "customer")), "append")
    assert out.count() == paths.table(spark, sf_dir, "events").count()
