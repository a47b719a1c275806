"""Structured Streaming: directions by time window, sessions to shapes, scoring."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..functions import circular as C
from ..operators import spline
from ..sources.files import scratch_folder

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a stream with a zoned timestamp."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(f"{sf_dir}/event[s].parquet")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def clock(ts: str = "ts"):
    return 2 * math.pi * (F.hour(ts) * 3600 + F.minute(ts) * 60 + F.second(ts)) / 86400


def daily_direction(events: DataFrame, slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Circular mean of the time of day by window and event type."""
    window = F.window("ts", "1 day", slide) if slide else F.window("ts", "1 day")
    return events.withWatermark("ts", late).groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"), C.circ_mean(clock()).alias("mu"), C.resultant(clock()).alias("resultant")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n", "mu", "resultant")


def once(frame: DataFrame, mode: str = "complete") -> DataFrame:
    """Run a stream over all that is there now; gives its result as a table of files.

    Each batch is written by the executors under its number, so a batch that runs
    twice replaces itself; of complete results the last one counts.
    """
    spark = frame.sparkSession
    at = scratch_folder(spark, "stream")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/{'last' if mode == 'complete' else f'batch={number}'}")

    query = frame.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{at}-state").trigger(availableNow=True).start()
    query.awaitTermination()
    try:
        return spark.read.schema(frame.schema).parquet(f"{at}/last" if mode == "complete" else at).select(*frame.columns)
    except AnalysisException:  # no batch ran
        return spark.createDataFrame([], frame.schema)


def session_paths(events: DataFrame, gap: str = "12 hours", late: str | None = "2 hours") -> DataFrame:
    """``user_id, first, n, pts``: each user's sessions with their points, told once they have ended; without ``late`` no event is too late."""
    w = F.session_window("ts", gap)
    points = F.array_sort(F.collect_list(F.struct("ts", "event_id", "value", "event_type")))
    events = events.withWatermark("ts", late) if late else events
    return events.groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n"), points.alias("pts")).select("user_id", F.col("w.start").alias("first"), "n", "pts")


class PathBuilder(StatefulProcessor):
    """Keeps a user's steps until there are ``enough``, then tells the shape of the walk and begins anew.

    What a user left unfinished goes when the watermark is ``idle`` milliseconds past the user's last event.
    """

    def __init__(self, enough: int, d: int, smooth: float, idle: int = 86_400_000):
        self.enough, self.d, self.smooth, self.idle = enough, d, smooth, idle

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.steps = handle.getListState("steps", "us long, event_id long, dx double, dy double", ttlDurationMs=None)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        held = [tuple(s) for s in self.steps.get()] if self.steps.exists() else []
        held += [t for r in rows for t in r[["us", "event_id", "dx", "dy"]].itertuples(index=False, name=None)]
        held.sort()
        while len(held) >= self.enough:
            own, held = held[: self.enough], held[self.enough :]
            xy = np.cumsum([s[2:] for s in own], axis=0)
            made = spline.resampled([(spline.chord_length(xy), xy)], self.d, self.smooth)[0]
            yield pd.DataFrame({"user_id": [key[0]], "last_event": [own[-1][1]], "omega": [spline.tangent_angles(made[1]).tolist()]})
        for timer in list(self.handle.listTimers()):
            self.handle.deleteTimer(timer)
        if held:
            self.steps.put(held)
            self.handle.registerTimer(held[-1][0] // 1000 + self.idle)
        else:
            self.steps.clear()

    def handleExpiredTimer(self, key, timer_values, expired_timer_info) -> Iterator[pd.DataFrame]:
        self.steps.clear()
        yield from ()

    def close(self) -> None:
        pass


def built_paths(events: DataFrame, enough: int = 20, d: int = 16, smooth: float = 0.1, late: str = "1 day", idle: int = 86_400_000) -> DataFrame:
    """``user_id, last_event, omega``: shapes of every ``enough`` events of a user, by a stateful operator that forgets idle users."""
    from ..sources.paths import EVENT_TYPES, micros, type_number

    turn = 2 * math.pi * type_number("event_type") / len(EVENT_TYPES)
    steps = events.withWatermark("ts", late).select("ts", "user_id", micros("ts").alias("us"), "event_id", (F.col("value") * F.cos(turn)).alias("dx"), (F.col("value") * F.sin(turn)).alias("dy"))
    return steps.groupBy("user_id").transformWithStateInPandas(PathBuilder(enough, d, smooth, idle), "user_id long, last_event long, omega array<double>", "append", "EventTime")


def score_stream(shapes: DataFrame, model) -> DataFrame:
    """Clusters of streamed shapes (``path_id, omega``) under a fitted model, without state."""
    from ..operators.engine import assign

    return assign(shapes.select("path_id", C.unit_vector("omega").alias("cs")), model)


def mini_batch_centres(model, decay: float = 0.9) -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function that lets a k-means model follow the stream by decayed sums."""
    kept = {"sums": None}

    def update(batch: DataFrame, _: int) -> None:
        from ..operators.engine import one_pass, prepared

        total = one_pass(prepared(batch), {0: model}).get(0)
        if total is None:
            return
        k, d = model.mu.shape
        sums = total[0][2 + k : 2 + k + 2 * k * d].reshape(k, 2 * d)
        kept["sums"] = sums if kept["sums"] is None else decay * kept["sums"] + sums
        s = kept["sums"]
        some = np.hypot(s[:, d:], s[:, :d]) > 1e-12
        model.mu = np.where(some, np.arctan2(s[:, d:], s[:, :d]), model.mu)

    return update


def deduplicated(events: DataFrame, late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """A stream with a static table beside it."""
    return events.join(customers.select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id", "left")
