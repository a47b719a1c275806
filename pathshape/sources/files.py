"""Point files of several formats with declared schemas, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

POINTS = T.StructType([T.StructField("path_id", T.LongType()), T.StructField("seq", T.IntegerType()), T.StructField("t", T.DoubleType()), T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType())])
CORRUPT = T.StructType([*POINTS.fields, T.StructField("_corrupt", T.StringType())])


def read_points(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """Points from parquet, orc, csv (with header), json lines, or text of tab-parted lines.

    Lines that don't parse keep their text in ``_corrupt`` (csv, json) or have
    nulls (text); nothing is inferred.
    """
    if kind in ("parquet", "orc"):
        return spark.read.schema(POINTS).format(kind).load(path)
    if kind in ("csv", "json"):
        return spark.read.schema(CORRUPT).options(mode="PERMISSIVE", columnNameOfCorruptRecord="_corrupt", header="true").format(kind).load(path)
    parts = "split(value, '\\t')"
    names = [(f.name, f.dataType.simpleString()) for f in POINTS.fields]
    return spark.read.text(path).selectExpr(*(f"try_cast(try_element_at({parts}, {i + 1}) AS {kind_}) AS {name}" for i, (name, kind_) in enumerate(names)))


def write_points(points: DataFrame, path: str, kind: str = "parquet") -> None:
    rows = points.select(*(f.name for f in POINTS.fields))
    if kind == "text":
        rows.selectExpr("concat_ws('\\t', *)").write.mode("overwrite").text(path)
    else:
        rows.write.mode("overwrite").options(header="true").format(kind).save(path)


def scratch_folder(spark: SparkSession, name: str) -> str:
    """A new folder below ``spark.checkpoint.dir``, which all executors share; a local one only where the master is local."""
    import uuid

    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if spark.conf.get("spark.master", "local").split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        base = "file:///tmp/checkpoints"
    return f"{'file://' if base.startswith('/') else ''}{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def write_runs(frame: DataFrame, path: str, run_id: str) -> None:
    """Append shapes, assignments or run records under a run's own partition."""
    from pyspark.sql import functions as F

    frame.withColumn("run_id", F.lit(run_id)).write.mode("append").partitionBy("run_id").parquet(path)


def write_bucketed(shapes: DataFrame, name: str, buckets: int) -> None:
    """A table bucketed by path, so that later joins on it don't shuffle."""
    shapes.write.mode("overwrite").bucketBy(buckets, "path_id").sortBy("path_id").saveAsTable(name)


def save_models(spark: SparkSession, models: list, path: str) -> None:
    """Models as rows: what they are and their arrays as JSON."""
    import json

    import numpy as np

    def state(m) -> str:
        plain = lambda v: v.tolist() if isinstance(v, np.ndarray) else v
        return json.dumps({k: plain(v) for k, v in vars(m).items() if isinstance(v, (int, float, str, bool, list, tuple, np.ndarray, type(None)))})

    spark.createDataFrame([(i, m.method, m.k, state(m)) for i, m in enumerate(models)], "model_id int, method string, k int, state string").write.mode("overwrite").json(path)


def load_states(spark: SparkSession, path: str) -> list[dict]:
    import json

    return [json.loads(r["state"]) | {"method": r["method"], "k": r["k"]} for r in spark.read.schema("model_id int, method string, k int, state string").json(path).orderBy("model_id").collect()]
