"""Files that the driver and every executor can reach."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession


_listening: list[list[str]] = []


def work_folder(spark: SparkSession, name: str) -> str:
    """A new folder URI below ``spark.checkpoint.dir``.

    Only on one machine, where that setting is absent, does a local folder stand
    in; a cluster without it is an error, for executors could not see such files.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.conf.get("spark.master", "local").split("[")[0] == "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        base = "file:///tmp/checkpoints"
    if "://" not in base and base.startswith("/"):
        base = f"file://{base}"
    made = f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    for names in _listening:
        names.append(made)
    return made


@contextmanager
def made_folders() -> Iterator[list[str]]:
    """The work folders made inside, for a caller that deletes them when nothing reads them any more."""
    names: list[str] = []
    _listening.append(names)
    try:
        yield names
    finally:
        _listening.remove(names)


def opened(uri: str) -> tuple[fs.FileSystem, str]:
    """The Arrow file system of a URI, and the path in it."""
    return fs.FileSystem.from_uri(uri)


def settled(df: DataFrame, uri: str) -> DataFrame:
    """Write a frame as Parquet in the shared folder and read it back: its lineage ends here."""
    df.write.mode("overwrite").parquet(uri)
    return df.sparkSession.read.schema(df.schema).parquet(uri)


def dropped(spark: SparkSession, uri: str) -> None:
    """Delete a folder through Spark's own file system layer."""
    jvm = spark._jvm
    path = jvm.org.apache.hadoop.fs.Path(uri)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
