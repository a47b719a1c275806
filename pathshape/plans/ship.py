"""Sends this package's code to the executors of a running session."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

PACKAGE = Path(__file__).resolve().parents[1]
_sent: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Add the package as a zip once for each application.

    Python workers then import it whether or not they share the driver's
    search path.
    """
    context = spark.sparkContext
    if context.applicationId in _sent:
        return
    target = os.path.join(tempfile.mkdtemp(), f"{PACKAGE.name}.zip")
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted(PACKAGE.rglob("*.py")):
            z.write(f, f.relative_to(PACKAGE.parent))
    context.addPyFile(target)
    _sent.add(context.applicationId)
