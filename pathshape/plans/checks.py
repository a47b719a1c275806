"""Looks at plans: what tests assert of them."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_nodes(df: DataFrame, name: str) -> int:
    return len(re.findall(rf"\b{name}\b", physical(df)))


def exchanges(df: DataFrame) -> int:
    """Shuffles of the plan, without broadcasts."""
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|Round|Single|rangep)", physical(df)))


def reads_only(df: DataFrame, columns: set[str]) -> bool:
    """Whether every scan's schema stays within some columns."""
    found = re.findall(r"ReadSchema: struct<([^>]*)", physical(df))
    names = {p.split(":")[0] for f in found for p in f.split(",") if ":" in p}
    return names <= columns
