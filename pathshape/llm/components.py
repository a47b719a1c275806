"""Connected components by stars, in DataFrame joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import settled


def _smallest(edges: DataFrame) -> DataFrame:
    """``u, m``: the least of each node and its neighbours in a frame of ``u, v`` pairs."""
    return edges.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))


def components(edges: DataFrame, uri: str) -> DataFrame:
    """``node, component`` for every node of ``a, b`` edges; a component's name is its least node.

    Large and small star rounds alternate until no edge changes: each node's
    larger neighbours are tied to its least neighbour, then its smaller ones.
    Minima are pre-aggregated and come back by a join that Spark can split at a
    node with very many edges, so no list of neighbours is gathered. Each round
    is written to the shared folder.
    """
    now = settled(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a < b").distinct(), f"{uri}/stars-0")
    mark, k = None, 0
    while True:
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(now.select(F.col("b").alias("u"), F.col("a").alias("v")))
        large = both.join(_smallest(both), "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # every edge now goes from the larger node u to the smaller node v
        small = large.join(_smallest(large), "u")
        tied = small.select(F.col("v").alias("x"), F.col("m").alias("y")).unionByName(small.select(F.col("u").alias("x"), F.col("m").alias("y")))
        k += 1
        now = settled(tied.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), f"{uri}/stars-{k}")
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        if tuple(seen) == mark:
            break
        mark = tuple(seen)
    # stars: each node has one edge, to its component's least node
    return now.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("component")).unionByName(now.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())
