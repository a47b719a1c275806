"""Characteristic points by minimum description length, and the dimension they suggest."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import spline
from .shape import batch_paths, gather_paths


# Columns over segments: structs of sx, sy, ex, ey.
def segment(sx, sy, ex, ey) -> Column:
    name = lambda c, n: (F.col(c) if isinstance(c, str) else c).alias(n)
    return F.struct(name(sx, "sx"), name(sy, "sy"), name(ex, "ex"), name(ey, "ey"))


def segment_length(s: Column) -> Column:
    return F.hypot(s["ex"] - s["sx"], s["ey"] - s["sy"])


def _off_line(base: Column, x: Column, y: Column) -> Column:
    n = segment_length(base)
    cross = (base["ex"] - base["sx"]) * (y - base["sy"]) - (base["ey"] - base["sy"]) * (x - base["sx"])
    return F.when(n > 0, F.abs(cross) / n).otherwise(F.hypot(x - base["sx"], y - base["sy"]))


def perp_distance(base: Column, other: Column) -> Column:
    """Squared sum over sum of the distances of the other's ends to the base line; 0 if both are."""
    a, b = _off_line(base, other["sx"], other["sy"]), _off_line(base, other["ex"], other["ey"])
    return F.when(a + b > 0, (a * a + b * b) / (a + b)).otherwise(F.lit(0.0))


def angle_distance(base: Column, other: Column) -> Column:
    """The other's length times the sine of the angle between, its whole length from a right angle on."""
    n, m = segment_length(base), segment_length(other)
    dot = (base["ex"] - base["sx"]) * (other["ex"] - other["sx"]) + (base["ey"] - base["sy"]) * (other["ey"] - other["sy"])
    cross = (base["ex"] - base["sx"]) * (other["ey"] - other["sy"]) - (base["ey"] - base["sy"]) * (other["ex"] - other["sx"])
    return F.when((n == 0) | (m == 0), F.lit(0.0)).when(dot > 0, F.abs(cross) / n).otherwise(m)


def bits(x: Column, floor: str = "one") -> Column:
    """log2 of at least 1, or of 1 more."""
    return F.log2(F.greatest(x, F.lit(1.0))) if floor == "one" else F.log2(1 + x)


def model_bits(length: Column, floor: str = "one") -> Column:
    return bits(length, floor)


def residual_bits(base: Column, other: Column, floor: str = "one") -> Column:
    """What one segment costs when a chord stands for it."""
    return bits(perp_distance(base, other), floor) + bits(angle_distance(base, other), floor)


# The same in numpy, over all segments of a span.
def _bits(x: np.ndarray, floor: str) -> np.ndarray:
    return np.log2(np.maximum(x, 1)) if floor == "one" else np.log2(1 + x)


def chord_bits(xy: np.ndarray, i: int, j: int, floor: str = "one") -> float:
    """Cost of one chord from point i to point j in place of the segments between."""
    base = xy[j] - xy[i]
    n = float(np.hypot(*base))
    rel = xy[i : j + 1] - xy[i]
    step = np.diff(xy[i : j + 1], axis=0)
    m = np.hypot(step[:, 0], step[:, 1])
    if n > 0:
        off = np.abs(base[0] * rel[:, 1] - base[1] * rel[:, 0]) / n
        dot = step @ base
        turn = np.where(m == 0, 0.0, np.where(dot > 0, np.abs(base[0] * step[:, 1] - base[1] * step[:, 0]) / n, m))
    else:
        off, turn = np.hypot(rel[:, 0], rel[:, 1]), np.zeros(len(m))
    a, b = off[:-1], off[1:]
    both = a + b
    perp = np.divide(a * a + b * b, both, out=np.zeros_like(both), where=both > 0)
    return float(_bits(np.array([n]), floor)[0] + _bits(perp, floor).sum() + _bits(turn, floor).sum())


def greedy_breaks(xy: np.ndarray, floor: str = "one", max_span: int | None = None) -> list[int]:
    """Indices of the characteristic points.

    A chord grows from the last of them until it costs more than the polyline
    under it; the point before becomes the next one. A chord over one segment is
    never cut. ``max_span`` ends a chord after so many segments.
    """
    n = len(xy)
    if n == 0:
        return []
    raw = np.concatenate([[0.0], np.cumsum(_bits(np.hypot(*np.diff(xy, axis=0).T), floor))]) if n > 1 else np.zeros(1)
    marks, at = [0], 1
    while at < n:
        start = marks[-1]
        dear = chord_bits(xy, start, at, floor) > raw[at] - raw[start] + 1e-12
        if at - start >= 2 and (dear or (max_span is not None and at - start > max_span)):
            marks.append(at - 1)
        else:
            at += 1
    return marks if marks[-1] == n - 1 else [*marks, n - 1]


def partition_bits(xy: np.ndarray, marks: list[int], floor: str = "one") -> float:
    return sum(chord_bits(xy, a, b, floor) for a, b in zip(marks, marks[1:], strict=False))


def optimal_breaks(xy: np.ndarray, floor: str = "one") -> list[int]:
    """The cheapest partition of all: dynamic programming over every chord, for short paths."""
    n = len(xy)
    best, prev = [0.0] * n, [0] * n
    for j in range(1, n):
        best[j], prev[j] = min((best[i] + chord_bits(xy, i, j, floor), i) for i in range(j))
    out = [n - 1] if n else []
    while out and out[-1] > 0:
        out.append(prev[out[-1]])
    return out[::-1]


def in_min_steps(xy: np.ndarray) -> np.ndarray:
    """Scaled so that the 5th percentile step is 2, which frees the costs from the unit."""
    step = np.hypot(*np.diff(xy, axis=0).T)
    step = step[step > 0]
    return xy * (2 / np.percentile(step, 5)) if len(step) else xy


def characteristic_points(points: DataFrame, *, floor: str = "one", unit: str = "raw", max_span: int | None = None, smooth: float | None = None, tau: str = "chord", method: str = "greedy") -> DataFrame:
    """``path_id, breaks, n_breaks, bits``: characteristic points of each path.

    With ``smooth`` the path is first smoothed and sampled at twice its number of
    points. ``method='optimal'`` looks at every partition.
    """
    cut = {"greedy": lambda xy: greedy_breaks(xy, floor, max_span), "optimal": lambda xy: optimal_breaks(xy, floor)}[method]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            paths = batch_paths(batch.column(1), tau)
            if smooth is not None:
                able = [k for k, (t, _) in enumerate(paths) if len(t) > 1 and t[-1] > t[0]]
                made = spline.resampled([paths[k] for k in able], [2 * len(paths[k][0]) for k in able], smooth)
                for k, (v, _, _) in zip(able, made, strict=True):
                    paths[k] = paths[k][0], v
            lines = [in_min_steps(xy) if unit == "min_step" and len(xy) > 1 else xy for _, xy in paths]
            marks = [cut(xy) for xy in lines]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(marks, pa.list_(pa.int32())), pa.array([len(m) for m in marks], pa.int32()), pa.array([partition_bits(xy, m, floor) for xy, m in zip(lines, marks, strict=True)], pa.float64())], ["path_id", "breaks", "n_breaks", "bits"])

    kind = dict(points.dtypes)["path_id"]
    return gather_paths(points).mapInArrow(run, f"path_id {kind}, breaks array<int>, n_breaks int, bits double")


def suggest_dimension(points: DataFrame, smooth: float, *, factor: int = 5, **options) -> DataFrame:
    """``most, d``: the largest number of characteristic points after smoothing, and ``factor`` times that."""
    found = characteristic_points(points, smooth=smooth, **options)
    return found.agg(F.max("n_breaks").alias("most"), (F.max("n_breaks") * factor).alias("d"))
