"""From points to shape vectors: one shuffle by path, one Arrow kernel."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import circular as C
from . import spline


def clean_points(points: DataFrame) -> DataFrame:
    """Points with finite coordinates; what ``rejected_points`` counts is left out."""
    finite = lambda c: F.col(c).isNotNull() & ~F.isnan(c) & (F.abs(F.col(c)) < float("inf"))
    return points.where(finite("x") & finite("y"))


def rejected_points(points: DataFrame) -> DataFrame:
    """``path_id, n`` of points without finite coordinates."""
    bad = lambda c: F.col(c).isNull() | F.isnan(c) | (F.abs(F.col(c)) == float("inf"))
    return points.where(bad("x") | bad("y")).groupBy("path_id").agg(F.count("*").alias("n"))


def gather_paths(points: DataFrame) -> DataFrame:
    """``path_id, pts``: each path's points in order."""
    return clean_points(points).groupBy("path_id").agg(F.array_sort(F.collect_list(F.struct("seq", "t", "x", "y"))).alias("pts"))


def scatter_paths(paths: DataFrame) -> DataFrame:
    """The inverse of ``gather_paths``."""
    return paths.select("path_id", F.inline("pts"))


def batch_paths(pts: pa.Array, tau: str) -> list[tuple[np.ndarray, np.ndarray]]:
    """Each path's parameter values and points."""
    ends = pts.offsets.to_numpy()
    flat = pts.values
    get = lambda k: flat.field(k).to_numpy(zero_copy_only=False).astype(float)
    t, x, y = get("t"), get("x"), get("y")
    out = []
    for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True):
        xy = np.stack([x[a:b], y[a:b]], 1)
        out.append((spline.chord_length(xy) if tau == "chord" else t[a:b] - t[a], xy))
    return out


def shape_vectors(points: DataFrame, d: int = 50, smooth: float | None = 1.0, *, tau: str = "chord", rotation_free: bool = False, rotation_features: str = "minus_one", tau_scale: str = "raw", least: int = 4) -> DataFrame:
    """``path_id, omega, degenerate``: tangent directions of each path at ``d`` even parameters.

    ``tau`` is 'chord' (uniform speed) or 'time'. ``rotation_free`` takes wrapped
    differences of neighbours: ``d - 1`` of them, or ``d`` with
    ``rotation_features='keep_d'``. ``tau_scale='unit'`` makes every smoothing value
    blind to size. Paths of fewer than ``least`` points, or of one parameter
    value, have no shape and are left out; a direction that does not exist is
    null and marks the row as degenerate.
    """
    places = d + 1 if rotation_free and rotation_features == "keep_d" else d

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                paths = batch_paths(part.column(1), tau)
                keep = [k for k, (t, _) in enumerate(paths) if len(t) >= least and t[-1] > t[0]]
                made = spline.resampled([paths[k] for k in keep], places, smooth, tau_scale == "unit")
                omega = [spline.tangent_angles(s) for _, s, _ in made]
                if rotation_free:
                    omega = [wrapped(np.diff(o)) for o in omega]
                gone = [bool(np.isnan(o).any()) for o in omega]
                told = pa.array([[None if np.isnan(a) else a for a in o] if g else o for o, g in zip(omega, gone, strict=True)], pa.list_(pa.float64()))
                yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(keep, pa.int64())), told, pa.array(gone, pa.bool_())], ["path_id", "omega", "degenerate"])

    kind = dict(points.dtypes)["path_id"]
    return gather_paths(points).mapInArrow(run, f"path_id {kind}, omega array<double>, degenerate boolean")


def wrapped(a: np.ndarray) -> np.ndarray:
    out = a - 2 * np.pi * np.ceil((a - np.pi) / (2 * np.pi))
    return np.where(out <= -np.pi, np.pi, out)


def resample(points: DataFrame, d: int = 50, smooth: float | None = 1.0, *, tau: str = "chord", tau_scale: str = "raw", least: int = 2) -> DataFrame:
    """``path_id, pos, tau, x, y``: the smoothed paths at ``d`` even parameters."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            paths = batch_paths(batch.column(1), tau)
            keep = [k for k, (t, _) in enumerate(paths) if len(t) >= least and t[-1] > t[0]]
            made = spline.resampled([paths[k] for k in keep], d, smooth, tau_scale == "unit")
            if made:
                yield pa.RecordBatch.from_arrays([
                    batch.column(0).take(pa.array(np.repeat(keep, d))), pa.array(np.tile(np.arange(d, dtype=np.int32), len(made))), pa.array(np.concatenate([m[2] for m in made])),
                    pa.array(np.concatenate([m[0][:, 0] for m in made])), pa.array(np.concatenate([m[0][:, 1] for m in made])),
                ], ["path_id", "pos", "tau", "x", "y"])

    kind = dict(points.dtypes)["path_id"]
    return gather_paths(points).mapInArrow(run, f"path_id {kind}, pos int, tau double, x double, y double")


def smoothing_sweep(points: DataFrame, smooths: list[float], d: int, **options) -> DataFrame:
    """``smooth, path_id, omega, degenerate`` for many smoothing values from one gathering of the paths."""
    tau, unit = options.get("tau", "chord"), options.get("tau_scale", "raw") == "unit"
    free, least = options.get("rotation_free", False), options.get("least", 4)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            paths = batch_paths(batch.column(1), tau)
            keep = [k for k, (t, _) in enumerate(paths) if len(t) >= least and t[-1] > t[0]]
            names = batch.column(0).take(pa.array(keep, pa.int64()))
            for p in smooths:
                omega = [spline.tangent_angles(s) for _, s, _ in spline.resampled([paths[k] for k in keep], d, p, unit)]
                omega = [wrapped(np.diff(o)) for o in omega] if free else omega
                gone = [bool(np.isnan(o).any()) for o in omega]
                told = pa.array([[None if np.isnan(a) else a for a in o] for o in omega], pa.list_(pa.float64()))
                yield pa.RecordBatch.from_arrays([pa.array([p] * len(keep), pa.float64()), names, told, pa.array(gone, pa.bool_())], ["smooth", "path_id", "omega", "degenerate"])

    kind = dict(points.dtypes)["path_id"]
    return gather_paths(points).mapInArrow(run, f"smooth double, path_id {kind}, omega array<double>, degenerate boolean")


def unit_vectors(shapes: DataFrame) -> DataFrame:
    """``path_id, cs`` of the shapes that have every direction: cosines, then sines."""
    return shapes.where("NOT degenerate").select("path_id", C.unit_vector("omega").alias("cs"))
