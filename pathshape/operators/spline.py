"""Cubic smoothing splines for many paths at once, in numpy.

A fit to values v with weights w minimises ``p * sum(w * (v - f)**2) + (1 - p)
* integral(f''**2)``. The multipliers u solve a system of five diagonals,
``(p R + (1 - p) Q' W^-1 Q) u = Q' v``; then ``f = v - (1 - p) W^-1 Q u`` at the
knots and ``f'' = p u``. Paths of one length are solved together.
"""

from __future__ import annotations

import numpy as np


def solve_five(d0: np.ndarray, d1: np.ndarray, d2: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Solve symmetric systems with diagonals d0, d1, d2; leading axis: systems, last of b: right sides."""
    m, n = d0.shape
    piv, l1, l2 = np.empty((m, n)), np.zeros((m, n)), np.zeros((m, n))
    x = b.copy()
    for i in range(n):
        p = d0[:, i].copy()
        if i > 0:
            p -= l1[:, i - 1] ** 2 * piv[:, i - 1]
            x[:, i] -= l1[:, i - 1, None] * x[:, i - 1]
        if i > 1:
            p -= l2[:, i - 2] ** 2 * piv[:, i - 2]
            x[:, i] -= l2[:, i - 2, None] * x[:, i - 2]
        piv[:, i] = p
        if i + 1 < n:
            e = d1[:, i].copy()
            if i > 0:
                e -= l2[:, i - 1] * piv[:, i - 1] * l1[:, i - 1]
            l1[:, i] = e / p
        if i + 2 < n:
            l2[:, i] = d2[:, i] / p
    x /= piv[:, :, None]
    for i in range(n - 2, -1, -1):
        x[:, i] -= l1[:, i, None] * x[:, i + 1]
        if i + 2 < n:
            x[:, i] -= l2[:, i, None] * x[:, i + 2]
    return x


def fit_smoothing_spline(tau: np.ndarray, v: np.ndarray, smooth: float, w: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Knot values and second derivatives of the fits to ``v`` (paths, points, columns) at ``tau`` (paths, points).

    ``tau`` must rise strictly. Inside, it is measured in mean steps and
    ``smooth`` is converted, so that long parameters keep their digits.
    """
    m, n = tau.shape
    gamma = np.zeros_like(v)
    if n < 3:
        return v.copy(), gamma
    w = np.ones_like(tau) if w is None else w
    s = (tau[:, -1] - tau[:, 0]) / (n - 1)
    h = np.diff(tau, axis=1) / s[:, None]
    cube = s**3
    p = (smooth * cube / (smooth * cube + (1 - smooth)))[:, None]
    a, b = 1 / h[:, :-1], 1 / h[:, 1:]  # rows of Q': a, -(a + b), b
    c = -(a + b)
    iw = 1 / w
    k0 = a * a * iw[:, :-2] + c * c * iw[:, 1:-1] + b * b * iw[:, 2:]
    k1 = c[:, :-1] * a[:, 1:] * iw[:, 1:-2] + b[:, :-1] * c[:, 1:] * iw[:, 2:-1]
    k2 = b[:, :-2] * a[:, 2:] * iw[:, 2:-2]
    r0, r1 = (h[:, :-1] + h[:, 1:]) / 3, h[:, 1:-1] / 6
    rhs = a[:, :, None] * v[:, :-2] + c[:, :, None] * v[:, 1:-1] + b[:, :, None] * v[:, 2:]
    u = solve_five(p * r0 + (1 - p) * k0, p * r1 + (1 - p) * k1, (1 - p) * k2, rhs)
    fitted = v.copy()
    q = (1 - p)[:, :, None] * u
    fitted[:, :-2] -= iw[:, :-2, None] * a[:, :, None] * q
    fitted[:, 1:-1] -= iw[:, 1:-1, None] * c[:, :, None] * q
    fitted[:, 2:] -= iw[:, 2:, None] * b[:, :, None] * q
    gamma[:, 1:-1] = p[:, :, None] * u / (s**2)[:, None, None]
    return fitted, gamma


def evaluate(tau: np.ndarray, g: np.ndarray, gamma: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Values and first derivatives of the splines at ``at`` (paths, places)."""
    n = tau.shape[1]
    if n == 1:
        return np.repeat(g, at.shape[1], axis=1), np.zeros((len(g), at.shape[1], g.shape[2]))
    # one search a path: memory follows points and places, not their product
    i = np.stack([np.searchsorted(knots, places, "right") for knots, places in zip(tau[:, 1:-1], at, strict=True)]) if len(at) else np.zeros(at.shape, int)
    take = lambda z, j: np.take_along_axis(z, j if z.ndim == 2 else j[:, :, None], 1)
    t0, t1 = take(tau, i), take(tau, i + 1)
    h = (t1 - t0)[:, :, None]
    a, b = (t1 - at)[:, :, None] / h, (at - t0)[:, :, None] / h
    g0, g1, m0, m1 = take(g, i), take(g, i + 1), take(gamma, i), take(gamma, i + 1)
    value = a * g0 + b * g1 + ((a**3 - a) * m0 + (b**3 - b) * m1) * h * h / 6
    slope = (g1 - g0) / h - (3 * a * a - 1) / 6 * h * m0 + (3 * b * b - 1) / 6 * h * m1
    return value, slope


def merged_ties(tau: np.ndarray, xy: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Points of one parameter value become their mean, weighted by how many they are."""
    first = np.concatenate([[True], np.diff(tau) > 0])
    run = np.cumsum(first) - 1
    w = np.bincount(run).astype(float)
    mean = np.stack([np.bincount(run, xy[:, k]) / w for k in range(xy.shape[1])], 1)
    return tau[first], mean, w


def chord_length(xy: np.ndarray) -> np.ndarray:
    return np.concatenate([[0.0], np.cumsum(np.hypot(*np.diff(xy, axis=0).T))]) if len(xy) else np.empty(0)


def resampled(paths: list[tuple[np.ndarray, np.ndarray]], d: int | list[int], smooth: float | None, unit_tau: bool = False) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Values and slopes of each path at ``d`` even parameters, ends included, and those parameters.

    A path is ``(tau, xy)``. ``smooth=None`` keeps the polyline: values are
    interpolated linearly, slopes are the chords' (the later one at a knot).
    """
    out: list = [None] * len(paths)
    groups: dict[tuple[int, int], list] = {}
    for k, (tau, xy) in enumerate(paths):
        tau, xy, w = merged_ties(tau, xy)
        if unit_tau and len(tau) > 1:
            tau = tau / tau[-1]
        groups.setdefault((len(tau), d if isinstance(d, int) else d[k]), []).append((k, tau, xy, w))
    for (n, places), own in groups.items():
        ks, tau, xy, w = [o[0] for o in own], np.stack([o[1] for o in own]), np.stack([o[2] for o in own]), np.stack([o[3] for o in own])
        at = tau[:, :1] + (tau[:, -1:] - tau[:, :1]) * (np.arange(places) / max(1, places - 1))
        g, gamma = (xy, np.zeros_like(xy)) if smooth is None else fit_smoothing_spline(tau, xy, smooth, w)
        value, slope = evaluate(tau, g, gamma, at)
        for j, k in enumerate(ks):
            out[k] = value[j], slope[j], at[j]
    return out


def tangent_angles(slope: np.ndarray) -> np.ndarray:
    """Directions in (-pi, pi]; NaN where there is none."""
    out = np.arctan2(slope[..., 1] + 0.0, slope[..., 0] + 0.0)
    out = np.where(out <= -np.pi, np.pi, out)
    return np.where((slope[..., 0] == 0) & (slope[..., 1] == 0), np.nan, out)
