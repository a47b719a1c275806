"""Modified Bessel functions of order 0 and 1, their ratio and its inverse, in numpy."""

from __future__ import annotations

import numpy as np


def scaled(kappa: np.ndarray, order: int) -> np.ndarray:
    """exp(-kappa) times the Bessel function; no overflow for large arguments."""
    k = np.asarray(kappa, float)
    out = np.empty_like(k)
    low = k <= 40
    x = k[low]
    t, q = np.exp(-x) * (x / 2) ** order, x * x / 4
    s = t.copy()
    for j in range(1, 110):
        t *= q
        t /= j * (j + order)
        s += t
        # terms that fall and are too small to change a sum
        if j > 20 and j % 4 == 0 and np.all(t <= s * 2.0**-56):
            break
    out[low] = s
    x = k[~low]
    t, s = np.ones_like(x), np.ones_like(x)
    for j in range(1, 16):
        t = t * -(4 * order * order - (2 * j - 1) ** 2) / (j * 8 * x)
        s += t
    out[~low] = s / np.sqrt(2 * np.pi * x)
    return out


def log_i0(kappa: np.ndarray) -> np.ndarray:
    k = np.asarray(kappa, float)
    return np.log(scaled(k, 0)) + k


def bessel_ratio(kappa: np.ndarray) -> np.ndarray:
    """Order 1 over order 0, rising from 0 to 1.

    Small arguments by the recurrence ``I(v + 1) / I(v) = 1 / (2 (v + 1) / kappa +
    I(v + 2) / I(v + 1))`` from an order so high that its ratio doesn't matter.
    """
    k = np.asarray(kappa, float)
    out = np.empty_like(k)
    low = k <= 40
    x = k[low]
    with np.errstate(divide="ignore"):
        c = 2 / x
    r = np.zeros_like(x)
    for v in range(int(x.max(initial=0)) + 30, 0, -1):
        r += v * c
        np.divide(1, r, out=r)
    out[low] = r
    x = k[~low]
    out[~low] = scaled(x, 1) / scaled(x, 0)
    return out


def inverse_bessel_ratio(r: np.ndarray | float, near: np.ndarray | None = None) -> np.ndarray:
    """The concentration whose ratio is r, for r in [0, 1).

    A rational start, or the number in ``near`` if it is about that; then Newton steps; the ratio's derivative is
    ``1 - a / kappa - a * a``. Negative r counts as 0. A number is left when its
    step is so small that the next one, about its square, would be rounding.
    """
    r = np.clip(np.asarray(r, float), 0, 1 - 1e-12)
    k = (r * (2 - r * r) / (1 - r * r)).ravel()
    if near is not None:
        k = np.where(np.abs(near.ravel() - k) < 0.1 * k, near.ravel(), k)
    open_, goal = np.arange(k.size), r.ravel()
    for _ in range(60):
        old = k[open_]
        some = np.maximum(old, 1e-12)
        a = bessel_ratio(some)
        slope = np.maximum(1 - a / some - a * a, 1e-300)
        step = (a - goal[open_]) / slope
        new = np.where(old <= 1e-9, 2 * goal[open_], np.maximum(some - step, some / 3))
        k[open_] = new
        open_ = open_[np.abs(new - old) > 1e-9 * np.maximum(1, new)]
        if not len(open_):
            break
    return np.where(r <= 0, 0.0, k.reshape(r.shape))
