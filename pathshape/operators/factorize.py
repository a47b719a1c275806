"""Sparse semi-nonnegative factorisation of unit vectors."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

from .engine import Model, fit_many, uniform


#: Sweeps of coordinate descent before weights are solved for by pivoting.
SWEEPS = 4
#: Numbers in the systems of weights that are solved at once.
SOLVED = 1 << 20
#: Rows whose rest is summed at once.
REST = 1024
#: A guess is followed if the weights are so well determined.
DETERMINED = 1e-7


def nonnegative(g: np.ndarray, b: np.ndarray, tol: float = 1e-10, guess: np.ndarray | None = None) -> np.ndarray:
    """Rows h >= 0 that minimise ``h g h' / 2 - h b'`` each.

    A few sweeps of coordinate descent over all rows at once; if columns are so
    alike that it hasn't ended, block pivoting goes on from the weights that
    are positive then. With a guess of the positive weights pivoting comes
    first, unless other weights could be about as good.
    """
    if guess is not None and len(g) < 60:
        own = np.linalg.eigvalsh(g)
        if own[0] > DETERMINED * own[-1] and (settled := pivoted(g, b, guess, tol)) is not None:
            return settled
    h, over = descended(g, b, np.maximum(b / np.maximum(np.diag(g), 1e-12), 0) / max(1, len(g)), SWEEPS, tol)
    if over or len(g) >= 60:
        return h if over else descended(g, b, h, 300, tol)[0]
    settled = pivoted(g, b, h > 0, tol)
    return descended(g, b, h, 300, tol)[0] if settled is None else settled


def descended(g: np.ndarray, b: np.ndarray, h: np.ndarray, sweeps: int, tol: float = 1e-10) -> tuple[np.ndarray, bool]:
    """Coordinate descent from ``h``, for whatever matrix; whether it ended."""
    diag, h = np.maximum(np.diag(g), 1e-12), h.copy()
    for _ in range(sweeps):
        most = 0.0
        for j in range(len(g)):
            new = np.maximum(h[:, j] + (b[:, j] - h @ g[:, j]) / diag[j], 0)
            most = max(most, float(np.abs(new - h[:, j]).max(initial=0)))
            h[:, j] = new
        if most <= tol:
            return h, True
    return h, False


def pivoted(g: np.ndarray, b: np.ndarray, positive: np.ndarray, tol: float = 1e-10) -> np.ndarray | None:
    """The exact weights by block pivoting, from a guess of those that are positive; None if it doesn't settle.

    Each row solves for the weights of its guess and exchanges every weight that
    contradicts it; where that doesn't bring fewer contradictions for a while,
    only the last one.
    """
    n, k = b.shape
    slack = tol * max(1.0, float(np.abs(b).max(initial=0)))
    positive, h = positive.copy(), np.zeros((n, k))
    patience, fewest, rows = np.full(n, 3), np.full(n, k + 1), np.arange(n)
    for _ in range(20 + 5 * k):
        own = positive[rows]
        try:
            h[rows] = now = solved(g, b[rows], own)
        except np.linalg.LinAlgError:
            return None
        wrong = np.where(own, now < -slack, now @ g - b[rows] < -slack)
        count = wrong.sum(1)
        some = count > 0
        rows, wrong, count = rows[some], wrong[some], count[some]
        if not len(rows):
            return np.maximum(h, 0)
        better = count < fewest[rows]
        fewest[rows[better]], patience[rows[better]] = count[better], 3
        patience[rows[~better]] -= 1
        single = np.flatnonzero(patience[rows] < 0)
        if len(single):
            last = k - 1 - np.argmax(wrong[single, ::-1], 1)
            wrong[single] = False
            wrong[single, last] = True
        positive[rows] ^= wrong
    return None


def solved(g: np.ndarray, b: np.ndarray, positive: np.ndarray) -> np.ndarray:
    """Weights of each row that solve its system where they may be positive, and are 0 elsewhere; systems of one size are solved together."""
    h = np.zeros(b.shape)
    sizes = positive.sum(1)
    for size in np.unique(sizes[sizes > 0]).tolist():
        alike = np.flatnonzero(sizes == size)
        step = max(1, SOLVED // (size * size))
        for own in (alike[i : i + step] for i in range(0, len(alike), step)):
            at = np.nonzero(positive[own])[1].reshape(-1, size)
            h[own[:, None], at] = np.linalg.solve(g[at[:, :, None], at[:, None, :]], b[own[:, None], at][:, :, None])[:, :, 0]
    return h


def squared_rest(x: np.ndarray, h: np.ndarray, w: np.ndarray, n: np.ndarray | None = None) -> float:
    """The sum of ``(x - h w')**2``, each row ``n`` times, some rows at a time so that nothing as large as x is made."""
    total = 0.0
    for i in range(0, len(x), REST):
        gap = h[i : i + REST] @ w.T
        gap -= x[i : i + REST]
        total += float(np.vdot(gap, gap) if n is None else n[i : i + REST] @ np.einsum("ij,ij->i", gap, gap))
    return total


def unit_norm(w: np.ndarray) -> np.ndarray:
    """Columns of length 1; empty ones stay."""
    size = np.sqrt((w * w).sum(0))
    return w / np.where(size > 1e-12, size, 1)


@dataclass
class SparseFactor(Model):
    """``sign='semi'``: only the weights H are nonnegative; ``'both'``: the columns W too.

    The objective is ``|V - W H|**2 + eta |W|**2 + beta * sum of squared column
    sums of H``. At eta = 0 the scale of W is free, and with it what beta means.
    ``normalise='unit_columns'`` gives each column of W mean modulus 1 after every
    round, ``'unit_norm'`` length 1, from the first round on.
    """

    eta: float = 0.0
    beta: float = 0.1
    sign: str = "semi"
    normalise: str = "unit_norm"
    tol: float = 1e-6
    w: np.ndarray | None = None
    loss: float = float("nan")
    method = "factor"
    order = "C"

    def stages(self) -> list[Model]:
        return [self]

    def started(self) -> bool:
        return self.w is not None

    def begin(self, seeds: np.ndarray) -> None:
        self.w = seeds.T.copy()
        while self.w.shape[1] < self.k:
            self.w = np.concatenate([self.w, self.w[:, -1:]], 1)
        if self.sign == "both":
            self.w = np.maximum(self.w, 0) + 1e-3
        if self.normalise == "unit_norm":
            self.w = unit_norm(self.w)

    def weights(self, x: np.ndarray) -> np.ndarray:
        g = self.w.T @ self.w + self.beta
        h = nonnegative(g, x @ self.w, guess=None if self.held is None else self.held.get("positive"))
        if self.held is not None:
            self.held["positive"] = h > 0
        return h

    def partial(self, x: np.ndarray, n: np.ndarray | None = None) -> np.ndarray:
        h = self.weights(x)
        rest, size = squared_rest(x, h, self.w, n), h.sum(1) ** 2
        counted = h if n is None else h * n[:, None]
        return np.concatenate([[rest, self.beta * (size.sum() if n is None else n @ size)], (h.T @ counted).ravel(), (x.T @ counted).ravel()])

    def advance(self, total: np.ndarray, rows: int) -> None:
        k = self.k
        self.loss = float(total[0])
        last, self.objective = self.objective, float(total[0] + total[1] + self.eta * (self.w**2).sum())
        self.history.append(self.objective)
        if not np.isnan(last) and abs(last - self.objective) <= self.tol * max(abs(last), 1e-12):
            self.done = self.converged = True
            return
        hh = total[2 : 2 + k * k].reshape(k, k) + self.eta * np.eye(k)
        vh = total[2 + k * k :].reshape(-1, k)
        if self.sign == "both":
            self.w = nonnegative(hh + 1e-12 * np.eye(k), vh)
        else:
            self.w = vh @ np.linalg.pinv(hh, rcond=1e-12, hermitian=True)
        if self.normalise == "unit_columns":
            d = len(self.w) // 2
            size = np.hypot(self.w[:d], self.w[d:]).mean(0)
            self.w /= np.where(size > 1e-12, size, 1)
        elif self.normalise == "unit_norm":
            self.w = unit_norm(self.w)
        self.iters += 1
        if self.iters >= self.max_iter:
            self.done = True

    def label(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        h = self.weights(x)
        return h.argmax(1), h.max(1)

    def centroids(self) -> np.ndarray:
        return factor_centroids(self.w)


def factor_centroids(w: np.ndarray) -> np.ndarray:
    """Directions of the columns, one row of angles for each: lower half over upper half."""
    d = len(w) // 2
    return np.arctan2(w[d:], w[:d]).T


def fit_sparse_factor(shapes: DataFrame, k: int, restarts: int = 1, seed: int = 42, *, eta: float = 0.0, beta: float = 0.1, sign: str = "semi", normalise: str = "unit_norm", max_iter: int = 200, **how) -> list[SparseFactor]:
    return fit_many(shapes, [SparseFactor(k, r, seed, max_iter, eta=eta, beta=beta, sign=sign, normalise=normalise) for r in range(restarts)], **how)


__all__ = ["SparseFactor", "factor_centroids", "fit_sparse_factor", "nonnegative", "uniform"]
