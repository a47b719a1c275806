"""Registered fits and choices against plain loops over the definitions."""

import itertools
import math

import numpy as np
import pytest

from pathshape import queries, workloads
from pathshape.operators import engine, factorize, kmeans, mixture, selection
from pathshape.operators.shape import shape_vectors
from pathshape.sources import paths


@pytest.fixture(scope="module")
def shapes(spark, sf_dir):
    return workloads.settled(shape_vectors(paths.events_walk(spark, sf_dir), 50, 0.01).where("NOT degenerate"), "twins")


@pytest.fixture(scope="module")
def angles(shapes):
    return {r["path_id"]: r["omega"] for r in shapes.collect()}


def chord(u, v):
    return sum(1 - math.cos(a - b) for a, b in zip(u, v, strict=True))


def test_kmeans_ends_where_no_path_moves(spark, sf_dir, angles):
    rows = queries.all_queries()["kmeans_events"](spark, sf_dir).collect()
    assert {r["path_id"] for r in rows} == set(angles)
    own = {}
    for r in rows:
        own.setdefault(r["cluster"], []).append(angles[r["path_id"]])
    means = {j: [math.atan2(sum(map(math.sin, col)), sum(map(math.cos, col))) for col in zip(*v, strict=True)] for j, v in own.items()}
    for r in rows:
        far = {j: chord(angles[r["path_id"]], m) for j, m in means.items()}
        assert far[r["cluster"]] <= min(far.values()) + 1e-9 and abs(far[r["cluster"]] - r["score"]) < 1e-6


def log_bessel(k):
    """By the mean of exp(k cos) over the circle."""
    grid = np.cos(np.linspace(0, 2 * np.pi, 40_000, endpoint=False))
    return k + math.log(np.exp(k * (grid - 1)).mean())


@pytest.mark.parametrize("kappa", ["free", "tied"])
def test_mixture_ends_where_a_round_changes_little(shapes, angles, kappa):
    m = kmeans.best(mixture.fit_cn_mixture(shapes, 4, 2, kappa=kappa))
    norm = {v: math.log(2 * math.pi) + log_bessel(v) for v in np.unique(m.conc)}

    def joint(omega, alpha, mu, conc):
        return [math.log(alpha[j]) + sum(k * math.cos(a - c) - norm[k] for a, c, k in zip(omega, mu[j], conc[j], strict=True)) if alpha[j] > 0 else -math.inf for j in range(4)]

    total, mass, sums = 0.0, np.zeros(4), np.zeros((4, 2, 50))
    for omega in angles.values():
        j = np.array(joint(omega, m.alpha, m.mu, m.conc))
        ll = j.max() + math.log(np.exp(j - j.max()).sum())
        w = np.exp(j - ll)
        total += ll
        mass += w
        sums += w[:, None, None] * np.array([np.cos(omega), np.sin(omega)])
    assert m.converged and abs(total - m.loglik) < 1e-6 * abs(total)
    assert np.abs(mass / len(angles) - m.alpha).max() < 0.02
    turn = np.arctan2(sums[:, 1], sums[:, 0]) - m.mu
    assert np.abs(np.sin(turn[mass > 0.5] / 2)).max() < 0.05
    if kappa == "tied":
        assert all(len(set(row)) == 1 for row in m.conc.tolist())


def best_weights(g, b):
    """Over all sets of weights that may be positive, the cheapest feasible solution."""
    best = (0.0, np.zeros(len(b)))
    for n in range(1, len(b) + 1):
        for some in map(list, itertools.combinations(range(len(b)), n)):
            h = np.linalg.lstsq(g[np.ix_(some, some)], b[some], rcond=None)[0]
            if (h >= 0).all():
                full = np.zeros(len(b))
                full[some] = h
                best = min(best, (full @ g @ full / 2 - full @ b, full), key=lambda x: x[0])
    return best[1]


def test_factor_weights_and_labels(shapes, angles):
    m = kmeans.best(factorize.fit_sparse_factor(shapes, 4, 2))
    assert np.allclose((m.w**2).sum(0), 1)
    got = {r["path_id"]: r for r in engine.assign(shapes, m).collect()}
    g = m.w.T @ m.w + m.beta
    rest = 0.0
    for i, omega in angles.items():
        x = np.concatenate([np.cos(omega), np.sin(omega)])
        h = best_weights(g, x @ m.w)
        rest += ((x - m.w @ h) ** 2).sum()
        order = np.sort(h)
        assert abs(got[i]["score"] - h.max()) < 1e-4 and (order[-1] - order[-2] < 1e-4 or got[i]["cluster"] == h.argmax())
    total = engine.one_pass(engine.prepared(shapes), {0: m})[0][0]
    assert abs(total[0] - rest) < 1e-4 * rest


def bits(x):
    return math.log2(max(x, 1.0))


def chord_cost(pts, i, j):
    (ax, ay), (bx, by) = pts[i], pts[j]
    dx, dy = bx - ax, by - ay
    n = math.hypot(dx, dy)
    off = lambda p: abs(dx * (p[1] - ay) - dy * (p[0] - ax)) / n if n > 0 else math.hypot(p[0] - ax, p[1] - ay)
    cost = bits(n)
    for p, q in zip(pts[i:j], pts[i + 1 : j + 1], strict=True):
        a, b = off(p), off(q)
        sx, sy = q[0] - p[0], q[1] - p[1]
        m = math.hypot(sx, sy)
        dot = sx * dx + sy * dy
        turn = 0.0 if m == 0 or n == 0 else abs(dx * sy - dy * sx) / n if dot > 0 else m
        cost += bits((a * a + b * b) / (a + b) if a + b > 0 else 0.0) + bits(turn)
    return cost


def test_characteristic_points_by_their_definition(spark, sf_dir):
    pts = {}
    for r in paths.events_walk(spark, sf_dir).orderBy("path_id", "seq").collect():
        pts.setdefault(r["path_id"], []).append((r["x"], r["y"]))
    for r in queries.characteristic_points_events(spark, sf_dir).collect():
        own, marks, at = pts[r["path_id"]], [0], 1
        while at < len(own):
            raw = sum(bits(math.dist(p, q)) for p, q in zip(own[marks[-1] : at], own[marks[-1] + 1 : at + 1], strict=True))
            if at - marks[-1] >= 2 and chord_cost(own, marks[-1], at) > raw + 1e-12:
                marks.append(at - 1)
            else:
                at += 1
        if marks[-1] != len(own) - 1:
            marks.append(len(own) - 1)
        assert r["breaks"] == marks and r["n_breaks"] == len(marks)
        assert math.isclose(r["bits"], sum(chord_cost(own, a, b) for a, b in zip(marks, marks[1:], strict=False)), abs_tol=1e-6)


def test_choices_on_real_fits(shapes, angles):
    runs, models = selection.sweep_many(shapes, [1, 2, 3, 4], 2, ("kmeans", "mixture_free"))
    by = {}
    for m in models:
        by.setdefault((m.method, m.k), []).append(m)
    cost = {k: -max(m.loglik for m in own) + k * (2 * 50 + 1) / 2 * math.log(len(angles)) for (method, k), own in by.items() if method == "mixture_free"}
    assert [tuple(r) for r in selection.best_mdl(runs).collect()] == [("mixture_free", min(cost, key=cost.get))]
    least = {k: min(m.objective for m in own) for (method, k), own in by.items() if method == "kmeans"}
    drop = {k: least[k - 1] - least[k] for k in (2, 3, 4)}
    sharp = {k: drop[k] / drop[k + 1] for k in (2, 3) if drop[k + 1] > 1e-12 and drop[k] > 0.02 * (least[1] - min(least.values()))}
    want = max(sharp, key=sharp.get) if sharp and max(sharp.values()) >= selection.CLEAR else None
    assert {r["method"]: r["k"] for r in selection.elbow(runs.where("method = 'kmeans'")).collect()} == {"kmeans": want}
    labelled = selection.labels(shapes, [m for m in models if m.method == "kmeans"]).where("k > 1").toPandas()
    rho = {}
    for k, own in labelled.groupby("k"):
        together = np.mean([np.equal.outer(r.sort_values("path_id").cluster.to_numpy(), r.sort_values("path_id").cluster.to_numpy()) for _, r in own.groupby("restart")], axis=0)
        rho[k] = float((4 * (together - 0.5) ** 2).mean())
    got = {r["k"]: r["rho"] for r in selection.consistency(selection.labels(shapes, [m for m in models if m.method == "kmeans"]).where("k > 1")).collect()}
    assert got.keys() == rho.keys() and all(abs(got[k] - rho[k]) < 1e-9 for k in rho)
