import numpy as np
import pytest

from pathshape.operators import spline
from pathshape.oracles import slope_matrix


def path(n=30, seed=0, scale=1.0):
    r = np.random.default_rng(seed)
    return np.cumsum(r.uniform(0.2, 2, n)) * scale, np.cumsum(r.normal(size=(n, 2)), 0) * scale


def cost(tau, v, p, g, gamma):
    h = np.diff(tau)
    bend = (h * (gamma[:-1] ** 2 + gamma[:-1] * gamma[1:] + gamma[1:] ** 2) / 3).sum()
    return p * ((v - g) ** 2).sum() + (1 - p) * bend


def test_no_smoothing_passes_through_the_points():
    tau, v = path()
    g, _ = spline.fit_smoothing_spline(tau[None], v[None], 1.0)
    assert np.allclose(g[0], v, atol=1e-9)


def test_full_smoothing_is_the_regression_line():
    tau, v = path()
    g, gamma = spline.fit_smoothing_spline(tau[None], v[None], 0.0)
    assert np.allclose(g[0, :, 0], np.polyval(np.polyfit(tau, v[:, 0], 1), tau), atol=1e-8) and np.allclose(gamma, 0)


@pytest.mark.parametrize("p", [0.9, 0.1, 1e-3, 1e-5])
def test_no_disturbance_costs_less(p):
    tau, v = path()
    g, gamma = (a[0] for a in spline.fit_smoothing_spline(tau[None], v[None], p))
    base = cost(tau, v[:, 0], p, g[:, 0], gamma[:, 0])
    r = np.random.default_rng(1)
    for _ in range(20):
        other = g[:, :1] + r.normal(size=(len(tau), 1)) * 1e-3
        gg, mm = (a[0] for a in spline.fit_smoothing_spline(tau[None], other[None], 1.0))
        assert cost(tau, v[:, 0], p, gg[:, 0], mm[:, 0]) >= base - 1e-9


@pytest.mark.parametrize("p", [1.0, 0.5, 0.01, 0.0])
def test_bands_agree_with_dense_matrices(p):
    v = path(33, 3)[1]
    tau = np.arange(33.0)
    made = spline.resampled([(tau, v)], 16, p)[0]
    assert np.allclose(made[1], slope_matrix(33, 16, p) @ v, atol=1e-8)


def test_lines_stay_lines_and_ties_are_weighted():
    tau = np.linspace(0, 9, 10)
    xy = np.stack([2 * tau, 1 - tau], 1)
    for p in (1.0, 0.3, 0.0, None):
        assert np.allclose(spline.resampled([(tau, xy)], 7, p)[0][1], [2, -1])
    t, m, w = spline.merged_ties(np.array([0.0, 0.0, 1.0]), np.array([[0.0, 0], [2, 2], [5, 5]]))
    assert t.tolist() == [0, 1] and m.tolist() == [[1, 1], [5, 5]] and w.tolist() == [2, 1]


def test_square_walk_angles():
    xy = np.array([[0.0, 0], [1, 0], [1, 1], [0, 1], [0, 0]])
    a = spline.tangent_angles(spline.resampled([(spline.chord_length(xy), xy)], 9, None)[0][1])
    assert np.allclose(a[[0, 2, 4, 6]], [0, np.pi / 2, np.pi, -np.pi / 2])


def test_a_missing_direction_is_nan():
    assert np.isnan(spline.tangent_angles(np.array([[0.0, 0.0]]))[0])
    assert spline.tangent_angles(np.array([[-1.0, -0.0]]))[0] == np.pi


@pytest.mark.parametrize("p,unit", [(1.0, False), (0.0, False), (0.3, True)])
def test_size_and_place_do_not_matter(p, unit):
    tau, xy = path(20, 5)
    one = spline.tangent_angles(spline.resampled([(spline.chord_length(xy), xy)], 15, p, unit)[0][1])
    big = xy * 10 + 3
    two = spline.tangent_angles(spline.resampled([(spline.chord_length(big), big)], 15, p, unit)[0][1])
    assert np.allclose(np.sin((one - two) / 2), 0, atol=1e-8)


def test_reversal_turns_round():
    tau, xy = path(20, 6)
    one = spline.tangent_angles(spline.resampled([(spline.chord_length(xy), xy)], 15, 0.5)[0][1])
    back = xy[::-1].copy()
    two = spline.tangent_angles(spline.resampled([(spline.chord_length(back), back)], 15, 0.5)[0][1])[::-1]
    assert np.allclose(np.sin((two - one - np.pi) / 2), 0, atol=1e-7)
