import numpy as np
import pytest

from pathshape.operators import breakpoints as B


def line(n, step):
    return np.stack([np.arange(n) * step, np.zeros(n)], 1)


def corner(n, step):
    half = n // 2
    return np.concatenate([line(half + 1, step), [[half * step, (i + 1) * step] for i in range(n - half - 1)]])


@pytest.mark.parametrize("step,count", [(0.3, 5), (1.0, 12), (1.9, 12), (2.0, 2), (5.0, 2)])
def test_straight_paths_by_step(step, count):
    assert len(B.greedy_breaks(line(12, step))) == count


@pytest.mark.parametrize("step", [2.0, 5.0])
def test_one_corner(step):
    assert len(B.greedy_breaks(corner(15, step))) == 3


def test_plus_one_never_cuts_a_line():
    for step in (0.1, 1.0, 3.0):
        assert B.greedy_breaks(line(20, step), "plus_one") == [0, 19]


def test_ends_and_order_and_optimum():
    r = np.random.default_rng(0)
    for _ in range(20):
        xy = np.cumsum(r.normal(size=(r.integers(2, 25), 2)) * 4, 0)
        marks = B.greedy_breaks(xy)
        assert marks[0] == 0 and marks[-1] == len(xy) - 1 and marks == sorted(set(marks))
        assert B.partition_bits(xy, marks) >= B.partition_bits(xy, B.optimal_breaks(xy)) - 1e-9
        c, s = np.cos(0.7), np.sin(0.7)
        assert B.greedy_breaks(xy @ np.array([[c, s], [-s, c]]) + 9) == marks


def test_short_paths_and_span_guard():
    assert B.greedy_breaks(np.empty((0, 2))) == [] and B.greedy_breaks(line(1, 1.0)) == [0] and B.greedy_breaks(line(2, 1.0)) == [0, 1]
    assert B.greedy_breaks(line(21, 5.0), max_span=5) == [0, 5, 10, 15, 20]
