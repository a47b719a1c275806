import math

import numpy as np
from pyspark.sql import functions as F

from pathshape.functions import bessel
from pathshape.functions import circular as C
from pathshape.operators.baselines import linear_mean


def test_ratio_and_its_inverse():
    r = np.linspace(0, 0.9999, 200)
    assert np.allclose(bessel.bessel_ratio(bessel.inverse_bessel_ratio(r)), r, atol=1e-9)
    assert bessel.inverse_bessel_ratio(-0.1) == 0
    c = 5e-5
    assert bessel.inverse_bessel_ratio((1 - c) / (1 + c)) <= 5000.51
    k = np.array([0.5, 5, 30, 39.9, 40.1, 500])
    assert np.allclose(np.diff(bessel.log_i0(k)) > 0, True)
    grid = np.linspace(-np.pi, np.pi, 20001)
    for x in k:
        assert np.isclose(np.log(np.trapezoid(np.exp(x * (np.cos(grid) - 1)), grid) / (2 * np.pi)) + x, bessel.log_i0(np.array([x]))[0], atol=1e-6)


def one(spark, *cols):
    return spark.range(1).select(*cols).first()


def test_concentrations_near_the_ceiling_take_few_steps(monkeypatch):
    r = 1 - np.geomspace(1e-4, 0.5, 200).reshape(4, 50)
    seen = []
    ratio = bessel.bessel_ratio
    monkeypatch.setattr(bessel, "bessel_ratio", lambda k: seen.append(np.size(k)) or ratio(k))
    k = bessel.inverse_bessel_ratio(r)
    assert k.shape == r.shape and np.abs(ratio(k) - r).max() < 1e-13
    assert len(seen) <= 20 and sum(seen) <= 8 * r.size


def test_bessel_ratio_by_recurrence_and_from_a_near_start(monkeypatch):
    k = np.concatenate([[0.0, 1e-9, 1e-3], np.linspace(0.01, 60, 997)])
    assert np.allclose(bessel.bessel_ratio(k), bessel.scaled(k, 1) / bessel.scaled(k, 0), rtol=1e-13, atol=0)
    seen, ratio = [], bessel.bessel_ratio
    monkeypatch.setattr(bessel, "bessel_ratio", lambda v: seen.append(np.size(v)) or ratio(v))
    r = ratio(k)[1:]
    for near in (k[1:] * 1.0001, k[1:] * 40, np.zeros(len(r))):
        seen.clear()
        assert np.allclose(bessel.inverse_bessel_ratio(r, near), k[1:], rtol=1e-9, atol=1e-12)
        assert len(seen) <= 8 and sum(seen) <= (3 if near[-1] < 61 and near[-1] else 6) * len(r)


def test_column_identities(spark):
    u, v = [0.1, 2.0, -3.0], [1.0, -2.0, 3.0]
    a, b = (F.array(*map(F.lit, x)) for x in (u, v))
    got = one(spark, C.shape_distance(a, b), C.shape_distance(b, a), C.shape_distance(a, a), C.euclid2(C.unit_vector(a), C.unit_vector(b)), C.chord(F.lit(0.3), F.lit(1.0)), C.angle_gap(F.lit(0.3), F.lit(1.0)), C.log_i0(F.lit(25.0)), C.log_i0(F.lit(100.0)))
    assert math.isclose(got[0], got[1]) and got[2] == 0 and math.isclose(got[3] / 2, got[0])
    assert math.isclose(got[4] ** 2, 2 * got[5])
    assert np.allclose([got[6], got[7]], bessel.log_i0(np.array([25.0, 100.0])), atol=1e-6)


def test_wrap_and_heading(spark):
    got = one(spark, C.wrap(F.lit(-math.pi)), C.wrap(F.lit(3 * math.pi)), C.wrap(F.lit(0.5)), C.heading(F.lit(0.0), F.lit(0.0)), C.heading(F.lit(-0.0), F.lit(-1.0)))
    assert math.isclose(got[0], math.pi) and math.isclose(got[1], math.pi) and math.isclose(got[2], 0.5) and got[3] is None and math.isclose(got[4], math.pi)


def test_mean_across_the_back(spark):
    e = 0.01
    rows = spark.createDataFrame([(math.pi - e, 1.0), (-math.pi + e, 1.0)], "a double, w double")
    got = rows.agg(C.circ_mean("a"), C.circ_mean("a", F.col("w")), C.resultant("a"), linear_mean("a")).first()
    assert math.isclose(abs(got[0]), math.pi) and math.isclose(abs(got[1]), math.pi) and math.isclose(got[2], math.cos(e)) and abs(got[3]) < 1e-12


def test_differences_and_vector_mean(spark):
    got = one(spark, C.angle_differences(F.array(F.lit(3.0), F.lit(-3.0), F.lit(-2.0))), C.circ_mean_of_array(F.array(F.lit(0.2), F.lit(0.4))))
    assert np.allclose(got[0], [2 * math.pi - 6, 1]) and math.isclose(got[1], 0.3)
    rows = spark.createDataFrame([(0, [0.0, 1.0]), (0, [0.2, 1.4])], "g int, omega array<double>")
    means = {r["pos"]: r["mu"] for r in C.circ_mean_vector(rows, "g").collect()}
    assert math.isclose(means[0], 0.1) and math.isclose(means[1], 1.2)


def test_portable_uniform(spark):
    u = [r[0] for r in spark.range(2000).select(C.portable_uniform("id", 3)).collect()]
    assert 0 <= min(u) and max(u) < 1 and abs(np.mean(u) - 0.5) < 0.03
    g = [r[0] for r in spark.range(2000).select(C.gaussian_from_uniform(C.portable_uniform("id", 1), C.portable_uniform("id", 2))).collect()]
    assert abs(np.mean(g)) < 0.1 and abs(np.std(g) - 1) < 0.1


def test_sql_functions(spark):
    from pathshape.functions import sqlapi
    from pathshape.plans.checks import physical

    sqlapi.register(spark)
    got = spark.sql("SELECT wrap_angle(7D) w, angle_gap(0D, 1D) g, shape_distance(array(0D), array(1D)) s, circ_mean_of_array(array(0.2D, 0.4D)) m, inverse_bessel_ratio(0.5D) k, spline_angles(array(0D,1D,2D,3D), array(0D,1D,2D,3D), array(0D,1D,2D,3D), 3, 0.5D) a").first()
    assert math.isclose(got["w"], 7 - 2 * math.pi) and math.isclose(got["g"], got["s"]) and math.isclose(got["m"], 0.3)
    assert np.allclose(got["a"], math.pi / 4) and math.isclose(got["k"], float(bessel.inverse_bessel_ratio(0.5)))
    assert "Python" not in physical(spark.sql("SELECT wrap_angle(CAST(id AS DOUBLE)) FROM range(5)"))
    cut = spark.sql("SELECT * FROM break_points(array(0D, 10D, 20D, 20D, 20D), array(0D, 0D, 0D, 10D, 20D))").collect()
    assert [r["place"] for r in cut] == [0, 2, 4]
    line = spark.sql("SELECT * FROM resampled_points(array(0D, 1D, 2D), array(0D, 0D, 0D), 5, 0.5D)").collect()
    assert len(line) == 5 and all(abs(r["angle"]) < 1e-9 for r in line)
    w = spark.sql("SELECT nnls_weights(array(1D, 0D), array(array(1D, 0D), array(-1D, 0D)), 0D) h").first()["h"]
    assert np.allclose(w, [1, 0])
