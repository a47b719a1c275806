import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathshape.functions import bessel
from pathshape.operators import engine, evaluate, factorize, kmeans, mixture, selection
from pathshape.operators.seeding import seed_parallel


def units(angles):
    a = np.asarray(angles, float)
    return np.concatenate([np.cos(a), np.sin(a)], 1)


def groups(n=60, d=6, spread=0.3, seed=0):
    r = np.random.default_rng(seed)
    centres = np.array([np.zeros(d), np.full(d, 2.0), np.full(d, -2.0)])
    label = np.arange(n) % 3
    return centres[label] + spread * r.normal(size=(n, d)), label


def frame(spark, angles):
    return spark.createDataFrame([(i, a.tolist(), False) for i, a in enumerate(np.asarray(angles, float))], "path_id long, omega array<double>, degenerate boolean")


def fit(x, model, seeding="plusplus"):
    return engine.fit_local(x, np.arange(len(x)), model, seeding)


def test_kmeans_never_rises_and_stops():
    x = units(groups(90, 5, 0.9)[0])
    m = fit(x, kmeans.CircularKMeans(4))
    assert m.converged and all(b <= a + 1e-9 for a, b in zip(m.history, m.history[1:]))


def test_kmeans_finds_the_best_partition_of_few():
    a = np.array([0.1, 0.2, 3.1, -3.1, 1.6, 1.5, 0.0, 3.0])[:, None]
    x = units(a)
    best = np.inf
    for lab in itertools.product(range(2), repeat=len(a)):
        lab = np.array(lab)
        best = min(best, sum((lab == j).sum() - np.hypot(*x[lab == j].sum(0)) for j in range(2)))
    assert np.isclose(min(fit(x, kmeans.CircularKMeans(2, r)).objective for r in range(10)), best)


def test_one_cluster_is_the_circular_mean_and_distortion_follows_from_sums():
    a, _ = groups()
    x = units(a)
    m = fit(x, kmeans.CircularKMeans(1))
    assert np.allclose(m.mu[0], np.arctan2(np.sin(a).sum(0), np.cos(a).sum(0)))
    assert np.isclose(m.objective, (len(a) - np.hypot(np.sin(a).sum(0), np.cos(a).sum(0))).sum())


def test_more_clusters_than_rows_and_equal_rows():
    x = units(np.zeros((3, 2)))
    m = fit(x, kmeans.CircularKMeans(5))
    assert m.done and m.objective < 1e-9
    far = fit(units(groups(30)[0]), kmeans.CircularKMeans(5, empty="farthest"), "first")
    assert far.done


@pytest.mark.parametrize("kappa", ["free", "tied"])
@pytest.mark.parametrize("prior", [None, mixture.PRIOR])
def test_mixture(kappa, prior):
    a, label = groups(spread=0.25)
    x = units(a)
    m = min((fit_stages(x, mixture.CNMixture(3, r, kappa=kappa, prior=prior)) for r in range(4)), key=lambda m: -m.loglik)
    if prior is None:
        assert all(b >= s - 1e-6 * abs(s) for s, b in zip(m.history, m.history[1:]))
    w, ll = m.responsibilities(x)
    assert np.allclose(w.sum(1), 1) and np.isclose(m.alpha.sum(), 1) and np.isclose(ll.sum(), m.loglik)
    got = m.label(x)[0]
    assert len({(i, j) for i, j in zip(label, got)}) == 3
    assert np.isclose(mixture.em_objective(x, w, m) - (w * np.log(np.maximum(w, 1e-300))).sum(), ll.sum())
    if kappa == "tied":
        assert np.allclose(m.conc, m.conc[:, :1])


def fit_stages(x, m):
    return engine.fit_local(x, np.arange(len(x)), m)


def test_concentrations_stay_under_the_ceiling():
    x = units(np.repeat([[0.0, 1.0], [2.0, -1.0]], 20, 0))
    m = fit_stages(x, mixture.CNMixture(2))
    assert m.conc.max() <= 5000.51 and m.numeric_issue and np.isfinite(m.loglik)


def repeated(copies=3):
    """Angles that stand several times, dealt over the keys, and their distinct rows with all keys."""
    a, _ = groups(40, 5, 0.8, 3)
    every = np.concatenate([a] * copies)
    keys = np.concatenate([np.sort(np.arange(i, len(every), 40)) for i in range(40)])
    return a, every, keys, np.arange(40) * copies


@pytest.mark.parametrize("method", ["kmeans", "mixture_free", "mixture_tied", "factor"])
def test_merged_rows_are_fitted_like_all_rows(method):
    a, every, keys, starts = repeated()
    whole, short = selection.make(method, 4, 1), selection.make(method, 4, 1)
    engine.fit_local(units(every), np.arange(len(every)), whole)
    engine.fit_local(units(a), keys, short, starts=starts)
    assert short.iters == whole.iters > 1 and np.isclose(short.objective, whole.objective, rtol=1e-9)
    assert (short.label(units(every))[0] == whole.label(units(every))[0]).all()


@pytest.mark.parametrize("most", [engine.BROADCAST, 0])
def test_equal_shapes_are_merged_before_fits(spark, monkeypatch, most):
    _, every, _, _ = repeated()
    df = frame(spark, every)
    methods = ("kmeans", "mixture_free", "mixture_tied", "factor")
    make = lambda: [selection.make(m, k, 0) for m in methods for k in (2, 3)]
    plain = engine.fit_many(df, make(), axis="models")
    monkeypatch.setattr(engine, "BROADCAST", most)
    monkeypatch.setattr(engine, "KEYS", 50)  # classes in parts too
    short = engine.merged_if_alike(df)
    assert 40 <= short.count() < 120 and short.selectExpr("sum(size(rows))").first()[0] == 120
    for got in (engine.fit_many(df, make()), engine.fit_many(short, make())):
        assert all(g.iters == p.iters and np.isclose(g.objective, p.objective, rtol=1e-9) for g, p in zip(got, plain, strict=True))
    factors = plain[-2:]
    one, all_ = (selection.consistency(selection.labels(s, factors)).orderBy("k").collect() for s in (short, df))
    assert np.allclose(one, all_)
    assert engine.merged_if_alike(frame(spark, groups(30)[0])) is None


def test_starts_are_shared_by_rows_too(spark, monkeypatch):
    df, passes = frame(spark, groups(50, 4, 0.9, 5)[0]), []
    before = engine.one_pass
    monkeypatch.setattr(engine, "one_pass", lambda data, models: (passes.append(sum(m.method == "kmeans" for m in models.values())), before(data, models))[1])
    make = lambda: [selection.make(m, 3, 0) for m in ("mixture_free", "kmeans", "mixture_tied")]
    got, alone = engine.fit_many(df, make(), axis="rows"), engine.fit_many(df, make(), axis="models")
    assert max(passes) == 1
    assert all(g.iters == a.iters and np.isclose(g.objective, a.objective) for g, a in zip(got, alone, strict=True))
    assert all(g.start.iters == alone[1].iters for g in (got[0], got[2]))


def test_rows_are_used_in_the_order_that_a_model_wants():
    x = units(groups(200, 5, 0.9, 2)[0])
    seen = []
    for method, order in (("kmeans", "F"), ("mixture_free", "F"), ("factor", "C")):
        m = selection.make(method, 3, 0)
        before = m.partial
        m.partial = lambda y, n=None, m=m, before=before: (seen.append((m.method, y.flags.f_contiguous)), before(y, n))[1]
        made = [engine.fit_local(np.asarray(x, order=o), np.arange(200), m if o == "C" else selection.make(method, 3, 0)) for o in "CF"]
        assert made[0].iters == made[1].iters and np.isclose(made[0].objective, made[1].objective, rtol=1e-12)
        assert {f for name, f in seen if name == method} == {order == "F"}


def test_equally_near_centres_give_the_first():
    m = kmeans.CircularKMeans(3)
    at, far = m.nearest(units([[0.0, 0.0], [3.0, 3.0]]), np.array([[1.0, 1.0], [-1.0, -1.0], [1.0, 1.0]]))
    assert at.tolist() == [0, 0] and np.allclose(far, [2 - 2 * np.cos(1.0), 2 - 2 * np.cos(2.0)])


def test_densities_integrate_to_one(spark):
    grid = np.linspace(-np.pi, np.pi, 181)[:-1]
    step = grid[1] - grid[0]
    kappa, lam = np.array([1.5, 0.7]), np.array([[0, 0.8], [0.8, 0]])
    s, c = np.sin(grid), np.cos(grid)
    kernel = np.exp(kappa[0] * c[:, None] + kappa[1] * c + lam[0, 1] * s[:, None] * s)
    assert np.isclose(kernel.sum() * step**2, np.exp(mixture.cn_full_log_normaliser(kappa, lam)), rtol=1e-8)
    assert np.isclose(mixture.cn_full_log_normaliser(kappa, lam * 0), 2 * mixture.LOG_2PI + bessel.log_i0(kappa).sum())
    with pytest.raises(ValueError):
        mixture.cn_full_log_normaliser(np.ones(3), np.zeros((3, 3)))
    arr = lambda v: F.array(*map(F.lit, v))
    full = mixture.cn_full_log_kernel(arr([0.3, 0.4]), arr([0.0, 0.0]), arr([1.5, 0.7]), F.array(arr([0.0, 0.0]), arr([0.0, 0.0])))
    got = spark.range(1).select(full, mixture.cn_log_density(arr([0.3, 0.4]), arr([0.0, 0.0]), arr([1.5, 0.7]))).first()
    assert np.isclose(got[0] - mixture.cn_full_log_normaliser(kappa, lam * 0), got[1])


def test_prior_density_and_parameter_counts():
    k = np.linspace(0, 50, 20001)
    d = np.exp(mixture.prior_log_density(k, 0.5, 0.2))
    assert 0.5 < np.trapezoid(d, k) <= 1.001 and mixture.prior_log_density(np.array([-1.0]), 0.5, 0.2)[0] == -np.inf
    assert mixture.n_params("free", 3, 5) == 3 * 11 and mixture.n_params("tied", 3, 5) == 3 * 7 and mixture.n_params("free", 3, 5, "free") == 32


def test_factor_descends_and_stays_nonnegative():
    x = units(groups()[0])
    for sign in ("semi", "both"):
        v = x if sign == "semi" else x + 1
        m = fit(v, factorize.SparseFactor(3, sign=sign, max_iter=60, normalise="none"))
        assert all(b <= a * (1 + 1e-7) for a, b in zip(m.history, m.history[1:])) and (m.weights(v) >= 0).all()
        assert sign == "semi" or (m.w >= 0).all()


def test_nonnegative_weights_meet_their_conditions():
    r = np.random.default_rng(0)
    w = r.normal(size=(8, 4))
    g, b = w.T @ w + 0.1, r.normal(size=(30, 8)) @ w
    h = factorize.nonnegative(g, b)
    slope = h @ g - b
    assert (h >= 0).all() and (slope >= -1e-6).all() and np.abs(h * slope).max() < 1e-6


def test_weights_from_any_guess_are_the_same():
    r = np.random.default_rng(2)
    w = r.normal(size=(30, 12))
    g, b = w.T @ w + 0.1, r.normal(size=(400, 30)) @ w
    h = factorize.nonnegative(g, b)
    for guess in (h > 0, h <= 0, np.zeros(h.shape, bool), np.ones(h.shape, bool), r.random(h.shape) < 0.5):
        assert np.abs(factorize.nonnegative(g, b, guess=guess) - h).max() < 1e-7
    # two columns alike: the weights aren't determined, whatever the guess
    twin = np.concatenate([w, w[:, :1]], 1)
    g, b = twin.T @ twin, r.normal(size=(50, 30)) @ twin
    assert np.array_equal(factorize.nonnegative(g, b, guess=np.ones(b.shape, bool)), factorize.nonnegative(g, b))


def test_factor_goes_on_from_the_weights_of_the_round_before(monkeypatch):
    calls = []
    cold = factorize.descended
    monkeypatch.setattr(factorize, "descended", lambda *a: calls.append(1) or cold(*a))
    x = units(np.random.default_rng(3).normal(size=(300, 10)) * 2)
    m = fit(x, factorize.SparseFactor(6))
    assert m.iters > 20 and len(calls) <= 3 and m.held is None
    # rounds over blocks, without what was kept, give the same sums
    again = factorize.SparseFactor(6)
    again.begin(engine.pick_local(x, np.arange(300), again, "plusplus", 1))
    while not again.done:
        again.advance(again.partial(x[:100]) + again.partial(x[100:]), 300)
    assert again.iters == m.iters and np.isclose(again.objective, m.objective, rtol=1e-9)


def test_complex_form_and_one_hot_weights_and_ridge():
    a, label = groups()
    x = units(a)
    m = fit(x, factorize.SparseFactor(3, beta=0.0, normalise="none"))
    h, d = m.weights(x), a.shape[1]
    z, wz = np.exp(1j * a), m.w[:d].T + 1j * m.w[d:].T
    assert np.isclose((np.abs(z - h @ wz) ** 2).sum(), ((x - h @ m.w.T) ** 2).sum())
    hot = np.eye(3)[label]
    means = np.stack([x[label == j].mean(0) for j in range(3)])
    assert np.isclose(((x - hot @ means) ** 2).sum(), sum(((x[label == j] - means[j]) ** 2).sum() for j in range(3)))
    small = fit(x, factorize.SparseFactor(3, eta=1e6, max_iter=3, normalise="none"))
    assert np.abs(small.w).max() < np.abs(m.w).max()
    assert np.allclose(factorize.factor_centroids(means.T), np.arctan2(means[:, d:], means[:, :d]))


@pytest.mark.parametrize("method", ["kmeans", "mixture_free", "mixture_tied", "factor"])
def test_both_axes_and_any_partitioning_agree(spark, method):
    a, label = groups(48)
    shapes = frame(spark, a)
    got = []
    for axis, parts in (("models", 1), ("rows", 1), ("rows", 7)):
        models = engine.fit_many(shapes.repartition(parts, "path_id"), [selection.make(method, 3, r) for r in range(2)], axis=axis)
        got.append([m.objective for m in models])
    assert np.allclose(got[0], got[1], rtol=1e-6) and np.allclose(got[1], got[2], rtol=1e-6)
    rows = engine.assign(shapes, kmeans.best(models)).collect()
    assert len(rows) == 48 and len({(label[r["path_id"]], r["cluster"]) for r in rows}) == 3


def test_models_that_begin_alike_share_their_start(monkeypatch):
    x = units(groups()[0])
    models = [selection.make(m, k, r) for m in ("kmeans", "mixture_free", "mixture_tied", "factor") for k in (2, 3) for r in range(2)]
    own = engine.alike(models)
    assert sorted(i for at in own for i in at) == list(range(16)) and sorted(map(len, own)) == [1] * 4 + [3] * 4
    assert [models[at[0]].k for at in own] == [3] * 4 + [2] * 4
    begun = []
    begin = kmeans.CircularKMeans.begin
    monkeypatch.setattr(kmeans.CircularKMeans, "begin", lambda self, seeds: begun.append(self) or begin(self, seeds))
    for at in own:
        made = engine.fit_alike(x, np.arange(60), [selection.make(models[i].method, models[i].k, models[i].restart) for i in at], "plusplus", 1, None)
        apart = [fit(x, selection.make(models[i].method, models[i].k, models[i].restart)) for i in at]
        assert [(m.method, m.objective, m.iters, m.history) for m in made] == [(m.method, m.objective, m.iters, m.history) for m in apart]
    assert len(begun) == 4 + 12


def test_empty_and_seeding(spark):
    none = frame(spark, np.empty((0, 2)))
    assert engine.fit_many(none, [kmeans.CircularKMeans(2), kmeans.CircularKMeans(3)], axis="rows")[0].done
    seeds = seed_parallel(frame(spark, groups()[0]), 3)
    assert seeds.shape == (3, 12) and len({tuple(s) for s in seeds.round(6)}) == 3
    assert len({tuple(np.sign(s.round(1))) for s in seeds}) == 3


def test_consistency_both_ways(spark):
    r = np.random.default_rng(0)
    rows = [(i, k, t, int(r.integers(k))) for i in range(20) for k in (2, 3) for t in range(4)] + [(i, 4, t, (i + t) % 4) for i in range(20) for t in range(4)]
    df = spark.createDataFrame(rows, "path_id long, k int, restart int, cluster int")
    one = {x["k"]: x["rho"] for x in selection.consistency(df).collect()}
    two = {x["k"]: x["rho"] for x in selection.consistency_direct(df).collect()}
    assert all(np.isclose(one[k], two[k]) and 0 <= one[k] <= 1 + 1e-12 for k in one) and np.isclose(one[4], 1)
    assert selection.consistency_drop(selection.consistency(df)).first()["k"] == 2 or one[3] > one[4] - 1


def test_direct_consistency_sums_blocks_of_classes(spark):
    r = np.random.default_rng(1)
    rows = [(i, k, t, int(r.integers(k))) for i in range(300) for k in (2, 5) for t in range(4)]
    df = spark.createDataFrame(rows, "path_id long, k int, restart int, cluster int")
    one = {x["k"]: x["rho"] for x in selection.consistency(df).collect()}
    for block in (7, 1024):
        got = selection.consistency_direct(df, block)
        assert all(np.isclose(x["rho"], one[x["k"]]) for x in got.collect()) and len(one) == got.count()
    # labels of a missing run match nothing
    odd = spark.createDataFrame([(1, 2, 0, 0), (1, 2, 1, 0), (2, 2, 0, 0), (3, 2, 0, 1), (3, 2, 1, None)], df.schema)
    m = np.array([[1, 0.5, 0], [0.5, 0.5, 0], [0, 0, 0.5]])
    assert np.isclose(selection.consistency_direct(odd).first()["rho"], (4 * (m - 0.5) ** 2).mean())


def test_criteria_from_records(spark):
    runs = spark.createDataFrame([("kmeans", k, 0, float(o), None, None) for k, o in zip(range(1, 7), [100.0, 60, 20, 18, 16.5, 15])] + [("flat", k, 0, 100.0 - k, None, None) for k in range(1, 7)] + [("mixture_free", k, t, -l, l + t, m) for k, l, m in [(1, 5.0, 9.0), (2, 50.0, -30.0), (3, 52.0, -25.0)] for t in (0, 1)], "method string, k int, restart int, objective double, loglik double, mdl double")
    bends = {r["method"]: r["k"] for r in selection.elbow(runs.where("mdl IS NULL")).collect()}
    assert bends == {"kmeans": 3, "flat": None}
    assert selection.best_mdl(runs).collect()[0]["k"] == 2
    assert {(r["k"], r["restart"]) for r in selection.best_restart(runs).where("method = 'mixture_free'").collect()} == {(1, 1), (2, 1), (3, 1)}


def test_measures(spark):
    t = spark.createDataFrame([(i, i % 3) for i in range(12)], "path_id long, label int")
    same = spark.createDataFrame([(i, (i % 3 + 1) % 3, 0) for i in range(12)] + [(i, i % 2, 1) for i in range(12)], "path_id long, cluster int, restart int")
    rate = evaluate.recovery_rate(same, t).first()
    assert rate["trials"] == 2 and rate["percent"] == 50
    cells = evaluate.contingency(same.where("restart = 0"), t)
    assert evaluate.purity(cells).first()[0] == 1 and evaluate.adjusted_rand(cells).first()[0] == 1 and np.isclose(evaluate.mutual_information(cells).first()[0], 1) and evaluate.matched_accuracy(cells) == 1
    r = np.random.default_rng(0)
    for n in (4, 5, 6):
        g = r.integers(0, 20, (n, n)).astype(float)
        best = max(sum(g[i, p[i]] for i in range(n)) for p in itertools.permutations(range(n)))
        assert g[np.arange(n), evaluate.best_matching(g)].sum() == best
