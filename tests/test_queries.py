import os

import duckdb
import numpy as np
import pytest

from pathshape import oracles, queries
from pathshape.operators import geometry, relational
from pathshape.operators.shape import clean_points, gather_paths, rejected_points, scatter_paths, shape_vectors
from pathshape.plans import checks
from pathshape.sources import files, paths

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CORE = queries.all_queries()
SQL = oracles.oracle_sql()


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{os.path.join(sf_dir, t)}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_its_sql(spark, duck, sf_dir, name):
    got = CORE[name](spark, sf_dir)
    want = duck.sql(SQL[name])
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    at = [want.columns.index(c) for c in cols]
    assert sorted(repr([r[c] for c in cols]) for r in got.collect()) == sorted(repr([r[i] for i in at]) for r in want.fetchall())


#: Experiments with all their runs take long; tests/test_experiments.py runs their small forms.
WHOLE = {q.__name__ for q in queries.EXPERIMENTS}


@pytest.mark.parametrize("name", sorted(set(CORE) - set(SQL) - WHOLE))
def test_query_gives_finite_rows(spark, sf_dir, name):
    rows = CORE[name](spark, sf_dir).toPandas()
    assert len(rows) > 0
    for c in rows.select_dtypes("number").columns:
        assert not np.isinf(rows[c].dropna()).any()
    if "omega" in rows and "degenerate" in rows:
        assert all(all(a is None or -np.pi < a <= np.pi for a in o) == True for o in rows["omega"])  # noqa: E712
    if {"path_id", "cluster"} <= set(rows) and not {"place", "source"} & set(rows):
        assert rows["path_id"].is_unique and (rows["cluster"] >= 0).all()


def test_sketches_are_near_the_exact_figures(spark, sf_dir):
    got = {r["cluster"]: r for r in queries.rough_profile(spark, sf_dir).collect()}
    own = paths.table(spark, sf_dir, "customer").toPandas().assign(cluster=lambda d: d.c_custkey % 4)
    for k, part in own.groupby("cluster"):
        assert abs(got[k]["customers"] - part.c_custkey.nunique()) <= max(2, 0.1 * len(part))
        assert abs((part.c_acctbal <= got[k]["median"]).mean() - 0.5) < 0.05


def test_clock_rounds_shuffle_nothing_but_sums(spark, sf_dir):
    assert checks.count_nodes(queries.kmeans_assign_clock(spark, sf_dir), "NestedLoop") == 0
    assert checks.exchanges(queries.kmeans_assign_clock(spark, sf_dir)) == checks.exchanges(paths.clock_angles(spark, sf_dir))


def test_one_shuffle_to_shapes_and_pruned_scans(spark, sf_dir):
    df = shape_vectors(paths.events_walk(spark, sf_dir), 20, 0.1)
    assert checks.exchanges(df) == 1 and checks.reads_only(df, {"user_id", "event_id", "event_type", "value", "ts"})
    asof = queries.asof_event_order(spark, sf_dir)
    assert checks.count_nodes(asof, "CartesianProduct") == 0


def test_bad_points_are_counted_not_used(spark):
    rows = [(1, i, float(i), float(i), 0.0) for i in range(5)] + [(1, 9, 9.0, float("nan"), 0.0), (1, 10, 9.0, None, 0.0), (2, 1, 0.0, 1.0, 1.0)]
    p = spark.createDataFrame(rows, files.POINTS)
    assert rejected_points(p).first()["n"] == 2 and clean_points(p).count() == 6
    got = shape_vectors(p, 5, 1.0).collect()
    assert [r["path_id"] for r in got] == [1] and all(abs(a) < 1e-9 for a in got[0]["omega"])
    assert scatter_paths(gather_paths(p)).count() == 6
    assert shape_vectors(p.where("path_id = 7"), 5, 1.0).count() == 0


def test_closed_and_repeated_points(spark):
    square = [(1, i, float(i), x, y) for i, (x, y) in enumerate([(0.0, 0.0), (1.0, 0.0), (1.0, 0.0), (1.0, 1.0), (0.0, 1.0), (0.0, 0.0)])]
    still = [(2, i, float(i), 3.0, 3.0) for i in range(6)]
    got = shape_vectors(spark.createDataFrame(square + still, files.POINTS), 9, None).collect()
    assert [r["path_id"] for r in got] == [1] and not got[0]["degenerate"]


@pytest.mark.parametrize("kind", ["parquet", "orc", "csv", "json", "text"])
def test_point_files(spark, tmp_path, kind):
    p = spark.createDataFrame([(1, 1, 0.0, 1.5, -2.0), (1, 2, 1.0, 2.5, -3.0)], files.POINTS)
    files.write_points(p, f"file://{tmp_path}/p", kind)
    assert sorted(files.read_points(spark, f"file://{tmp_path}/p", kind).select("path_id", "seq", "t", "x", "y").collect()) == sorted(p.collect())


def test_models_and_runs_are_kept(spark, tmp_path):
    from pathshape.operators.kmeans import CircularKMeans

    import numpy as np

    m = CircularKMeans(2)
    m.mu = np.array([[0.0, 1.0], [2.0, 3.0]])
    files.save_models(spark, [m], f"file://{tmp_path}/m")
    assert files.load_states(spark, f"file://{tmp_path}/m")[0]["mu"] == [[0.0, 1.0], [2.0, 3.0]]
    files.write_runs(spark.range(3), f"file://{tmp_path}/r", "one")
    assert spark.read.parquet(f"file://{tmp_path}/r").where("run_id = 'one'").count() == 3


def test_filters_and_cuts(spark):
    p = spark.createDataFrame([(1, i, float(i), float(i if i < 5 else i + 50), 0.0) for i in range(10)], files.POINTS)
    assert paths.long_steps(p, 10.0).count() == 9
    assert paths.split_long(p, 4).select("piece").distinct().count() == 3
    assert geometry.unit_parameter(geometry.chord_parameter(p)).agg({"tau": "max"}).first()[0] == 1


def test_overlaps_by_days_equal_plain_ones(spark):
    rows = spark.createDataFrame([(u, s, a, a + n, 1) for u in range(4) for s, (a, n) in enumerate([(u * 10**9, 2 * relational.DAY), (relational.DAY * 3 + u, 5), (relational.DAY * 3 + 3 - u, relational.DAY)])], "user_id long, session long, first_us long, last_us long, n long")
    plain = rows.alias("a").crossJoin(rows.alias("b")).where("a.user_id < b.user_id AND a.first_us <= b.last_us AND b.first_us <= a.last_us").count()
    assert relational.overlapping(rows).count() == plain


def test_overlaps_are_counted_in_pieces(spark):
    r = np.random.default_rng(0)
    rows = [(int(r.integers(25)), i, int(a), int(a + r.integers(40))) for i, a in enumerate(r.integers(0, 300, 400))] + [(None, 1, 5, 9)]
    df = spark.createDataFrame(rows, "user_id long, session int, first_us long, last_us long")
    want = {}
    for u, _, a, b in rows[:-1]:
        n = sum(v > u and c <= b and a <= d for v, _, c, d in rows[:-1])
        want[u] = want.get(u, 0) + n
    for most in (50, 1 << 18):
        assert {x["a_user"]: x["n"] for x in relational.overlap_counts(df, most).collect()} == {u: n for u, n in want.items() if n}
    assert relational.overlap_counts(df.limit(0)).count() == 0
