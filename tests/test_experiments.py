import pytest
from pyspark.sql import functions as F

from pathshape import queries, workloads
from pathshape.sources import paths

NAMES = ["recovery_table", "beta_study", "selection_table", "selection_by_smoothing", "field_set", "stair_set", "prior_ablation"]


def test_whole_experiments_are_registered():
    known = queries.all_queries()
    assert all(known[n] is getattr(workloads, n) for n in NAMES) and not any(n.endswith("_small") for n in known)


@pytest.mark.parametrize("query", queries.SMALL, ids=lambda q: q.__name__)
def test_small_forms_run(spark, sf_dir, query):
    assert query(spark, sf_dir).count() > 0


def test_stair_set_takes_all_customers(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(workloads, "criteria", lambda spark, units, ks, restarts: units)
    n = paths.orders_curve(spark, sf_dir).groupBy("path_id").agg(F.count("*").alias("n")).where("n >= 4").count()
    assert n > 90 and workloads.stair_set(spark, sf_dir).count() == n
