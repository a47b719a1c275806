from pathshape import queries
from pathshape.operators import relational
from pathshape.sources import paths


def test_every_fiftieth_shape_is_asked(spark, sf_dir):
    s = paths.clock_angles(spark, sf_dir)
    asked = {r["path_id"] for r in s.where("path_id % 50 = 0").collect()}
    got = queries.all_queries()["pair_distance_every_50"](spark, sf_dir).collect()
    assert asked and {r["query_id"] for r in got} == asked and len(got) == 3 * len(asked)


def test_blocks_equal_one_pass(spark, sf_dir):
    s = paths.clock_angles(spark, sf_dir)
    assert sorted(relational.nearest_in_blocks(s, s, block=20).collect()) == sorted(relational.nearest_paths(s, s).select("query_id", "path_id", "score", "place").collect())
