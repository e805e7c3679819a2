"""Queries on preferences take them from the tables: empty tables have none."""

import pytest

from prefsearch.queries import QUERIES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def empty(spark, tmp_path_factory):
    d = tmp_path_factory.mktemp("empty")
    for t in ("region", "nation", "customer", "orders", "part"):
        spark.read.parquet(f"{SF}/{t}.parquet").limit(0).write.parquet(f"{d}/{t}.parquet")
    return str(d)


@pytest.mark.parametrize("name", ["choice_graph", "closure_all", "levels_recursive", "levels_w1", "profile_small_log", "quotas_linear", "relaxed_contexts", "winnow_level2"])
def test_nothing_from_empty_tables(spark, empty, name):
    assert QUERIES[name](spark, empty).count() == 0
    assert QUERIES[name](spark, SF).count() > 0
