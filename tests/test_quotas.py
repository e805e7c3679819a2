"""Quotas of learned preferences are computed in Spark's tasks."""

from prefsearch.queries import QUERIES


def test_the_result_reads_its_tables(spark):
    files = QUERIES["quotas_linear"](spark, "/root/testdata/sf0.001").inputFiles()
    assert any("orders.parquet" in f for f in files) and any("customer.parquet" in f for f in files)
