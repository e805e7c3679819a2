"""Pairs of trees in blocks."""

from pyspark.sql import functions as F

from prefsearch.operators import dominance


def test_pairs_of_one_set_are_dealt_to_many_tasks(spark):
    trees = spark.range(600).select(F.col("id").cast("string").alias("answer_id"), F.array(F.lit("w")).alias("choices"))
    found = dominance.directly_dominates(trees, []).groupBy(F.spark_partition_id()).count().collect()
    assert sum(r["count"] for r in found) == 600 * 599
    assert len(found) > 8 and max(r["count"] for r in found) < 600 * 599 / 3
