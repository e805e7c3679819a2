"""Counts of trees without the trees."""

import pytest
from pyspark.sql import functions as F

from prefsearch.catalog import trade
from prefsearch.operators.groups import Keywords
from prefsearch.plans.evaluate import Search

SF = "/root/testdata/sf0.001"


# the second: lineitems are leaves, and the same tuples are trees of more than one shape
@pytest.mark.parametrize(("words", "size"), [(["building", "medium", "1996", "nation_3"], 4), (["r", "medium", "urgent"], 4)])
def test_tallies_equal_counts_of_trees(spark, words, size):
    keywords = Keywords(words)
    search = Search(spark, SF, trade(), keywords)
    q = keywords.mask(words[:2])
    needs = {None: q, **{w: q | keywords.mask([w]) for w in words[2:]}}
    trees = search.fused(needs, size).groupBy("size", F.coalesce("keyword", F.lit("")).alias("k"), "answer_id").count()
    wanted = {(r["size"], r.k): (r.n, r.d) for r in trees.groupBy("size", "k").agg(F.sum("count").alias("n"), F.count(F.lit(1)).alias("d")).collect()}
    assert wanted
    for distinct in (False, True):
        each = search.tallied(needs, size, distinct).select("size", F.explode("keywords").alias("k"), "n").groupBy("size", F.coalesce("k", F.lit("")).alias("k")).agg(F.sum("n").alias("n"))
        assert {(r["size"], r.k): r.n for r in each.collect()} == {k: x[distinct] for k, x in wanted.items()}


def test_tallies_form_no_trees(spark):
    """Orders and customers of one nation: the pairs are counted, not joined."""
    keywords = Keywords(["building", "medium", "1996"])
    tallied = Search(spark, SF, trade(), keywords).tallied({None: 3, "1996": 7}, 4)
    assert "t3#" not in tallied._jdf.queryExecution().optimizedPlan().toString()
