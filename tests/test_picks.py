"""Picks from the trees that a greedy choice can take, against picks from all trees."""

import pytest
from pyspark.sql import functions as F

from prefsearch.catalog import trade
from prefsearch.operators import topk
from prefsearch.operators.preferences import Profile
from prefsearch.plans.search import Personal

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def one_nation(spark, tmp_path_factory):
    """Two nations of many customers with few orders each; ids begin with other ids."""
    d = tmp_path_factory.mktemp("nation")
    for t in ("region", "nation", "supplier", "part", "lineitem"):
        rows = spark.read.parquet(f"{SF}/{t}.parquet")
        (rows.where("n_nationkey in (3, 7)") if t == "nation" else rows.limit(0) if t == "lineitem" else rows).write.parquet(f"{d}/{t}.parquet")
    c = spark.range(1, 400).select(F.col("id").alias("c_custkey"), F.concat(F.lit("Customer#"), "id").alias("c_name"), F.expr("int(if(id % 3 = 0, 3, 7))").alias("c_nationkey"), F.lit(1.0).alias("c_acctbal"), F.expr("if(id % 4 = 1, 'BUILDING', 'MACHINERY')").alias("c_mktsegment"))
    c.write.parquet(f"{d}/customer.parquet")
    o = spark.range(1, 300).select(F.col("id").alias("o_orderkey"), F.expr("1 + id * 7 % 399").alias("o_custkey"), F.lit("O").alias("o_orderstatus"), F.lit(1.0).alias("o_totalprice"), F.expr("cast(date_add(date'1996-01-01', int(id % 3) * 366) as timestamp_ntz)").alias("o_orderdate"), F.expr("if(id % 2 = 0, '1-URGENT', '2-HIGH')").alias("o_orderpriority"))
    o.write.parquet(f"{d}/orders.parquet")
    return str(d)


def _me(spark, d):
    pairs = [("building", "1996", "urgent"), ("building", "nation_3", "high"), ("building", "urgent", "1998")]
    return Personal(spark, d, trade(), frozenset(["building"]), Profile.from_list(pairs), 4)


def test_fewer_trees_and_the_same_picks(spark, one_nation):
    me, k = _me(spark, one_nation), 4
    whole, some = me.pools().cache(), me.pools(picks=k).cache()
    assert 0 < some.count() < whole.count() / 2
    rest = lambda df: sorted(r.answer_id for r in df.where("keyword IS NULL").collect())
    assert rest(whole) == rest(some)
    last = max(me.level.values())
    for spread in (1, 2, 4):
        for how in ({}, {"diversity": False}, {"coverage": False}):
            shares = topk.quotas(k, spread, last)
            picks = [[tuple(r) for r in topk.top_k(df, shares, **how).orderBy("rank").collect()] for df in (whole, some)]
            assert len(picks[0]) == k
            assert picks[0] == picks[1]


def test_heads_tell_or_leave_it(spark, one_nation, monkeypatch):
    """Heads of any length give the picks of the whole pool."""
    me = _me(spark, one_nation)
    trees = topk.trees_of(me.pools(picks=6)).cache()
    flat = ((r.level, w, r.answer_id, r["size"], r.content) for r in trees.collect() for w in (r.keywords or [None]))
    pool = topk.Pool(flat)
    for n in (2, 40):
        monkeypatch.setattr(topk, "HEAD", n)
        heads = topk.heads_of(trees, n)["q"]
        for spread in (1, 4):
            shares = topk.quotas(6, spread, max(me.level.values()))
            assert topk.dispersal_by_rounds(trees, shares, heads=heads) == topk.greedy_dispersal(pool, shares)


def test_words_that_a_shape_does_not_ask_for(spark, one_nation):
    """Urgent orders of 1996 also stand for urgent ones where the other choice is a nation."""
    pairs = [(("building", "urgent"), "nation_3", "1996")]
    me = Personal(spark, one_nation, trade(), frozenset(["building", "urgent"]), Profile.from_list(pairs), 4)
    picks = [[tuple(r) for r in topk.top_k(df, [8, 0], coverage=False, diversity=False).orderBy("rank").collect()] for df in (me.pools(), me.pools(picks=8))]
    assert len(picks[0]) == 8
    assert picks[0] == picks[1]
