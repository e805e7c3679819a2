import random

import pytest
from pyspark.sql import functions as F

from prefsearch import workloads
from prefsearch.operators import preferences as P
from prefsearch.operators import profilegen
from prefsearch.operators.preferences import OrderError, Profile


def named(levels):
    out = {}
    for c, n in levels.items():
        out.setdefault(n, set()).add("+".join(sorted(c)))
    return out


def test_levels_of_the_running_example():
    found = named(P.levels(workloads.profile("running").for_context("building")))
    assert found == {1: {"nation_3", "nation_7", "1996"}, 2: {"asia", "high", "urgent"}}
    assert len(named(P.levels(workloads.profile("five_levels").for_context({"building"})))) == 5


@pytest.mark.parametrize("bad", [[("c", "a", "b"), ("c", "b", "c"), ("c", "c", "a")], [("c", "a", "a")], [("c", "a", "b"), ("c", "b", "a")]])
def test_cycles_are_named(bad):
    with pytest.raises(OrderError, match=" > "):
        P.levels(Profile.from_list(bad).for_context("c"))


def random_order(seed):
    rnd = random.Random(seed)
    names = [f"w{k}" for k in range(8)]
    rnd.shuffle(names)
    return [(a, b) for i, a in enumerate(names) for b in names[i + 1 :] if rnd.random() < 0.25]


def test_distributed_equals_local(spark):
    rows, expected = [], {}
    for n in range(6):
        pairs = random_order(n)
        rows += [(f"c{n}", a, b) for a, b in pairs]
        expected |= {(f"c{n}", next(iter(k))): v for k, v in P.levels(Profile.from_list([("x", a, b) for a, b in pairs]).for_context("x")).items()}
    edges = spark.createDataFrame(rows, "context string, better string, worse string")
    got = {(r.context, r.keyword): r.level for r in P.levels_distributed(edges).collect()}
    assert got == expected
    closed = P.closure(spark, edges)
    for n in range(6):
        local = {(next(iter(a)), next(iter(b))) for a, b in P.local_closure([(frozenset([a]), frozenset([b])) for a, b in random_order(n)])}
        assert {(r.better, r.worse) for r in closed.where(F.col("context") == f"c{n}").collect()} == local
    cyclic = spark.createDataFrame([("c", "a", "b"), ("c", "b", "a")], "context string, better string, worse string")
    for f in (P.levels_distributed, lambda e: P.closure(spark, e)):
        with pytest.raises(OrderError):
            f(cyclic)


def test_levels_have_dominators():
    for seed in range(30):
        pairs = [(frozenset([a]), frozenset([b])) for a, b in random_order(seed)]
        level = P.levels(pairs)
        for c, n in level.items():
            assert n == 1 or any(b == c and level[a] == n - 1 for a, b in pairs)


def test_relaxation(spark):
    p = workloads.profile("contexts")
    assert p.relaxed_contexts({"building", "1996", "asia"}) == [frozenset({"1996", "asia"}), frozenset({"1996", "building"})]
    assert p.relaxed_contexts({"furniture"}) == [frozenset()] and p.relaxed_contexts({"building"}) == []
    assert p.resolve({"furniture"}) == [] and len(p.resolve({"furniture"}, relax=True)) == 1
    assert Profile([]).relaxed_contexts({"a"}) == []
    back = Profile.from_df(p.to_df(spark, "u"), "u")
    assert set(back.preferences) == set(p.preferences) and Profile.from_df(p.to_df(spark, "u"), "other").preferences == []


def test_generated_profiles_are_orders(spark):
    rnd = random.Random(0)
    log = spark.createDataFrame([(str(k), rnd.sample("abcdefgh", rnd.randrange(1, 5))) for k in range(200)], "qid string, keywords array<string>")
    made = profilegen.generate_profile(log, 0.03, 2)
    for r in made.select("context").distinct().collect():
        P.levels([(frozenset(x.better), frozenset(x.worse)) for x in made.where(F.col("context") == F.array(*map(F.lit, r.context)) if r.context else F.size("context") == 0).collect()])
    assert made.count() > 0
    with pytest.raises(ValueError):
        profilegen.generate_profile(log, 0.0)


def test_small_log(spark):
    log = spark.createDataFrame(workloads.SMALL_LOG, "qid string, keywords array<string>")
    counts = {("+".join(r.context), r.keyword): r.freq for r in profilegen.context_counts(log, 1).collect()}
    assert (counts["", "d"], counts["d", "b"], counts["d", "c"], counts["d", "y"]) == (4, 3, 1, 1)
    assert profilegen.generate_profile(log.limit(0), 0.5).count() == 0
    clicks = spark.createDataFrame([(["d"], "b")] * 3 + [(["d"], "c")], "query array<string>, clicked string")
    assert [(r.better, r.worse) for r in profilegen.feedback_profile(clicks, 0.4).collect()] == [(["b"], ["c"])]
