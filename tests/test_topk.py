import itertools
import random

import pytest
from pyspark.sql import functions as F

from prefsearch.operators.topk import Pool, cosine, diverse_k, exact, farthest_pair, greedy_dispersal, greedy_distributed, jaccard, keyword_quotas, mean_distance, quotas, top_k, whole_diversity


def make_pool(seed, m=14, levels=3, words=2):
    rnd = random.Random(seed)
    rows = []
    for k in range(m):
        level = rnd.randrange(1, levels + 2)
        tids = rnd.sample(range(20), rnd.randrange(1, 5))
        for w in rnd.sample(range(words), rnd.randrange(1, words + 1)):
            rows.append((level, f"L{level}w{w}" if level <= levels else None, f"t{k:02d}", len(tids), [str(t) for t in tids]))
    return rows


def test_quotas():
    assert quotas(10, 3, 5) == [5, 3, 2, 0, 0, 0] and quotas(10, 1, 2) == [10, 0, 0]
    assert quotas(7, 6, 5, "uniform") == [2, 1, 1, 1, 1, 1] and quotas(4, 2, 3, "first_level_only") == [4, 0, 0, 0]
    for k, spread, levels in itertools.product(range(1, 12), range(1, 7), range(1, 6)):
        q = quotas(k, spread, levels)
        assert sum(q) == k and q == sorted(q, reverse=True)
    assert keyword_quotas(5, ["b", "a", "c"]) == {"a": 2, "b": 2, "c": 1} and keyword_quotas(3, []) == {}


def test_distance_values():
    assert jaccard(frozenset("abc"), frozenset("ade")) == pytest.approx(0.8)
    assert jaccard(frozenset("a"), frozenset("b")) == 1 and jaccard(frozenset("ab"), frozenset("ab")) == 0
    rnd = random.Random(0)
    sets = [frozenset(rnd.sample(range(8), rnd.randrange(1, 6))) for _ in range(25)]
    for a, b, c in itertools.product(sets, repeat=3):
        assert 0 <= jaccard(a, b) == jaccard(b, a) and jaccard(a, c) <= jaccard(a, b) + jaccard(b, c) + 1e-12


@pytest.mark.parametrize("seed", range(20))
def test_greedy(seed):
    pool = Pool(make_pool(seed))
    for k in (1, 2, 5, 14, 20):
        share = quotas(k, 2, 3)
        got = greedy_dispersal(pool, share)
        assert got == greedy_dispersal(pool, share, incremental=False)
        assert len(got) == min(k, len(pool.level)) == len({a for a, _, _ in got})
    one = Pool((1, None, a, s, t) for _, _, a, s, t in make_pool(seed))
    for k in (2, 4):
        picked = [a for a, _, _ in greedy_dispersal(one, [k, 0], coverage=False)]
        assert mean_distance(one, picked) <= exact(one, k)[1] + 1e-9
    assert mean_distance(one, picked[:1]) is None


def test_exact_is_guarded_and_constrained():
    pool = Pool(make_pool(3))
    with pytest.raises(ValueError, match="limit"):
        exact(pool, 7, most=100)
    first = sum(1 for x in pool.level.values() if x == 1)
    if first >= 2:
        ids, _ = exact(pool, 2, [2, 0, 0, 0])
        assert all(pool.level[a] == 1 for a in ids)


def test_quota_kept_and_spilled():
    rows = [(1, "a", f"x{k}", 1, [f"x{k}"]) for k in range(3)] + [(2, "b", f"y{k}", 1, [f"y{k}"]) for k in range(9)]
    got = greedy_dispersal(Pool(rows), [5, 2, 0])
    assert [lv for _, lv, _ in got] == [1] * 3 + [2] * 4
    got = greedy_dispersal(Pool(rows), [1, 9, 0])
    assert len(got) == 10 and got[0][0] == "x0"


def test_keyword_counters_spread_coverage():
    rows = [(1, "a", f"a{k}", 1, [f"a{k}"]) for k in range(9)] + [(1, "b", f"b{k}", 1, [f"b{k}"]) for k in range(9)]
    words = [w for _, _, w in greedy_dispersal(Pool(rows), [4, 0])]
    assert sorted(words) == ["a", "a", "b", "b"]
    without = [w for _, _, w in greedy_dispersal(Pool(rows), [4, 0], coverage=False)]
    assert set(without) == {"a"}


def test_tables(spark):
    rows = [(f"q{n}", *r) for n in range(3) for r in make_pool(n)]
    df = spark.createDataFrame(rows, "query_id string, level int, keyword string, answer_id string, size int, tids array<string>")
    got = top_k(df, [3, 2, 1, 0]).orderBy("query_id", "rank").collect()
    for n in range(3):
        want = greedy_dispersal(Pool(make_pool(n)), [3, 2, 1, 0])
        assert [(r.answer_id, r.level, r.keyword) for r in got if r.query_id == f"q{n}"] == want
    one = df.where("query_id = 'q1'").select("query_id", "answer_id", "size", "tids").distinct()
    assert diverse_k(one, 4).count() == 4
    spread = greedy_distributed(one, 5).collect()
    assert len({r.answer_id for r in spread}) == 5
    assert greedy_distributed(one.limit(0), 5).count() == 0


POOL = "query_id string, level int, keyword string, answer_id string, size int, tids array<string>"


@pytest.mark.parametrize("seed", (0, 1))
def test_pools_over_the_cap_are_chosen_from_whole(spark, seed):
    """With a cap of 2 the picks are those of the whole pool, in all settings."""
    rows = [("q", *r) for r in make_pool(seed, m=40)]
    df = spark.createDataFrame(rows, POOL)
    whole = Pool(r[1:] for r in rows)
    for share, how in (([4, 2, 1, 0], {}), ([3, 2, 0, 1], {"coverage": False}), ([4, 2, 1, 0], {"diversity": False})):
        got = top_k(df, share, cap=2, **how).orderBy("rank").collect()
        assert [(r.answer_id, r.level, r.keyword) for r in got] == greedy_dispersal(whole, share, **how)


def test_a_far_tree_beyond_500_is_picked(spark):
    near = [("q", 1, "a", f"t{k:04d}", 2, ["hub", f"x{k}"]) for k in range(600)]
    got = top_k(spark.createDataFrame([*near, ("q", 1, "a", "z", 2, ["y", "z"])], POOL), [2, 0]).collect()
    assert sorted(r.answer_id for r in got) == ["t0000", "z"]


@pytest.mark.parametrize("seed", range(3))
def test_farthest_pair_where_all_share_a_tuple(spark, seed):
    rnd = random.Random(seed)
    rows = [(f"t{k:02d}", n := rnd.randrange(2, 5), ["hub", *(f"x{x}" for x in rnd.sample(range(5), n - 1))]) for k in range(12)]
    want = Pool((1, None, *r) for r in rows)
    got = farthest_pair(spark.createDataFrame(rows, "answer_id string, size int, content array<string>"))
    assert tuple(r.answer_id for r in got) == want.farthest(list(want.level))


def test_diverse_vectors_by_cosine_equal_brute_force(spark, monkeypatch):
    rnd = random.Random(4)
    rows = [(f"v{k:02d}", 1, [rnd.gauss(0, 1) for _ in range(6)]) for k in range(60)]
    want = [a for a, _, _ in greedy_dispersal(Pool(((1, None, *r) for r in rows), cosine), [7, 0], incremental=False, coverage=False)]
    df = spark.createDataFrame(rows, "answer_id string, size int, embedding array<double>")
    for block in (2048, 16):
        monkeypatch.setattr("prefsearch.operators.topk.BLOCK", block)
        got = greedy_distributed(df, 7, "cosine", "embedding").orderBy("rank").collect()
        assert [r.answer_id for r in got] == want
    one_task = diverse_k(df.withColumn("query_id", F.lit("q")), 7, 100, "cosine", "embedding").orderBy("rank").collect()
    assert [r.answer_id for r in one_task] == want


def test_registered_diverse_vectors_read_all_embeddings(spark, tmp_path):
    from prefsearch.queries import QUERIES

    vectors = [(k, [1.0, k / 1e4]) for k in range(90)] + [(90, [-1.0, 0.1]), (91, [0.0, 1.0])]
    spark.createDataFrame(vectors, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert {90, 91} < {r.vec_id for r in QUERIES["diverse_k_vectors"](spark, str(tmp_path)).collect()}


@pytest.mark.parametrize("m", (1, 2, 80))
def test_diversity_of_all_trees_without_pairs(spark, m):
    pool = Pool(make_pool(5, m))
    df = spark.createDataFrame([(a, pool.size[a], sorted(c)) for a, c in pool.content.items()], "answer_id string, size int, tids array<string>")
    got, want = whole_diversity(df).first().diversity, mean_distance(pool, list(pool.level))
    assert got is want is None or got == pytest.approx(want)


def test_measures_of_the_real_picks_and_of_all_trees(spark):
    """The first 30 trees by id hold half of the choices at this size; all trees hold every one."""
    from prefsearch.queries import QUERIES

    sf = "/root/testdata/sf0.01"
    picks = [r.answer_id for r in QUERIES["topk_running"](spark, sf).collect()]
    seen = {x for r in QUERIES["tree_distances_topk"](spark, sf).collect() for x in (r.a, r.b)}
    assert seen == set(picks)
    apart = [jaccard(frozenset(a.split("|")), frozenset(b.split("|"))) for a, b in itertools.combinations(picks, 2)]
    assert QUERIES["measures_topk"](spark, sf).first().diversity == pytest.approx(sum(apart) / len(apart))
    assert QUERIES["coverage_explained"](spark, sf).first().coverage > QUERIES["coverage_set"](spark, sf).first().coverage
