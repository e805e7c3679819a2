import math

import numpy as np

from prefsearch.llm import topk
from prefsearch.llm.topk import Search, deal, op10_topk, top_k, usable_vectors


def brute(rows, k=20):
    ints = [(i, [math.floor(64 * float(x)) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = set()
    for q, a in {i: a for i, a in sorted(ints, reverse=True) if i % 20 == 0}.items():
        scored = sorted((-sum(x * y for x, y in zip(a, b, strict=False)), i) for i, b in ints if i != q)
        out |= {(q, n + 1, i, -s) for n, (s, i) in enumerate(scored[:k])}
    return out


def test_whole_table(spark):
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet").collect()]
    assert {tuple(r) for r in op10_topk(spark, "/root/testdata/sf0.01").collect()} == brute(rows)


def test_many_blocks_and_ties(spark, monkeypatch):
    for name, value in (("CANDIDATES", 64), ("QUERIES", 7), ("HEAD", 30), ("STEP", 16), ("BAND_ROWS", 40)):
        monkeypatch.setattr(topk, name, value)
    rng = np.random.default_rng(1)
    rows = [(int(i), [float(x) for x in rng.integers(-3, 4, 6) / 64 * rng.choice([1, 4])]) for i in range(400)]
    rows += [(20, None), (21, [1.0, None]), (40, [float("nan")] * 6), (22, [float("inf")]), (None, [1.0]), (23, [0.5]), (24, []), (0, rows[0][1]), (5, rows[5][1])]
    df = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<float>, v string")
    v = usable_vectors(df)
    got = [tuple(r) for r in top_k(v, v.where("vec_id % 20 = 0")).collect()]
    assert len(got) == len(set(got)) == 400
    want = brute(rows)
    assert sorted((q, r, s) for q, r, _, s in got) == sorted((q, r, s) for q, r, _, s in want)


def test_pruning_saves_work_and_empty(spark):
    rng = np.random.default_rng(2)
    x = np.floor(rng.normal(size=(4000, 32)) * rng.gamma(1, 20, (4000, 1)))
    x = x[np.argsort(-np.sqrt((x * x).sum(axis=1)))]
    s = Search(np.arange(-50, 0), x[rng.integers(0, 4000, 50)], 5, np.eye(32))
    s.add(np.arange(4000), x)
    assert s.computed < 0.5 * 50 * 4000
    none = usable_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>"))
    assert top_k(none, none).count() == 0


def test_bands_out_of_reach_are_not_dealt(spark, monkeypatch):
    for name, value in (("CANDIDATES", 128), ("QUERIES", 16), ("HEAD", 200), ("BAND_ROWS", 100)):
        monkeypatch.setattr(topk, name, value)
    rng = np.random.default_rng(3)
    x = rng.normal(size=(2000, 8)) * rng.gamma(0.5, 3, (2000, 1))
    rows = [(k, [float(y) for y in v]) for k, v in enumerate(x)]
    v = usable_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).cache()
    got = {tuple(r) for r in top_k(v, v.where("vec_id % 20 = 0")).collect()}
    assert got == brute(rows)
    score = {(q, i): s for q, _, i, s in got}
    floor = {q: min(s for (a, _), s in score.items() if a == q) for q, _ in score}
    asked = spark.createDataFrame([(q, float(f)) for q, f in floor.items()], "vec_id long, floor double").join(v, "vec_id")
    left, right = deal(v, asked, 2000)
    blocks = -(-100 // 16)
    assert left.count() < 0.6 * 2000 * blocks  # row copies for pairs of blocks
    pairs = left.select("g", "b").distinct().join(right.select("g", "b").distinct(), ["g", "b"]).count()
    assert pairs < 0.6 * 2000 / 128 * blocks
