import random
import zlib

import numpy as np
from pyspark.sql import functions as F

from prefsearch.llm.langid import COUNTS, MARGIN, WINDOW, ByteTagger, label, least_certain, op9_language_id, predict, train


def test_gradients_match_differences():
    model = ByteTagger(["a", "b", "c"], hidden=3)
    for d, k in model.parameters():
        d[k] = d[k].astype(np.float64)
    rng = np.random.default_rng(0)
    x = rng.integers(97, 100, (4, 5)).astype(np.uint8)
    target = rng.dirichlet(np.ones(3), 4)
    weight = np.ones(4)

    def loss():
        p = model.probabilities(x)[0].astype(np.float64)
        return -(weight[None, :, None] * target[None] * np.log(p + 1e-9)).sum()

    _, grads = model.gradients(x, target, weight)
    for (d, k), g in zip(model.parameters(), grads, strict=True):
        for at in ((tuple(rng.integers(0, s) for s in d[k].shape)) for _ in range(6)):
            if k == "x":
                at = (int(x[0, 0]), at[1])
            old, e = d[k][at], 1e-2
            d[k][at] = old + e
            up = loss()
            d[k][at] = old - e
            down = loss()
            d[k][at] = old
            assert abs((up - down) / (2 * e) - g[at]) < 2e-2 * max(1, abs(g[at])), (k, at)


def test_quick_way_equals_the_learning_one():
    model = ByteTagger(["a", "b", "c"], hidden=6)
    x = np.random.default_rng(1).integers(0, 256, (5, 40)).astype(np.uint8)
    assert np.allclose(model.labelled(x), model.probabilities(x)[0].transpose(0, 2, 1), atol=1e-5)


def test_windows_cover_each_byte_once():
    model = ByteTagger(["a", "b"], hidden=4)
    texts = ["", None, "1 2", "x", "The quick, brown fox! ", "é" * 700, *("ab c" * n for n in (16, 56, 57, 64, 65, 113, 500))]
    got = model.pooled(texts)
    assert [int(n) for n in got[:, -1]] == [int(COUNTS[np.frombuffer((t or "").encode(), np.uint8)].sum()) for t in texts]
    assert np.allclose(got[:, :-1].sum(axis=1), got[:, -1], atol=1e-2)
    short = np.frombuffer(texts[4].encode().ljust(32), np.uint8)[None]
    assert np.allclose(got[4, :-1], (model.probabilities(short)[0][:, 0] * COUNTS[short[0]][:, None]).sum(axis=0), atol=1e-4)
    whole = model.probabilities(np.frombuffer(texts[-1].encode(), np.uint8)[None])[0][:, 0] * COUNTS[np.frombuffer(texts[-1].encode(), np.uint8)][:, None]
    assert np.allclose(got[-1, :-1], whole.sum(axis=0), rtol=2e-3)  # the margins bring the state into swing
    assert WINDOW > 2 * MARGIN


def test_scripts_without_spaces(spark):
    rnd = random.Random(3)
    signs = {x: [chr(0x4E00 + rnd.randrange(3000)) for _ in range(300)] for x in ("c1", "c2")}
    signs["latin"] = ["ka", "to", "mi", "re", " "]
    rows = [(k, "".join(rnd.choices(signs[x], k=rnd.randrange(5, 200))), x) for k, x in enumerate(rnd.choices(list(signs), k=900))]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    right = label(docs, train(docs)).selectExpr("avg(int(lang = lang_pred))").first()[0]
    assert right >= 0.98


def test_texts_in_no_learned_language_are_uncertain(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = train(docs)
    limit = least_certain(docs, model)
    rnd = random.Random(4)
    strange = ["".join(rnd.choices("abcdefghijklmnopqrstuvwxyz ", k=300)) for _ in range(40)]
    strange += ["".join(chr(rnd.choice(range(low, low + 60))) if rnd.random() < 0.85 else " " for _ in range(200)) for low in (0x0410, 0x05D0, 0x0E01, 0x30A0, 0x4E00, 0xAC00) for _ in range(5)]
    planted = spark.createDataFrame(list(enumerate(strange)), "doc_id long, text string")
    assert label(planted, model).where(F.col("score") >= limit).count() <= 2
    judged = label(docs, model).where("lang = lang_pred")
    assert judged.where(F.col("score") < limit).count() <= 0.001 * judged.count()


def test_held_out_accuracy(spark):
    rows = op9_language_id(spark, "/root/testdata/sf0.01").collect()
    lang = {r.doc_id: r.lang for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang").collect()}
    assert len(rows) == len(lang)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 for r in rows)
    tested = [r for r in rows if r.held_out]
    assert sum(r.lang_pred == lang[r.doc_id] for r in tested) >= 0.98 * len(tested)


def test_nulls_and_nothing_to_learn(spark):
    docs = spark.createDataFrame([(1, None, "en", 1), (2, "", None, 1), (None, "abc def", "en", 1), (3, "1 2 !", "en", 1), (3, "der und", "de", 2), (3, "der und", "de", 2)], "doc_id long, text string, lang string, score int")
    model = train(docs)
    got = {(r.doc_id, r.lang_pred) for r in predict(docs, model).collect()}
    assert (1, "und") in got and (2, "und") in got and (3, "und") in got and (3, "de") in got
    assert train(docs.limit(0)) is None
    assert {r.lang_pred for r in predict(docs, None).collect()} == {"und"}


def test_limit_is_that_of_all_held_out_rows(spark):
    """More held-out rows than were once sampled; the limit is exact."""
    rows = spark.range(40_000).select(F.col("id").alias("doc_id"), F.lit("a").alias("lang"), F.lit("a").alias("lang_pred"), (0.9 + F.pmod(F.xxhash64("id"), F.lit(10_000)) / 100_000).alias("score"))
    scores = [r.score for r in rows.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 == 2]
    model = ByteTagger(["a", "b", "c", "d", ""])
    assert abs(least_certain(rows, model, 0.003, labelled=rows) - np.percentile(scores, 0.3) / 2) < 1e-12
