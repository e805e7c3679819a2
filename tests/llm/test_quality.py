import random

import numpy as np
import pytest

from prefsearch.llm import quality
from prefsearch.llm.quality import FORM, fit_logistic, form, judge, op5_quality, site_rates, train, with_site


def test_held_out_labels(spark):
    """Fitted on labels of even ids, tested on those of odd ids."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    even = labels.where("doc_id % 2 = 0")
    got = judge(docs.select("doc_id", "text", "source", "lang"), even, train(docs, even), site_rates(docs, even))
    rows = got.join(labels.where("doc_id % 2 = 1"), "doc_id").collect()
    clean = [r for r in rows if r.quality == 1 and r.toxic == 0]
    dirty = [r for r in rows if r.quality == 0]
    toxic = [r for r in rows if r.toxic == 1]
    assert sum(r.keep for r in clean) >= 0.985 * len(clean)
    assert sum(not r.keep for r in dirty) >= 0.95 * len(dirty)
    assert sum(not r.keep for r in toxic) >= 0.97 * len(toxic)


def test_query_covers_the_table(spark):
    got = op5_quality(spark, "/root/testdata/sf0.01").collect()
    assert len({r.doc_id for r in got}) == 1000 and all(0 <= r.quality_score <= 1 for r in got)


def test_logistic_separates():
    rng = np.random.default_rng(0)
    x = rng.random((500, len(FORM)))
    y = (x[:, 0] > 0.5).astype(float)
    m = fit_logistic(x, y)
    assert ((m(x) > 0) == (y > 0)).mean() > 0.97


@pytest.mark.parametrize("most", [100_000, 0])
def test_sites_shrink(spark, monkeypatch, most):
    monkeypatch.setattr(quality, "BROADCAST_SITES", most)
    rnd = random.Random(1)
    rows, labels = [], []
    for host, rate, n in (("good", 0.95, 400), ("bad", 0.2, 400), ("mid", 0.6, 400), ("sparse", 0.0, 2)):
        for _ in range(n):
            rows.append((len(rows), "plain text here", host, "x"))
            labels.append((len(labels), int(rnd.random() < rate), 0))
    docs = spark.createDataFrame([*rows, (5000, "plain text here", "new", None), (None, None, None, None)], "doc_id long, text string, source string, lang string")
    marks = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    rates, overall, overall_bad = site_rates(docs, marks)
    by = {(r._host, r._path): r.rate for r in rates.collect()}
    assert by["good", None] > 0.9 and by["bad", None] < 0.3 and 0.15 < by["sparse", None] < overall < 0.7
    assert by["good", "x"] == pytest.approx(by["good", None], abs=0.05)
    got = {(r.source, r.keep) for r in judge(docs, marks, train(docs, marks), (rates, overall, overall_bad)).collect()}
    assert ("good", True) in got and ("bad", False) in got


def posteriors(counts):
    """(rates by (host, path) and (host, None)), written out: counts: (host, path) -> (n, k)."""
    counts = {s: c for s, c in counts.items() if c[0]}
    hosts = {}
    for (h, _), (n, k) in counts.items():
        hosts[h] = tuple(x + y for x, y in zip(hosts.get(h, (0, 0)), (n, k), strict=True))
    overall = (sum(k for _, k in hosts.values()) + 0.5) / (sum(n for n, _ in hosts.values()) + 1)

    def strength(rows):
        rows = [(n, k, a) for n, k, a in rows if n >= 2]
        total = sum(n for n, _, _ in rows)
        between = (sum(n * (k / n - a) ** 2 for n, k, a in rows) - sum(a * (1 - a) for _, _, a in rows)) / total
        return min(1e6, max(1.0, sum(n * a * (1 - a) for n, _, a in rows) / total / between - 1)) if between > 0 else 1e6

    s = strength([(n, k, overall) for n, k in hosts.values()])
    rate = {(h, None): (k + s * overall) / (n + s) for h, (n, k) in hosts.items()}
    t = strength([(n, k, rate[h, None]) for (h, _), (n, k) in counts.items()])
    return rate | {(h, p): (k + t * rate[h, None]) / (n + t) for (h, p), (n, k) in counts.items()}


def test_posteriors_equal_a_plain_version(spark):
    d = "/root/testdata/check_s"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    judged = {r.doc_id: r for r in labels.collect()}
    good, bad = {}, {}
    for r in docs.select("doc_id", "source", "lang").collect():
        if r.doc_id in judged:
            for counts, y in ((good, judged[r.doc_id].quality), (bad, judged[r.doc_id].toxic)):
                n, k = counts.get((r.source, r.lang), (0, 0))
                counts[r.source, r.lang] = (n + (y is not None), k + (y or 0))
    rates, _, _ = site_rates(docs, labels)
    got = {(r._host, r._path): (r.rate, r.toxic_rate) for r in rates.collect()}
    want, toxic = posteriors(good), posteriors(bad)
    assert got.keys() == want.keys() | toxic.keys() and len(got) > 50
    assert all(got[s][0] == pytest.approx(want[s], rel=1e-9) for s in want)
    assert all(got[s][1] == pytest.approx(toxic[s], rel=1e-9) for s in toxic)


def test_toxic_sites(spark):
    """A site whose labelled documents are mostly toxic adds to a document's toxicity."""
    rnd = random.Random(2)
    hosts = [("foul", 0.8), ("fair", 0.02), ("other", 0.02), ("third", 0.03)]
    rows = [(k, "plain text here", *hosts[k % 4]) for k in range(2000)]
    docs = spark.createDataFrame([(k, t, h, "x") for k, t, h, _ in rows], "doc_id long, text string, source string, lang string")
    labels = spark.createDataFrame([(k, 1, int(rnd.random() < p)) for k, _, _, p in rows], "doc_id long, quality int, toxic int")
    scores = dict(judge(docs, labels, quality.Model(groups={"zzzz": 5.0}, toxic_prior=-2.0), site_rates(docs, labels)).groupBy("source").agg({"toxic_score": "avg"}).collect())
    assert scores["foul"] > 3 * max(scores[h] for h in ("fair", "other", "third"))


def test_sites_of_urls(spark):
    urls = ["https://www.A.org/news/2020/x.html?utm_source=y", "http://a.org/", None, "m.b.com/q"]
    got = with_site(spark.createDataFrame([(u, 1) for u in urls], "url string, x int"), "url").collect()
    assert [(r.host, r.path) for r in got] == [("a.org", "news"), ("a.org", ""), ("", ""), ("b.com", "q")]


def test_nulls_and_no_labels(spark):
    docs = spark.createDataFrame([(1, None, None, None, 3), (1, "", "a", "en", 3), (None, "x" * 9000, "a", "en", 3)], "doc_id long, text string, source string, lang string, keep int").drop("keep")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    odd = spark.createDataFrame([(1, None, None), (1, 1, None), (7, 0, 1), (None, 0, 0)], "doc_id long, quality int, toxic int")
    for labels in (none, odd):
        got = judge(docs, labels, train(docs, labels), site_rates(docs, labels)).collect()
        assert len(got) == 3 and all(r.keep for r in got)
    assert judge(docs.limit(0), odd, train(docs.limit(0), odd), site_rates(docs.limit(0), odd)).count() == 0
    assert len(form(None)) == len(form("a B\n!")) == len(FORM)
