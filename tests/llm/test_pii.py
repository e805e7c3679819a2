import hashlib
import random
import re
import time

import pytest
from pyspark.sql import functions as F

from prefsearch.llm.pii import BASE, KINDS, MORE, detect, fit, op6_pii, proposals, redact, train, written

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(d):
    return sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def base(text):
    out = []
    for k, kind in enumerate(KINDS):
        for m in re.finditer(PATTERNS[kind], text or ""):
            d = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": kind == "ip" and all(int(p) <= 255 for p in m[0].split(".")), "card": 12 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]
            if ok:
                out.append((m.start(), k, m.end()))
    return sorted(out)


def joined(spans):
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def parsed(text):
    return [(int(a), KINDS.index(k), int(b)) for k, a, b in (x.split(":") for x in text.split(",") if x)]


def test_whole_table(spark):
    texts = {r.doc_id: r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()}
    got = op6_pii(spark, "/root/testdata/sf0.01").collect()
    assert len(got) == len(texts)
    for r in got:
        want = base(texts[r.doc_id])
        assert [r[f"n_{k}"] for k in KINDS] == [sum(x[1] == n for x in want) for n in range(4)]
        assert r.base_sha256 == hashlib.sha256(joined(want).encode()).hexdigest()
        everything = parsed(r.spans)
        added = [x for x in everything if x not in want]
        assert everything == sorted(everything) and set(want) <= set(everything) and len(added) == r.n_added
        assert not any(a < e and s < b for a, _, b in added for s, _, e in want)


def hostile():
    rnd = random.Random(8)
    bits = ["a@b.co", "a@b.c_x@y.org", "1.2.3.4", "300.1.1.1", "001.2.3.4.5.6.7.8", "+1 (269) 555-3296 4524132264652876", "4111 1111 1111 1111", "+", "@", ".", "-", " ", "12", "x", "é\U0001f600", "\n", "4111-1111-1111-1112", "..@-.-", "me (at) site (dot) com"]
    return ["".join(rnd.choices(bits, k=rnd.randrange(1, 14))) for _ in range(300)] + ["1 2 " * 20000, "a." * 30000 + "@" + "b." * 20000 + "c", "1." * 30000, "+" + "1 " * 30000, "@" * 1000]


def test_hostile_texts(spark):
    texts = hostile()
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in detect(docs, train(docs)).collect():
        assert [(b.s, b.kind, b.e) for b in r.base] == base(r.text), repr(r.text[:200])


def test_added_spans_and_redaction(spark):
    rows = [(k, f"Call +1 (269) 555-3{k:03d} or {'4111111111111111' if k % 2 else '4111111111111112'} or 10.0.0.{k % 300} thanks") for k in range(600)]
    rows += [(9999, "see +1 (269) 555-3296 4111111111111111 and 10.0.0.1")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = detect(docs, train(docs)).withColumn("clean", redact(F.col("text"), F.sort_array(F.concat("base", "added"))))
    r = found.where("doc_id = 9999").first()
    assert [(r.text[x.s : x.e], KINDS[x.kind]) for x in r.added] == [("+1 (269) 555-3296", "phone"), ("4111111111111111", "card")]
    assert r.clean == "see [PHONE] [CARD] and [IP]"
    even = found.where("doc_id = 4").first()
    assert even.clean == "Call [PHONE] or 4111111111111112 or [IP] thanks"


def test_written_forms_on_held_out_rows(spark):
    """Recall of added spans on forms that the base patterns miss, and look-alikes left alone."""
    docs = spark.read.parquet("/root/testdata/check_s/documents.parquet").where("doc_id % 3 = 0").select("doc_id", "text")
    held = "pmod(crc32(cast(doc_id as string)), 4) = 2"
    found = detect(written(docs.where(held)), train(docs))
    hit = found.select("kind", "real", F.exists("added", lambda x: (x.s < F.col("hi")) & (x.e > F.col("lo")) & (x.kind == F.col("kind"))).alias("hit"))
    rate = {(r.kind, r.real): (r.n, r.share) for r in hit.groupBy("kind", "real").agg(F.count("*").alias("n"), F.avg(F.col("hit").cast("int")).alias("share")).collect()}
    assert set(rate) == {(k, real) for k in (0, 2, 3) for real in (True, False)} and all(n >= 200 for n, _ in rate.values())
    assert all(share >= 0.95 if real else share <= 0.02 for (_, real), (_, share) in rate.items()), rate


def test_many_hits_in_one_text(spark):
    model = fit([])
    for unit in ("10.1.2.3 ", "(654) 555-4136, ", "ab@cd.org "):
        began = time.monotonic()
        docs = spark.createDataFrame([(1, unit * 100_000)], "doc_id long, text string")
        found = detect(docs, model)
        n, left = found.select(F.size("base"), F.length(redact(F.col("text"), F.col("base")))).first()
        assert n in (0, 100_000) and left < 100_000 * len(unit) + 1
        assert time.monotonic() - began < 40  # linear; one that grows with the square takes minutes


def test_long_repeats_of_each_pattern(spark):
    bits = {"email": ("a@b" + ".bb" * 100_000, "x a(at)b" + ".bb" * 100_000), "ip": ("1." * 100_000 + "1", "1.2.3.4." * 100_000), "card": ("1 " * 100_000 + "1", "4111 " * 100_000), "phone": ("+1" + "(2) " * 100_000 + "3", "654 " * 100_000 + "555-4136")}
    for kind in KINDS:
        for pattern, text in zip((BASE[kind], MORE[kind]), bits[kind], strict=True):
            began = time.monotonic()
            spark.createDataFrame([(text,)], "t string").select(F.size(F.regexp_extract_all("t", F.lit(pattern), F.lit(0))), F.size(F.split("t", pattern, -1))).collect()
            assert time.monotonic() - began < 5, kind
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(t for pair in bits.values() for t in pair)], "doc_id long, text string")
    assert proposals(docs).count() == 8


def test_overlaps_and_redaction_equal_a_sweep(spark):
    rnd = random.Random(9)
    rows = []
    for k in range(200):
        spans = sorted((s, rnd.randrange(4), s + rnd.randrange(1, 9)) for s in (rnd.randrange(60) for _ in range(rnd.randrange(7))))
        rows.append((k, "".join(rnd.choices("abé\U0001f600 ", k=70)), spans))
    df = spark.createDataFrame(rows, "doc_id long, text string, spans array<struct<s:int,kind:int,e:int>>")
    for r in df.select("text", "spans", redact(F.col("text"), F.col("spans")).alias("clean")).collect():
        out, end = "", 0
        for x in r.spans:
            if x.s >= end:
                out += r.text[end : x.s] + f"[{KINDS[x.kind].upper()}]"
            end = max(end, x.e)
        assert r.clean == out + r.text[end:]


def test_trees_learn_a_rule():
    rows = [((0, d, l, 0, 0, 0, 0, 0, 0, 0), 50 * (not (l and d > 12)) + 1, 50 * (l and d > 12), held) for d in range(20) for l in (0, 1) for held in (False, True)]
    model = fit(rows)
    assert model.score((0, 15, 1, 0, 0, 0, 0, 0, 0, 0)) > 0.9 > 0.1 > model.score((0, 15, 0, 0, 0, 0, 0, 0, 0, 0))
    assert fit([]).thresholds == pytest.approx((2.0,) * 4)


def test_nulls_repeats_and_empty(spark, tmp_path):
    docs = spark.createDataFrame([(1, None, 1), (2, "", 1), (None, "a@b.co", 1), (None, "a@b.co", 1)], "doc_id long, text string, base int")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    got = op6_pii(spark, str(tmp_path)).collect()
    assert sorted((r.doc_id or 0, r.n_email, r.spans) for r in got) == [(0, 1, "email:0:6"), (0, 1, "email:0:6"), (1, 0, ""), (2, 0, "")]
    none = docs.select("doc_id", "text").limit(0)
    assert detect(none, train(none)).count() == 0
