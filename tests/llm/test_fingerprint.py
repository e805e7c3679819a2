import hashlib
import random
import struct

import pytest
import xxhash
from pyspark.sql import functions as F

from prefsearch.llm import fingerprint
from prefsearch.llm.fingerprint import containment, likeness, merge, op8_fingerprint, sketch, with_next


def shingles(text):
    w = (text or "").split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def jaccard(a, b):
    return len(a & b) / len(a | b) if a | b else 1.0


def edited_of(rows):
    rows = sorted(rows, key=lambda r: -r[0])
    for k, (i, t) in enumerate(rows):
        nxt = rows[(k + 1) % len(rows)][1]
        m = len(t) // 3
        yield i, t, t[: len(t) - m] + nxt[:m], nxt


@pytest.mark.parametrize("rows_per_bucket", [500, 7])
def test_whole_table(spark, monkeypatch, rows_per_bucket):
    monkeypatch.setattr(fingerprint, "BUCKET_ROWS", rows_per_bucket)
    rows = [(r.doc_id, r.text) for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()]
    got = {r.doc_id: r for r in op8_fingerprint(spark, "/root/testdata/sf0.01").collect()}
    assert len(got) == len(rows)
    error, by_text = {}, {}
    for i, text, edited, nxt in edited_of(rows):
        r = got[i]
        assert r.n_chars == len(text) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        by_text.setdefault(text, set()).add(r.fingerprint)
        words = len(text.split())
        error.setdefault(0 if words < 20 else 1 if words < 100 else 2 if words < 1000 else 3, []).append(abs(r.near_edited - jaccard(shingles(text), shingles(edited))))
        if jaccard(shingles(text), shingles(nxt)) == 0:
            assert r.near_next == 0
    mean = {k: sum(x) / len(x) for k, x in error.items()}
    assert mean[0] < 0.05 and mean[1] < 0.12 and mean[2] < 0.08 and mean[3] < 0.03, mean
    assert all(len(x) == 1 for x in by_text.values())


def reference(text, below, words=5):
    """low and rest, by another implementation of the same hashes."""
    signed = lambda x: x - 2**64 if x >= 2**63 else x
    h = [xxhash.xxh64(w.encode(), seed=42).intdigest() for w in text.split()]
    made = set()
    for i in range(max(1, len(h) - words + 1) if h else 0):
        seed = 42
        for x in h[i : i + words]:
            seed = xxhash.xxh64(struct.pack("<Q", x), seed=seed).intdigest()
        made.add(signed(seed))
    low = sorted(x for x in made if x < below)
    return low, sorted(x for x in made if x >= below)[: max(0, 16 - len(low))]


def test_sketches_equal_a_reference(spark):
    texts = [r.text for r in spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()] + ["", "a", "a b c d e f", "x " * 300]
    got = spark.createDataFrame([(t,) for t in texts], "text string").select("text", sketch(F.col("text")).alias("s")).collect()
    for r in got:
        assert (list(r.s.low), list(r.s.rest)) == reference(r.text or "", int(-(2**63) + 2**64 / 8))


def test_full_fraction_is_exact(spark):
    a, b = " ".join(map(str, range(50))), " ".join(map(str, range(20, 90)))
    df = spark.createDataFrame([(a, b)], "a string, b string").select(*(sketch(F.col(c), 1).alias(c) for c in "ab"))
    got = df.select(likeness(F.col("a"), F.col("b")), containment(F.col("a"), F.col("b")), F.size(merge(F.col("a"), F.col("b")).low)).first()
    x, y = shingles(a), shingles(b)
    assert got[0] == pytest.approx(jaccard(x, y)) and got[1] == pytest.approx(len(x & y) / len(x)) and got[2] == len(x | y)


def test_short_in_long(spark):
    """Sketches merge to that of the union at the working fraction, and a part is contained wholly."""
    rnd = random.Random(6)
    rows = []
    for n in (3, 6, 20, 60, 200):
        for _ in range(30):
            whole = ["".join(rnd.choices("abcdefg", k=6)) for _ in range(400)]
            at = rnd.randrange(400 - n)
            rows.append((n, " ".join(whole[at : at + n]), " ".join(whole)))
    df = spark.createDataFrame(rows, "n int, a string, b string").select("n", *(sketch(F.col(c)).alias(c) for c in "ab"), F.col("a").alias("t"))
    got = df.select("n", "a", "b", merge(F.col("a"), F.col("b")).alias("m"), merge(F.col("a"), F.col("a")).alias("own"), containment(F.col("a"), F.col("b")).alias("c"), likeness(F.col("a"), F.col("b")).alias("l")).collect()
    for r in got:
        assert r.own == r.a
        if r.n >= 5:
            assert r.m == r.b
            assert r.c == 1 if r.a.low else r.c is None
            assert r.l <= 0.75
    assert all(len(r.a.low) + len(r.a.rest) == 16 for r in got if 20 <= r.n <= 60)


def test_merging_parts(spark):
    """Sketches of many parts, merged in any order, are the sketch of all their shingles."""
    rnd = random.Random(7)
    parts = [" ".join(rnd.choices("abcd", k=rnd.randrange(1, 40))) for _ in range(12)]
    rows = spark.createDataFrame([(t,) for t in parts], "text string").select(sketch(F.col("text")).alias("s")).collect()
    kind = "struct<low:array<bigint>,rest:array<bigint>>"
    below = int(-(2**63) + 2**64 / 8)
    held = set()
    for t in parts:
        held |= set(sum(reference(t, 2**63), []))
    for order in (rows, rows[::-1]):
        s = order[0].s
        for r in order[1:]:
            s = spark.createDataFrame([(s, r.s)], f"a {kind}, b {kind}").select(merge(F.col("a"), F.col("b"))).first()[0]
        low = sorted(x for x in held if x < below)
        assert list(s.low) == low and list(s.rest) == sorted(held - set(low))[: max(0, 16 - len(low))]


def test_edges(spark, tmp_path):
    rows = [(3, None, "x"), (2, "", "x"), (1, "a b", "x"), (1, "a b", "x"), (None, " \n", "x"), (9, "é" * 10 + " z" * 3000, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, sk string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    got = op8_fingerprint(spark, str(tmp_path)).collect()
    assert len(got) == 6 and all(0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1 for r in got)
    by = {r.doc_id: r for r in got}
    assert by[2].near_next == 0 and by[3].near_next == 1 and by[3].fingerprint == "" and by[None].edited_sha256 == hashlib.sha256(" \n".encode()).hexdigest()
    assert with_next(docs.select("doc_id", "text").limit(0), ["text"]).count() == 0
