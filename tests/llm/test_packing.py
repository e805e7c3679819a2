import itertools
import random
import zlib

import pyarrow.parquet as pq
import pytest

_tokenizer_assets = pytest.importorskip("prefsearch._tokenizer_assets")
from tokenizers import Tokenizer

from prefsearch.llm.packing import WordIds, closest_fill, op4_packing, pack_documents, plan_windows

PATH = _tokenizer_assets.path("word_bpe_49k.json")
LIBRARY = Tokenizer.from_file(PATH)


def ids_of(text):
    return LIBRARY.encode(text or "", add_special_tokens=False).ids


def test_ids_equal_the_library():
    words = WordIds(PATH)
    rnd = random.Random(1)
    texts = pq.read_table("/root/testdata/sf0.001/documents.parquet").column("text").to_pylist()
    texts += ["", None, "  a\t b\r\nc", "<|endoftext|>x <|startoftext|>", "it's we'll I'D", "é é ́a ́", "ΣΑΣ İ ŉ x\u0085y", "\x1cq\x1d \x1fz", "a1b22 $$%% 漢字"]
    texts += ["".join(rnd.choice("ab'sÉ \n\t1.<|>") for _ in range(50)) for _ in range(500)]
    for t in texts:
        assert words(t) == b"".join(i.to_bytes(4, "little") for i in ids_of(t)), repr(t)


def test_fill_is_the_best_subset():
    rnd = random.Random(2)
    for _ in range(200):
        counts = {rnd.randrange(1, 30): rnd.randrange(1, 4) for _ in range(4)}
        target = rnd.randrange(0, 60)
        used = closest_fill(counts, target)
        got = sum(k * n for k, n in used.items())
        best = max(s for s in (sum(k * n for k, n in zip(counts, ns, strict=True)) for ns in itertools.product(*(range(c + 1) for c in counts.values()))) if s <= target)
        assert got == best and all(n <= counts[k] for k, n in used.items())


def test_plan_uses_every_piece_once():
    rnd = random.Random(3)
    counts = {n: rnd.randrange(1, 9) for n in rnd.sample(range(1, 2049), 300)} | {700: 4000}
    plan = plan_windows(counts)
    used = {}
    for times, lengths in plan:
        assert sum(k * n for k, n in lengths.items()) <= 2048
        for k, n in lengths.items():
            used[k] = used.get(k, 0) + n * times
    assert used == counts and plan_windows({}) == []


def check(rows, docs):
    by_doc, by_sequence = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for spans in by_sequence.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 2048
    for doc, text in docs:
        ids, at = [*ids_of(text), 1], 0
        for r in sorted(by_doc[doc], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(b"".join(i.to_bytes(4, "little") for i in ids[at : at + r.length]))
            at += r.length
        assert at == len(ids)
    total = sum(r.length for r in rows)
    return len(by_sequence) * 2048 / total


def test_whole_table(spark):
    rows = op4_packing(spark, "/root/testdata/sf0.01").collect()
    t = pq.read_table("/root/testdata/sf0.01/documents.parquet")
    assert check(rows, list(zip(t["doc_id"].to_pylist(), t["text"].to_pylist(), strict=True))) < 1.01


def test_lengths_that_leave_slack_are_cut(spark):
    rnd = random.Random(5)
    texts = [" ".join(rnd.choices(["alpha", "beta", "gamma", "delta"], k=1400 + k % 3)) for k in range(60)]
    rows = [(k, t) for k, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = pack_documents(docs, PATH).collect()
    assert len(got) > 60 and check(got, rows) < 1.03
    plus = docs.unionByName(docs.where("doc_id = 3")).unionByName(spark.createDataFrame([(None, texts[0])], "doc_id long, text string"))
    many = pack_documents(plus, PATH, with_ids=True).collect()
    assert sum(r.length for r in many) == sum(r.length for r in got) + 2 * 1401
    assert all(zlib.crc32(r.ids) == r.ids_crc32 and len(r.ids) == 4 * r.length for r in many)


def test_nulls_repeats_and_empty(spark):
    docs = spark.createDataFrame([(1, None, 1), (2, "", 1), (3, "a b", 1), (3, "a b", 1), (None, "x " * 5000, 1)], "doc_id long, text string, length int")
    rows = pack_documents(docs, PATH).collect()
    assert sum(r.length for r in rows) == 1 + 1 + 3 + 3 + 5001 and len({(r.sequence_id, r.offset) for r in rows}) == len(rows)
    assert pack_documents(docs.limit(0), PATH).count() == 0
