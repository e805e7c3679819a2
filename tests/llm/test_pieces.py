import random

import pyarrow.parquet as pq
import pytest

_tokenizer_assets = pytest.importorskip("prefsearch._tokenizer_assets")
import sentencepiece

from prefsearch.llm.pieces import PieceCodec, encode_documents

PATH = _tokenizer_assets.path("piece_bpe_32k.model")
LIBRARY = sentencepiece.SentencePieceProcessor(model_file=PATH)
CODEC = PieceCodec(PATH)


def same(text):
    want = LIBRARY.encode(text or "", add_eos=True)
    assert CODEC.encode(text) == want, repr(text)
    assert CODEC.render(text)[1] == LIBRARY.decode(want) == CODEC.decode(want), repr(text)


@pytest.mark.parametrize("text", [None, "", " ", "  ", "a", " a", "a ", "\n", "\n\n", "a\n b", "a" + " " * 40 + "b", " " * 33, "▁x ▁▁", "</s> <s> <unk> <0x0A>", "naïve \U0001f600‍ x", "\t\tfoo\r\nbar", "\x00a", "aaaaaaaaaaaaaaaaaaaaaaa" * 20, "    (   .", "x" * 5000])
def test_edges(text):
    same(text)


def test_boundary_walk_equals_remerging():
    rnd = random.Random(5)
    ids = list(CODEC.text)
    assert {c for p in CODEC.id for c in p} <= CODEC.id.keys()
    for _ in range(3000):
        a, b = rnd.choice(ids), rnd.choice(ids)
        x, y = CODEC.text[a], CODEC.text[b]
        if set(x + y) != {"▁"} and CODEC.remerge(x) == [x] and CODEC.remerge(y) == [y]:
            assert CODEC.compatible(a, b) == (CODEC.remerge(x + y) == [x, y]), (x, y)


def test_random_strings():
    rnd = random.Random(3)
    for alphabet in ("ab ", "abcdefghij  \n", "the and ing tion  \n.,()", "éèü漢字かな😀́ a\n", "0123456789 -.", "    ▁\n_"):
        for _ in range(400):
            same("".join(rnd.choice(alphabet) for _ in range(rnd.randrange(1, 60))))


def test_runs_of_spaces():
    for n in range(120):
        same(" " * n + "x" + " " * n)
        same(" " * n + "\n" + " " * n + "$")


def test_given_documents():
    for text in pq.read_table("/root/testdata/sf0.01/documents.parquet").column("text").to_pylist():
        same(text)


def test_rows_nulls_and_clashing_columns(spark):
    docs = spark.createDataFrame([(1, None, 5), (1, "a b", 5), (None, "", 5), (1, "a b", 5)], "doc_id long, text string, n_tokens int")
    got = encode_documents(docs, PATH).collect()
    assert len(got) == 4 and [r.n_tokens for r in got] == [1, 3, 1, 3]
    assert got[1].decoded == "a b" and encode_documents(docs.limit(0), PATH).count() == 0
