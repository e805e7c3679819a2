import re

import corpus_pipeline
from tests.llm.test_neardup import brute
from tests.llm.test_packing import check


def test_stages_take_effect(spark):
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    labels = {r.doc_id: r for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    start = {r.doc_id: r for r in docs.collect()}
    kept = dict(start)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = kept
        docs = corpus_pipeline.materialize(stage(spark, docs, d), name)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        rows = docs.collect()
        kept = {r.doc_id: r for r in rows}
        assert len(rows) == len(kept) and kept.keys() <= before.keys()
        clean = [i for i in before if i in labels and labels[i].quality == 1 and labels[i].toxic == 0]
        if name in ("language", "quality"):
            assert sum(i in kept for i in clean) >= 0.98 * len(clean)
        if name == "near_duplicates":
            roots = brute([(i, r.text) for i, r in before.items()])
            assert kept.keys() == {root for _, root in roots.values()}
        if name == "personal_data":
            assert kept.keys() == before.keys() and all(r.n_chars == len(r.text) for r in rows)
            assert not any(re.search(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r.text) for r in rows)
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, d).collect()
    assert check(pieces, [(i, r.text) for i, r in kept.items()]) < 1.02


def test_nulls_and_empty(spark, tmp_path):
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (None, "the text and the words of it", None, "a", 3), (5, "the text and the words of it", "en", "a", 3), (5, "the text and the words of it", "en", "a", 3)]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    for name, some in (("a", rows), ("b", [])):
        spark.createDataFrame(some, schema).write.parquet(str(tmp_path / name / "documents.parquet"))
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / name / "labels.parquet"))
        got = corpus_pipeline.run(spark, str(tmp_path / name)).collect()
        assert len(got) == (2 if some else 0)
