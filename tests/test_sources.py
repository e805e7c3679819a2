import pytest
from pyspark.sql import functions as F

from prefsearch.catalog import SchemaGraph, ForeignKey, activity, check_foreign_keys, infer_foreign_keys, texts, trade
from prefsearch.functions.masks import register_sql
from prefsearch.operators.groups import Keywords, build_postings, groups_of, group_counts, masks_from_postings, refine_groups, with_mask, write_postings
from prefsearch.sources import keyword_log
from prefsearch.sources.tables import read_profile, write_answers
from prefsearch import workloads

SF = "/root/testdata/sf0.001"


def test_keyword_log(spark, tmp_path):
    keyword_log.register(spark)
    (tmp_path / "a.txt").write_text("q1\tRed promo  red\nno tab here\n\n")
    (tmp_path / "b.txt").write_text("q9\tBrand#4\n")
    got = {r.qid: r.keywords for r in spark.read.format("keyword_log").option("path", str(tmp_path)).load().collect()}
    assert got == {"q1": ["promo", "red"], "a.txt:1": ["here", "no", "tab"], "q9": ["brand#4"]}


def test_profiles_and_answers_are_stored(spark, tmp_path):
    df = workloads.profile("running").to_df(spark, "u")
    df.write.json(str(tmp_path / "p.json"))
    assert read_profile(spark, str(tmp_path / "p.json")).count() == df.count()
    rows = spark.createDataFrame([("a", 1), ("b", 3)], "answer_id string, size int")
    write_answers(rows, str(tmp_path / "answers"))
    assert spark.read.parquet(str(tmp_path / "answers")).where("size = 3").count() == 1


def test_keys(spark):
    found = {(k.child, k.column, k.parent) for k in infer_foreign_keys(spark, SF, ["region", "nation", "supplier", "customer", "orders", "lineitem", "part"])}
    assert {(k.child, k.column, k.parent) for k in trade().graph.keys} <= found
    for c in (activity(), texts()):
        assert {r.foreign_key for r in check_foreign_keys(spark, SF, c).collect()} == {k.name for k in c.graph.keys}
    with pytest.raises(ValueError):
        SchemaGraph(["a"], [ForeignKey("a", "x", "b", "y")])


def test_masks_from_index_and_scan(spark, tmp_path):
    words = Keywords(["building", "nation_3", "1996", "medium"])
    postings = build_postings(spark, SF, trade())
    write_postings(postings, str(tmp_path / "p"))
    stored = spark.read.parquet(str(tmp_path / "p"))
    got = {(r.tid, r.mask) for r in masks_from_postings(stored, words).collect()}
    want = {(r.tid, r.mask) for n in trade().relations for r in with_mask(spark, SF, trade(), n, words).where("mask <> 0").collect()}
    assert got == want
    counts = group_counts(spark, SF, trade(), words)
    assert sum(counts.values()) == sum(trade().relations[r].load(spark, SF).count() for r in trade().relations)
    groups = groups_of(counts)
    assert all(m & 1 == x for splits in refine_groups(groups, 1, 2).values() for x, ms in splits.items() for m in ms)
    with pytest.raises(ValueError):
        Keywords([f"k{n}" for n in range(70)])


def test_sql_functions(spark):
    register_sql(spark)
    row = spark.sql("SELECT tree_distance(array('a','b','c'), array('a','d','e')) d, is_total(array(1L, 2L), 3L) t, is_total(array(1L), 3L) f, is_minimal_leaf(2L, 1L, 3L) m").first()
    assert (row.d, row.t, row.f, row.m) == (0.8, True, False, True)


def test_planted(spark):
    df = spark.range(20000).select(F.concat(F.lit("t:"), "id").alias("tid"))
    got = workloads.plant_keywords(df, "tid", ["a", "b"], 0.1)
    share = got.where(F.array_contains("planted", "a")).count() / 20000
    assert abs(share - 0.1) < 0.01 and got.exceptAll(workloads.plant_keywords(df, "tid", ["a", "b"], 0.1)).count() == 0


def test_table_functions(spark):
    from prefsearch.functions import udtf
    from prefsearch.operators.preferences import edges_of

    udtf.register(spark)
    edges_of(workloads.profile_table(spark, ["five_levels", "inside"])).createOrReplaceTempView("edges")
    rows = spark.sql("SELECT * FROM peel_levels(TABLE(edges) PARTITION BY context)").collect()
    assert {r.keyword: r.level for r in rows if r.context == "building"}["asia"] == 4
    pool = [("q", f"t{k}", 1, [str(k // 2)], 3) for k in range(8)]
    spark.createDataFrame(pool, "query_id string, answer_id string, size int, tids array<string>, k int").createOrReplaceTempView("pool")
    got = spark.sql("SELECT * FROM greedy_pick(TABLE(pool) PARTITION BY query_id)").collect()
    assert len({int(r.answer_id[1:]) // 2 for r in got}) == 3
