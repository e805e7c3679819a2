import shutil
from datetime import datetime

import pytest
from pyspark.sql import functions as F

from prefsearch.operators import relational
from prefsearch.streaming import profiles as S

SF = "/root/testdata/sf0.001"


@pytest.fixture()
def folder(tmp_path):
    shutil.copy(f"{SF}/events.parquet", tmp_path / "events.parquet")
    return str(tmp_path)


def batch(spark):
    return spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def rows(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize("plan", [S.popularity, lambda e: e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))])
def test_complete_mode_equals_batch(spark, folder, plan):
    name = "t_" + str(abs(hash(plan)))
    got = S.run_to_memory(plan(S.event_stream(spark, folder)), name)
    assert rows(got) == rows(plan(batch(spark)))


def test_daily_pairs_equal_batch_but_for_open_days(spark, folder, tmp_path):
    got = S.run_to_memory(S.daily_pairs(S.event_stream(spark, folder)), "pairs", "append", str(tmp_path / "cp"))
    want = S.daily_pairs(batch(spark))
    assert set(rows(got)) <= set(rows(want)) and got.count() >= 0.5 * want.count()


def test_standing_query_and_once(spark, folder):
    customers = spark.read.parquet(f"{SF}/customer.parquet")
    got = S.run_to_memory(S.once(S.standing_query(S.event_stream(spark, folder), customers, "building")), "standing", "append")
    want = S.standing_query(batch(spark), customers, "building")
    assert {r.answer_id for r in got.collect()} == {r.answer_id for r in want.collect()} != set()


def test_feedback_stream(spark, folder):
    got = S.run_to_memory(S.feedback(S.event_stream(spark, folder), "200 hours"), "feedback", "append")
    e = batch(spark)
    clicks = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("c"), F.col("event_id").alias("click_id"))
    buys = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("p"), F.col("event_id").alias("purchase_id"))
    want = relational.interval_join(clicks, buys, "user_id", "c", "p", 200 * 3600).select("user_id", "click_id", "purchase_id")
    assert rows(got) == rows(want) != []


def test_sessions_and_running_top(spark, folder):
    got = S.run_to_memory(S.session_baskets(S.event_stream(spark, folder), "2 days"), "sessions", "append")
    assert got.count() > 0 and got.where("size(keywords) = 0").count() == 0
    top = S.run_to_memory(S.running_top(S.event_stream(spark, folder), 2), "top", "update")
    best = {r.user_id: r.best for r in top.collect()}
    want = {r.user_id: r.b for r in batch(spark).groupBy("user_id").agg(F.slice(F.sort_array(F.collect_list("value"), False), 1, 2).alias("b")).collect()}
    assert best == want


def test_late_rows_are_dropped(spark, tmp_path):
    early = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    for n, days in enumerate(([1, 9], [9, 9], [1, 10])):
        data = [(n * 10 + k, datetime(2024, 1, d), 1, "view", 1.0, None) for k, d in enumerate(days)]
        spark.createDataFrame(data, early).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
    stream = S.event_stream(spark, str(tmp_path / "e"), "*.parquet").withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    got = S.run_to_memory(stream, "late", "append")
    assert [r.n for r in got.orderBy("window").collect()][:1] == [1]
