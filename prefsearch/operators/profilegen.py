"""Profiles from query logs.

A log is a bag of keyword sets (qid, keywords). In a context, a keyword beats another if the log has
at least minf * |log| more queries that hold the context and the first than hold the context and the
second. Only keywords that occur with the context take part, and the worse one at least min_support
times. Counts come from exploded subsets, one aggregation each.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def context_counts(log: DataFrame, max_context: int, min_context: int = 0) -> DataFrame:
    """context (sorted array), keyword, freq: queries that hold all of them."""
    held = log.select(F.array_sort(F.array_distinct("keywords")).alias("keywords"))
    now = held.select("keywords", F.array().cast("array<string>").alias("context"))
    parts = now if min_context == 0 else None
    for n in range(1, max_context + 1):
        last = F.get("context", F.size("context") - 1)
        now = now.select("keywords", "context", F.explode(F.filter("keywords", lambda w: last.isNull() | (w > last))).alias("_w")).select("keywords", F.concat("context", F.array("_w")).alias("context"))
        if n >= min_context:
            parts = now if parts is None else parts.unionByName(now)
    pairs = parts.select("context", F.explode(F.array_except("keywords", "context")).alias("keyword"))
    return pairs.groupBy("context", "keyword").agg(F.count(F.lit(1)).alias("freq"))


def generate_profile(log: DataFrame, minf: float, max_context: int = 1, min_support: int = 1, min_context: int = 0, user_id: str = "log", counts: DataFrame | None = None) -> DataFrame:
    """user_id, context, better, worse, and both frequencies.

    A keyword that beats another in a context must itself have minf * |log| occurrences there, which
    leaves at most 1 / minf * (mean query length) of them: the pairs are formed from these only."""
    if not 0 < minf < 1:
        raise ValueError("minf lies between 0 and 1, both excluded")
    total = log.agg(F.count(F.lit(1)).alias("_total"))
    held = counts if counts is not None else context_counts(log, max_context, min_context)
    least = F.col("_total") * minf
    strong = held.join(F.broadcast(total), F.lit(True)).where(F.col("freq") - min_support >= least - 1e-9).select("context", F.col("keyword").alias("b"), F.col("freq").alias("better_freq"), least.alias("_least"))
    weak = held.where(F.col("freq") >= min_support).select("context", F.col("keyword").alias("w"), F.col("freq").alias("worse_freq"))
    pairs = strong.join(weak, "context").where(F.col("better_freq") - F.col("worse_freq") >= F.col("_least") - 1e-9)
    return pairs.select(F.lit(user_id).alias("user_id"), "context", F.array("b").alias("better"), F.array("w").alias("worse"), "better_freq", "worse_freq")


def context_free_profile(log: DataFrame, minf: float, min_support: int = 1) -> DataFrame:
    return generate_profile(log, minf, max_context=0, min_support=min_support)


def feedback_profile(shown_and_clicked: DataFrame, minf: float) -> DataFrame:
    """Implicit feedback: rows (user_id, query, clicked keyword); what a user clicks more often after
    a query is preferred in its context."""
    log = shown_and_clicked.select(F.array_union("query", F.array("clicked")).alias("keywords"), "query", "clicked")
    counts = log.groupBy(F.array_sort("query").alias("context"), F.col("clicked").alias("keyword")).agg(F.count(F.lit(1)).alias("freq"))
    return generate_profile(log, minf, counts=counts)


def strip_frequencies(profile: DataFrame) -> DataFrame:
    return profile.select("user_id", "context", "better", "worse")


# -- logs from the given tables ------------------------------------------------------------------
def order_log(spark, sf_dir: str) -> DataFrame:
    """One basket per order: market segment, priority word, tokens of its parts' types."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    types = (
        read("lineitem").select("l_orderkey", "l_partkey").join(read("part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
        .select("l_orderkey", F.explode(F.split(F.lower("p_type"), r"[^\p{L}\p{N}#_]+")).alias("w"))
        .groupBy("l_orderkey").agg(F.collect_set("w").alias("types"))
    )
    head = read("orders").select("o_orderkey", "o_custkey", "o_orderpriority").join(read("customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    priority = F.element_at(F.split(F.lower("o_orderpriority"), "-"), -1)
    words = F.array(F.lower("c_mktsegment"), F.trim(priority))
    joined = head.join(types, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return joined.select(F.col("o_orderkey").cast("string").alias("qid"), F.array_distinct(F.concat(words, F.coalesce("types", F.array().cast("array<string>")))).alias("keywords"))


def basket_log(spark, sf_dir: str) -> DataFrame:
    """One basket per order: market segment, priority word, status, year."""
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    rows = read("orders").join(read("customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    words = F.array(F.lower("c_mktsegment"), F.trim(F.element_at(F.split(F.lower("o_orderpriority"), "-"), -1)), F.lower("o_orderstatus"), F.year("o_orderdate").cast("string"))
    return rows.select(F.col("o_orderkey").cast("string").alias("qid"), words.alias("keywords"))


def part_log(spark, sf_dir: str) -> DataFrame:
    """One basket per part: tokens of name, brand and type."""
    rows = spark.read.parquet(f"{sf_dir}/part.parquet")
    tokens = F.filter(F.split(F.lower(F.concat_ws(" ", "p_name", "p_brand", "p_type")), r"[^\p{L}\p{N}#_]+"), lambda t: t != "")
    return rows.select(F.col("p_partkey").cast("string").alias("qid"), F.array_distinct(tokens).alias("keywords"))


def event_log(spark, sf_dir: str) -> DataFrame:
    """One basket per user and day: the distinct event types."""
    rows = spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id", F.to_date("ts").alias("day"), "event_type")
    return rows.groupBy("user_id", "day").agg(F.collect_set("event_type").alias("keywords")).select(F.concat_ws("/", "user_id", "day").alias("qid"), "keywords")


def conversation_log(spark, sf_dir: str) -> DataFrame:
    """User turns as queries."""
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").where("role = 'user'")
    return rows.select(F.concat_ws("/", "conv_id", "turn").alias("qid"), F.array_distinct(F.filter(F.split(F.lower("text"), r"[^\p{L}\p{N}#_]+"), lambda t: t != "")).alias("keywords"))
