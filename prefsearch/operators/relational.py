"""Relational operators around the methods: interval and as-of joins, sessions, reports."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def interval_join(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, seconds: int) -> DataFrame:
    """Pairs of equal key with right_ts in (left_ts, left_ts + seconds]. Times are dealt into
    buckets of that length, so each left row meets two buckets: the join is an equi join on (key,
    bucket), whatever the spread of times. The right side must not share columns with the left but
    for the key."""
    bucket = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    a = left.withColumn("_b", F.explode(F.array(bucket(left_ts), bucket(left_ts) + 1)))
    b = right.withColumn("_b", bucket(right_ts))
    gap = F.unix_micros(F.col(right_ts).cast("timestamp")) - F.unix_micros(F.col(left_ts).cast("timestamp"))
    return a.join(b, [key, "_b"]).where((gap > 0) & (gap <= seconds * 1_000_000)).drop("_b")


def as_of_join(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, values: list[str]) -> DataFrame:
    """left with, of right's rows of equal key at or before left_ts, the latest one's right_ts and
    values (nulls if none): one union and one running maximum, no pairs."""
    held = F.struct(F.col(right_ts).alias("_t"), *(F.col(v) for v in values))
    r = right.where(F.col(right_ts).isNotNull()).select(F.col(key), F.col(right_ts).alias("_at"), F.lit(0).alias("_side"), held.alias("_r"))
    row = F.struct(*(F.col(c) for c in left.columns))
    both = left.select(F.col(key), F.col(left_ts).alias("_at"), F.lit(1).alias("_side"), row.alias("_l")).unionByName(r, allowMissingColumns=True)
    order = Window.partitionBy(key).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = both.withColumn("_last", F.when(F.col("_at").isNotNull(), F.max("_r").over(order))).where("_side = 1")
    return seen.select("_l.*", F.col("_last._t").alias(right_ts), *(F.col(f"_last.{v}").alias(v) for v in values))


def sessions(events: DataFrame, key: str, ts: str, gap_seconds: int) -> DataFrame:
    """events with session: its number within the key; a new one begins after a longer gap."""
    order = Window.partitionBy(key).orderBy(ts)
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    new = F.when(micros - F.lag(micros).over(order) <= gap_seconds * 1_000_000, 0).otherwise(1)
    return events.withColumn("_new", new).withColumn("session", F.sum("_new").over(order.rangeBetween(Window.unboundedPreceding, Window.currentRow))).drop("_new")


def report(answers: DataFrame, *dimensions: str) -> DataFrame:
    """Counts of answers over all combinations of the dimensions (cube), with grouping_id."""
    return answers.cube(*dimensions).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("grouping"))
