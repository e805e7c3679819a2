"""Relevance of single answers; coverage, diversity and average measures of answer sets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.catalog import Catalog, tid
from prefsearch.functions.masks import cosine_distance, tree_distance

DISTANCES = {"jaccard": tree_distance, "cosine": cosine_distance}


def distance(name_or_function):
    return DISTANCES.get(name_or_function, name_or_function)


# -- relevance -----------------------------------------------------------------------------------
def relevance_by_size(answers: DataFrame) -> DataFrame:
    return answers.withColumn("relevance", F.lit(1.0) / F.col("size"))


def neighbor_counts(spark: SparkSession, sf_dir: str, catalog: Catalog) -> DataFrame:
    """tid, degree: tuples that a tuple is linked to, over all foreign keys. Counted per key before
    anything is joined."""
    parts = None
    for k in catalog.graph.keys:
        child, parent = catalog.relations[k.child], catalog.relations[k.parent]
        c = child.load(spark, sf_dir).where(F.col(k.column).isNotNull())
        up = c.select(tid(child).alias("tid"), F.lit(1).cast("long").alias("n"))
        counted = c.groupBy(F.col(k.column).alias("k")).agg(F.count(F.lit(1)).alias("n"))
        p = parent.load(spark, sf_dir)
        down = p.select(tid(parent).alias("tid"), F.col(k.key).alias("k")).join(counted, "k").select("tid", "n")
        both = up.unionByName(down)
        parts = both if parts is None else parts.unionByName(both)
    return parts.groupBy("tid").agg(F.sum("n").alias("degree"))


def _per_tuple(answers: DataFrame, scores: DataFrame, score: str, how: Column, name: str) -> DataFrame:
    exploded = answers.select("answer_id", F.explode("tids").alias("tid")).join(scores, "tid", "left")
    return answers.join(exploded.groupBy("answer_id").agg(how.alias(name)), "answer_id")


def relevance_by_degree(answers: DataFrame, degrees: DataFrame) -> DataFrame:
    """Mean prestige (number of neighbours) of an answer's tuples."""
    return _per_tuple(answers, degrees, "degree", F.avg(F.coalesce("degree", F.lit(0))), "relevance")


def relevance_by_links(answers: DataFrame, degrees: DataFrame) -> DataFrame:
    """Strength of an answer's links: the mean of 1 / (number of neighbours) over its tuples."""
    return _per_tuple(answers, degrees, "degree", F.avg(F.lit(1.0) / F.greatest(F.coalesce("degree", F.lit(1)), F.lit(1))), "relevance")


def relevance_by_text(answers: DataFrame, postings: DataFrame, keywords: list[str], n_rows: int) -> DataFrame:
    """Sum over an answer's tuples and the keywords of (1 + ln tf) * ln(1 + N / df), divided by the
    answer's size."""
    hits = postings.where(F.col("keyword").isin([k.lower() for k in keywords]))
    df = hits.groupBy("keyword").agg(F.count(F.lit(1)).alias("df"))
    weighted = hits.join(df, "keyword").groupBy("tid").agg(F.sum((1 + F.log("tf")) * F.log(1 + F.lit(float(n_rows)) / F.col("df"))).alias("w"))
    scored = _per_tuple(answers, weighted, "w", F.sum(F.coalesce("w", F.lit(0.0))), "_w")
    return scored.withColumn("relevance", F.col("_w") / F.col("size")).drop("_w")


# -- sets ----------------------------------------------------------------------------------------
def coverage(chosen: DataFrame, choice_masks: list[int]) -> DataFrame:
    """One row: the share of choices that occur in the set. chosen has masks (all keyword bits)."""
    union = F.aggregate("masks", F.lit(0).cast("long"), lambda a, m: a.bitwiseOR(m))
    held = [F.max(F.when(union.bitwiseAND(F.lit(m).cast("long")) == F.lit(m).cast("long"), 1).otherwise(0)) for m in choice_masks]
    total = sum((F.coalesce(h, F.lit(0)) for h in held), F.lit(0))
    return chosen.agg((total / F.lit(float(max(1, len(choice_masks))))).alias("coverage"))


def set_diversity(chosen: DataFrame, of: str = "tids", id_: str = "answer_id", how="jaccard") -> DataFrame:
    """One row: mean distance over all pairs (null if fewer than two). For result sets, whose size
    is k: pairs are formed explicitly."""
    a, b = chosen.select(F.col(id_).alias("i"), F.col(of).alias("x")), chosen.select(F.col(id_).alias("j"), F.col(of).alias("y"))
    return a.join(b, F.col("i") < F.col("j")).agg(F.avg(distance(how)(F.col("x"), F.col("y"))).alias("diversity"))


def avg_dominance(chosen: DataFrame, levels: int, level: str = "level") -> DataFrame:
    """1 for the first level, down to 0 for answers that no choice reaches."""
    last = levels + 1
    return chosen.agg(F.avg((F.lit(float(last)) - F.coalesce(level, F.lit(last))) / levels).alias("dominance"))


def avg_relevance(chosen: DataFrame, size: int) -> DataFrame:
    return chosen.agg(F.avg((F.lit(float(size + 1)) - F.col("size")) / size).alias("relevance"))


def profile_selectivity(counts: dict[tuple[str, int], int], choice_masks: list[int]) -> float:
    """Occurrences of the choices' keywords over all tuples."""
    total = sum(counts.values())
    return sum(n for m in choice_masks for (_, x), n in counts.items() if x & m == m) / total if total else 0.0


def precision_at(chosen: DataFrame, right: str = "right") -> DataFrame:
    return chosen.agg(F.avg(F.col(right).cast("double")).alias("precision"))


def satisfaction(precision: float, coverage_: float, diversity: float | None) -> float:
    """Simulated degree of satisfaction, 0 to 10."""
    return 10.0 * (precision + coverage_ + (diversity or 0.0)) / 3.0
