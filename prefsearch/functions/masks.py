"""Column functions on keyword masks: one bit per keyword, over the query and all its choices."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def union_of(masks: list[Column]) -> Column:
    return reduce(lambda a, b: a.bitwiseOR(b), masks)


def covering(masks: list[Column], need: int) -> Column:
    """The tuples hold every keyword of need."""
    return union_of(masks).bitwiseAND(F.lit(need).cast("long")) == F.lit(need).cast("long")


def irreducible(masks: list[Column], leaves: list[int], need: int) -> Column:
    """Each leaf holds a keyword of need that no other tuple holds; a single tuple always is."""
    if len(masks) == 1:
        return F.lit(True)
    own = [masks[k].bitwiseAND(F.bitwise_not(union_of([m for j, m in enumerate(masks) if j != k]))).bitwiseAND(F.lit(need).cast("long")) != 0 for k in leaves]
    return reduce(lambda a, b: a & b, own)


def tree_distance(a: Column, b: Column) -> Column:
    """1 - |common tuples| / |all tuples| of two arrays of tuple ids."""
    both = F.size(F.array_intersect(a, b))
    return F.lit(1.0) - both / (F.size(a) + F.size(b) - both)


def cosine_distance(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.lit(1.0) - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def register_sql(spark) -> None:
    """The same tests as SQL functions."""
    for text in (
        "CREATE OR REPLACE TEMPORARY FUNCTION tree_distance(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE RETURN 1.0D - size(array_intersect(a, b)) / size(array_union(a, b))",
        "CREATE OR REPLACE TEMPORARY FUNCTION is_total(masks ARRAY<BIGINT>, need BIGINT) RETURNS BOOLEAN RETURN (aggregate(masks, 0L, (x, m) -> x | m) & need) = need",
        "CREATE OR REPLACE TEMPORARY FUNCTION is_minimal_leaf(leaf BIGINT, others BIGINT, need BIGINT) RETURNS BOOLEAN RETURN (leaf & ~others & need) <> 0",
    ):
        spark.sql(text)
