"""Keyword masks and match groups.

A row's mask has one bit for each keyword of the query and of all its choices, so one scan of a
relation serves every expanded query: the groups of any of them are obtained by masking bits.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.catalog import Catalog, Relation, tid
from prefsearch.functions.text import contains_phrase, text_of, token_list

MOST_KEYWORDS = 62


class Keywords:
    """Bit positions of keywords; sets of keywords as masks."""

    def __init__(self, keywords: list[str], modes: dict[str, str] | None = None):
        self.words = list(dict.fromkeys(k.lower() for k in keywords))
        if len(self.words) > MOST_KEYWORDS:
            raise ValueError(f"more than {MOST_KEYWORDS} keywords in one mask")
        self.bit = {k: 1 << n for n, k in enumerate(self.words)}
        self.modes = modes or {}

    def mask(self, words) -> int:
        return reduce(lambda a, k: a | self.bit[k.lower()], words, 0)

    def column(self, relation: Relation) -> Column:
        """The mask of a row. The token list is made once and looked through for all keywords."""
        if not relation.texts or not self.words:
            return F.lit(0).cast("long")
        plain = [k for k in self.words if self.modes.get(k, "token") == "token"]
        wanted = F.array(*(F.lit(k) for k in plain)) if plain else F.array().cast("array<string>")
        hits = F.array_intersect(token_list(text_of(relation)), wanted)
        values = F.create_map(*(x for k in plain for x in (F.lit(k), F.lit(self.bit[k]).cast("long")))) if plain else None
        out = F.aggregate(hits, F.lit(0).cast("long"), lambda a, k: a.bitwiseOR(F.element_at(values, k))) if plain else F.lit(0).cast("long")
        for k in self.words:
            mode = self.modes.get(k, "token")
            if mode == "phrase":
                out = out.bitwiseOR(F.when(contains_phrase(token_list(text_of(relation)), k), F.lit(self.bit[k]).cast("long")).otherwise(0))
            elif mode == "value":
                same = reduce(lambda a, b: a | b, (F.coalesce(F.lower(F.expr(t)) == k, F.lit(False)) for t in relation.texts))
                out = out.bitwiseOR(F.when(same, F.lit(self.bit[k]).cast("long")).otherwise(0))
        return out


def with_mask(spark: SparkSession, sf_dir: str, catalog: Catalog, relation: str, keywords: Keywords) -> DataFrame:
    """tid, mask and the columns that joins need."""
    r = catalog.relations[relation]
    keys = catalog.columns_of_keys(relation)
    return r.load(spark, sf_dir).select(tid(r).alias("tid"), keywords.column(r).alias("mask"), *(F.col(c) for c in keys))


def match_groups(spark: SparkSession, sf_dir: str, catalog: Catalog, keywords: Keywords) -> DataFrame:
    """rel, mask, n_rows: a partition of every relation's rows."""
    parts = [with_mask(spark, sf_dir, catalog, name, keywords).groupBy("mask").agg(F.count(F.lit(1)).alias("n_rows")).select(F.lit(name).alias("rel"), "mask", "n_rows") for name in catalog.relations]
    return reduce(DataFrame.unionByName, parts)


def group_counts(spark: SparkSession, sf_dir: str, catalog: Catalog, keywords: Keywords) -> dict[tuple[str, int], int]:
    """On the driver: at most one number for each relation and combination of keywords."""
    return {(r.rel, r.mask): r.n_rows for r in match_groups(spark, sf_dir, catalog, keywords).collect()}


def groups_of(counts: dict[tuple[str, int], int]) -> dict[str, frozenset[int]]:
    out: dict[str, set[int]] = {}
    for (rel, mask), n in counts.items():
        if n:
            out.setdefault(rel, set()).add(mask)
    return {r: frozenset(m) for r, m in out.items()}


def refine_groups(groups: dict[str, frozenset[int]], before: int, bit: int) -> dict[str, dict[int, frozenset[int]]]:
    """How each group with respect to `before` splits when a keyword is added: no second scan."""
    return {r: {x: frozenset(m & (before | bit) for m in ms if m & before == x) for x in {m & before for m in ms}} for r, ms in groups.items()}


def build_postings(spark: SparkSession, sf_dir: str, catalog: Catalog, relations: list[str] | None = None) -> DataFrame:
    """keyword, rel, tid, tf: the inverted index."""
    parts = []
    for name in relations or list(catalog.relations):
        r = catalog.relations[name]
        rows = r.load(spark, sf_dir).select(tid(r).alias("tid"), F.explode(token_list(text_of(r))).alias("keyword"))
        parts.append(rows.groupBy("keyword", "tid").agg(F.count(F.lit(1)).alias("tf")).select("keyword", F.lit(name).alias("rel"), "tid", "tf"))
    return reduce(DataFrame.unionByName, parts)


def write_postings(postings: DataFrame, path: str, partitions: int = 8) -> None:
    """By relation, sorted by keyword within files, so that a lookup skips row groups."""
    postings.repartitionByRange(partitions, "rel", "keyword").sortWithinPartitions("keyword").write.partitionBy("rel").parquet(path)


def masks_from_postings(postings: DataFrame, keywords: Keywords) -> DataFrame:
    """rel, tid, mask of the rows that hold any keyword, from the index alone (token mode)."""
    value = F.coalesce(*(F.when(F.col("keyword") == k, F.lit(b).cast("long")) for k, b in keywords.bit.items()))
    return postings.where(F.col("keyword").isin(keywords.words)).groupBy("rel", "tid").agg(F.bit_or(value).alias("mask"))
