"""Threshold-scaled sketches of word shingles, with DataFrame functions only.

A sketch keeps in `low` every distinct five-word shingle hash below a fixed fraction of the hash
space, and nothing else, so that sketches of parts merge by union, and containment and likeness can
be estimated between texts of very unequal length. Where these are fewer than LEAST, `rest` holds
the next smallest hashes up to that number: texts of up to LEAST shingles are known completely, and
the likeness of short ones is taken from the smallest hashes of both. `rest` merges too, and never
enters containment.

Cases: null text counts as empty; a text of fewer than five words is one shingle; a text without
words has an empty sketch, like only to another empty one; repeated rows and rows of equal id are
ordered by text; a null id comes last; further columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from prefsearch.llm.common import table

WORDS = 5
FRACTION = 1 / 8
#: Hashes that a sketch has at least, where the text has as many.
LEAST = 16
#: Rows of a bucket of neighbouring ids, and most buckets (the bounds are kept on the driver).
BUCKET_ROWS, MOST_BUCKETS = 500, 4096
GROUP = 64


def shingle_hashes(text: Column, words: int = WORDS) -> Column:
    hashed = F.transform(F.filter(F.split(text, r"[ \t\n\x0B\f\r]+"), lambda w: w != ""), lambda w: F.xxhash64(w))

    # a missing element is null and does not enter the hash: fewer words make one shingle
    def shingles(h):
        last = F.greatest(F.size(h) - words, F.lit(0))
        made = F.transform(F.sequence(F.lit(0), last), lambda i: F.xxhash64(*(F.get(h, i + k) for k in range(words))))
        return F.when(F.size(h) > 0, made).otherwise(F.array().cast("array<bigint>"))

    return _let(hashed, shingles)


def _let(value: Column, body) -> Column:
    """Evaluate value once for body."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _none() -> Column:
    return F.array().cast("array<bigint>")


def _sketch(low: Column, others: Column) -> Column:
    """others: distinct hashes that are not low."""
    rest = F.when(F.size(low) < LEAST, F.slice(F.array_sort(others), F.lit(1), F.greatest(F.lit(LEAST) - F.size(low), F.lit(0)))).otherwise(_none())
    return F.struct(low.alias("low"), rest.alias("rest"))


def sketch(text: Column, fraction: float = FRACTION, words: int = WORDS) -> Column:
    """struct<low, rest>: sorted distinct hashes below the threshold, and the smallest others that
    LEAST leaves room for."""
    below = F.lit(min(int(-(2**63) + fraction * 2**64), 2**63 - 1))
    few = lambda h: F.array_sort(F.array_distinct(F.filter(h, lambda x: x < below)))
    return _let(shingle_hashes(text, words), lambda h: _let(few(h), lambda low: _sketch(low, F.when(F.size(low) < LEAST, F.array_distinct(F.filter(h, lambda x: x >= below))).otherwise(_none()))))


def merge(a: Column, b: Column) -> Column:
    """Sketch of the united shingle sets of two sketches of one fraction."""
    return _let(F.array_sort(F.array_union(a.low, b.low)), lambda low: _sketch(low, F.array_union(a.rest, b.rest)))


def likeness(a: Column, b: Column) -> Column:
    """Estimate of intersection by union of the shingle sets: from the hashes below the threshold,
    or from the LEAST smallest of both where these are fewer."""

    def by_threshold(both):
        return both / (F.size(a.low) + F.size(b.low) - both)

    def by_smallest(p, q):
        some = F.slice(F.array_sort(F.array_union(p, q)), 1, LEAST)
        return _let(some, lambda u: F.size(F.array_intersect(F.array_intersect(u, p), q)) / F.size(u))

    smallest = _let(F.concat(a.low, a.rest), lambda p: _let(F.concat(b.low, b.rest), lambda q: by_smallest(p, q)))
    shared = F.size(F.array_intersect(a.low, b.low))
    known = _let(shared, lambda both: F.when(F.size(a.low) + F.size(b.low) - both >= LEAST, by_threshold(both)).otherwise(smallest))
    size = lambda x: F.size(x.low) + F.size(x.rest)
    return F.when(size(a) + size(b) == 0, 1.0).otherwise(known)


def containment(a: Column, b: Column) -> Column:
    """Estimate of the share of a's shingles that b has; null where no hash of a lies below the
    threshold, 1 for an empty text."""
    return F.when(F.size(a.low) + F.size(a.rest) == 0, 1.0).when(F.size(a.low) > 0, F.size(F.array_intersect(a.low, b.low)) / F.size(a.low))


def as_text(a: Column) -> Column:
    """Hexadecimal hashes of low, and behind a bar those of rest, if any."""
    each = lambda xs: F.array_join(F.transform(xs, lambda x: F.lower(F.lpad(F.hex(x), 16, "0"))), " ")
    return F.when(F.size(a.rest) > 0, F.concat(each(a.low), F.lit("|"), each(a.rest))).otherwise(each(a.low))


def _bucket(doc_id: Column, bounds: list[int]) -> Column:
    """Number of bounds below the id, found in two steps."""
    if not bounds:
        return F.lit(0)
    longs = lambda xs: F.array(*(F.lit(x).cast("long") for x in xs)) if xs else F.array().cast("array<bigint>")
    coarse = F.size(F.filter(longs(bounds[GROUP - 1 :: GROUP]), lambda c: c < doc_id))
    fine = F.size(F.filter(F.slice(longs(bounds), coarse * GROUP + 1, GROUP), lambda c: c < doc_id))
    return F.coalesce((coarse * GROUP + fine).cast("int"), F.lit(0))


def with_next(docs: DataFrame, columns: list[str]) -> DataFrame:
    """Add next_<column>: the value in the next document by descending doc_id, cyclic. docs: doc_id,
    text and the columns. Ids are dealt by quantile bounds, which are ids themselves; the bound
    under a bucket is copied into it, so that its last row finds its next one there."""
    size = docs.agg(F.count(F.lit(1)).alias("n"), F.max("doc_id").alias("top")).first()
    n = min(MOST_BUCKETS, size.n // BUCKET_ROWS)
    bounds = []
    if n > 1 and size.top is not None:
        at = docs.agg(F.percentile_approx("doc_id", [k / n for k in range(1, n)], 10 * MOST_BUCKETS).alias("q")).first().q
        bounds = sorted({x for x in at if x != size.top})
    b = _bucket(F.col("doc_id"), bounds)
    ghosts = []
    if bounds:
        own = F.array(*(F.lit(x).cast("long") for x in bounds))
        ghosts.append(F.when(F.array_contains(own, F.col("doc_id")), F.array(F.struct((b + 1).alias("b"), F.lit(1).alias("ghost")))))
    ghosts.append(F.when(F.col("doc_id") == F.lit(size.top), F.array(F.struct(F.lit(0).alias("b"), F.lit(2).alias("ghost")))))
    none = F.array().cast("array<struct<b:int,ghost:int>>")
    places = F.concat(F.array(F.struct(b.alias("b"), F.lit(0).alias("ghost"))), *(F.coalesce(g, none) for g in ghosts))
    dealt = docs.withColumn("_tie", F.xxhash64("text")).withColumn("_place", F.explode(places)).select(*docs.columns, "_tie", F.col("_place.b").alias("_b"), F.col("_place.ghost").alias("_ghost"))
    order = Window.partitionBy("_b").orderBy("_ghost", F.desc_nulls_last("doc_id"), "_tie", "text")
    found = dealt.withColumn("_next", F.lead(F.struct(*columns)).over(order)).where("_ghost = 0")
    return found.select(*docs.columns, *(F.col(f"_next.{c}").alias(f"next_{c}") for c in columns))


def op8_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    known = with_next(docs.withColumn("n_chars", F.length("text").cast("long")).withColumn("sk", sketch(F.col("text"))), ["text", "sk"])
    part = F.floor(F.col("n_chars") / 3).cast("int")
    head = F.substring(F.col("text"), F.lit(1), (F.col("n_chars") - part).cast("int"))
    edited = known.select("doc_id", "n_chars", "sk", "next_sk", F.concat(head, F.substring(F.coalesce("next_text", F.lit("")), F.lit(1), part)).alias("edited"))
    both = edited.withColumn("esk", sketch(F.col("edited")))
    return both.select(
        "doc_id",
        "n_chars",
        F.sha2("edited", 256).alias("edited_sha256"),
        as_text(F.col("sk")).alias("fingerprint"),
        as_text(F.col("esk")).alias("edited_fingerprint"),
        likeness(F.col("sk"), F.col("esk")).alias("near_edited"),
        likeness(F.col("sk"), F.coalesce("next_sk", F.struct(_none().alias("low"), _none().alias("rest")))).alias("near_next"),
    )
