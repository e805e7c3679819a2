"""Contextual keyword preferences: profiles, choice graphs, levels and context relaxation.

A preference says that in a context (a set of keywords, all of them in the query) one choice beats
another; a choice is one keyword or several that must occur together. A profile is a table
(user_id, context, better, worse) of sorted arrays; several preferences with different contexts
express alternatives, and an empty context holds everywhere.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PROFILE = "user_id string, context array<string>, better array<string>, worse array<string>"
Choice = frozenset


class OrderError(ValueError):
    """The preferences of a context are not a strict partial order."""


def _words(x) -> frozenset[str]:
    return frozenset([x.lower()] if isinstance(x, str) else (w.lower() for w in x))


@dataclass(frozen=True)
class Preference:
    context: frozenset[str]
    better: frozenset[str]
    worse: frozenset[str]

    @staticmethod
    def of(context, better, worse) -> Preference:
        return Preference(_words(context), _words(better), _words(worse))


class Profile:
    """A user's preferences, small enough for the driver (one user, one context at a time)."""

    def __init__(self, preferences: Iterable[Preference]):
        self.preferences = list(dict.fromkeys(preferences))

    @staticmethod
    def from_list(rows: Iterable[tuple]) -> Profile:
        return Profile(Preference.of(*r) for r in rows)

    @staticmethod
    def from_df(df: DataFrame, user_id: str | None = None, most: int = 100_000) -> Profile:
        """Of one user. More than `most` preferences belong to levels_distributed()."""
        rows = (df if user_id is None else df.where(F.col("user_id") == user_id)).select("context", "better", "worse").limit(most + 1).collect()
        if len(rows) > most:
            raise ValueError(f"more than {most} preferences; use levels_distributed")
        return Profile.from_list((r.context, r.better, r.worse) for r in rows)

    def to_df(self, spark: SparkSession, user_id: str = "user") -> DataFrame:
        return spark.createDataFrame([(user_id, sorted(p.context), sorted(p.better), sorted(p.worse)) for p in self.preferences], PROFILE)

    def contexts(self) -> set[frozenset[str]]:
        return {p.context for p in self.preferences}

    def for_context(self, q) -> list[tuple[Choice, Choice]]:
        """(better, worse) pairs attached to exactly this context."""
        q = _words(q)
        return [(p.better, p.worse) for p in self.preferences if p.context == q]

    def choices(self, q) -> set[Choice]:
        return {w for pair in self.for_context(q) for w in pair}

    def context_free(self) -> Profile:
        return Profile(p for p in self.preferences if not p.context)

    def relaxed_contexts(self, q) -> list[frozenset[str]]:
        """The largest contexts strictly inside q, if q itself has none: longest first, then by
        words. The empty context comes last."""
        q = _words(q)
        if q in self.contexts():
            return []
        inside = [c for c in self.contexts() if c < q]
        return sorted((c for c in inside if not any(c < d for d in inside)), key=lambda c: (-len(c), sorted(c)))

    def resolve(self, q, relax: bool = False, pick: str = "first") -> list[tuple[Choice, Choice]]:
        """The preferences to use for q: its own, or those of relaxed contexts."""
        own = self.for_context(q)
        if own or not relax:
            return own
        found = self.relaxed_contexts(q)
        return [pair for c in (found[:1] if pick == "first" else found) for pair in self.for_context(c)]


def validate_order(edges: Iterable[tuple[Choice, Choice]]) -> None:
    """Raise OrderError, naming the cycle, unless the pairs are irreflexive and acyclic."""
    below: dict[Choice, set[Choice]] = {}
    for a, b in edges:
        below.setdefault(a, set()).add(b)
    state: dict[Choice, int] = {}
    for root in below:
        path: list[Choice] = []
        stack = [(root, False)]
        while stack:
            node, leaving = stack.pop()
            if leaving:
                state[node] = 2
                path.pop()
                continue
            if state.get(node) == 2:
                continue
            if node in path:
                cycle = [*path[path.index(node) :], node]
                raise OrderError("preferences form a cycle: " + " > ".join("+".join(sorted(c)) for c in cycle))
            path.append(node)
            stack.append((node, True))
            stack += [(n, False) for n in below.get(node, ()) if state.get(n) != 2]


def levels(edges: Iterable[tuple[Choice, Choice]]) -> dict[Choice, int]:
    """Level of each choice: 1 for those that nothing beats, then again without these, and so on."""
    edges = set(edges)
    validate_order(edges)
    left = {c for pair in edges for c in pair}
    out: dict[Choice, int] = {}
    level = 0
    while left:
        level += 1
        top = left - {b for a, b in edges if a in left}
        out |= dict.fromkeys(top, level)
        left -= top
    return out


def winnow(edges: Iterable[tuple[Choice, Choice]], level: int) -> set[Choice]:
    return {c for c, n in levels(edges).items() if n == level}


def local_closure(edges: Iterable[tuple[Choice, Choice]]) -> set[tuple[Choice, Choice]]:
    below: dict[Choice, set[Choice]] = {}
    for a, b in edges:
        below.setdefault(a, set()).add(b)
    out = set()
    for a in below:
        stack, seen = list(below[a]), set()
        while stack:
            b = stack.pop()
            if b not in seen:
                seen.add(b)
                stack += below.get(b, ())
        out |= {(a, b) for b in seen}
    return out


# -- the same on tables, many contexts at once ---------------------------------------------------
def edges_of(profile: DataFrame) -> DataFrame:
    """context, better, worse as texts (words joined by +)."""
    joined = lambda c: F.array_join(F.array_sort(c), "+")
    return profile.select(joined("context").alias("context"), joined("better").alias("better"), joined("worse").alias("worse")).distinct()


def closure(spark: SparkSession, edges: DataFrame, rounds: int = 60) -> DataFrame:
    """Transitive closure by doubling path lengths: as many rounds as the longest path's logarithm."""
    from prefsearch.sources.tables import materialize

    now = materialize(edges.select("context", "better", "worse").distinct(), "closure")
    n = now.count()
    for _ in range(rounds):
        longer = now.alias("a").join(now.alias("b"), (F.col("a.context") == F.col("b.context")) & (F.col("a.worse") == F.col("b.better"))).select("a.context", "a.better", "b.worse")
        now = materialize(now.unionByName(longer).distinct(), "closure")
        was, n = n, now.count()
        if was == n:
            break
    if now.where("better = worse").limit(1).count():
        raise OrderError("preferences form a cycle")
    return now


def choice_graph(edges: DataFrame, closed: DataFrame) -> DataFrame:
    """Transitive reduction: pairs that no third choice lies between."""
    between = closed.alias("a").join(closed.alias("b"), (F.col("a.context") == F.col("b.context")) & (F.col("a.worse") == F.col("b.better"))).select("a.context", "a.better", "b.worse").distinct()
    return edges.select("context", "better", "worse").distinct().join(between, ["context", "better", "worse"], "left_anti")


def levels_distributed(edges: DataFrame, rounds: int = 10_000) -> DataFrame:
    """context, keyword, level for all contexts at once: each round takes off the choices that
    nothing left beats. Contexts with a cycle never empty: they raise."""
    from prefsearch.sources.tables import materialize

    left = materialize(edges.select("context", "better", "worse").distinct(), "edges")
    nodes = materialize(left.select("context", F.explode(F.array("better", "worse")).alias("keyword")).distinct(), "choices")
    parts, level = [], 0
    n = nodes.count()
    while n and level < rounds:
        level += 1
        beaten = left.select("context", F.col("worse").alias("keyword")).distinct()
        top = nodes.join(beaten, ["context", "keyword"], "left_anti")
        parts.append(materialize(top.withColumn("level", F.lit(level)), "level"))
        nodes = materialize(nodes.join(beaten, ["context", "keyword"], "left_semi"), "choices")
        was, n = n, nodes.count()
        if was == n:
            raise OrderError("preferences form a cycle")
        left = materialize(left.join(parts[-1].select("context", F.col("keyword").alias("better")), ["context", "better"], "left_anti"), "edges")
    empty = edges.sparkSession.createDataFrame([], "context string, keyword string, level int")
    return reduce(DataFrame.unionByName, parts) if parts else empty


def relaxed_contexts(profile: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, context: for queries whose own context has no preferences, the maximal contexts
    strictly inside them. queries: query_id, keywords. Contexts are distinct and few."""
    contexts = profile.select(F.array_sort("context").alias("context")).distinct()
    q = queries.select("query_id", F.array_sort(F.array_distinct("keywords")).alias("keywords"))
    without = q.join(contexts, F.col("keywords") == F.col("context"), "left_anti")
    # a context inside a query holds one of its words, or is empty: an equi join on words
    words = contexts.withColumn("w", F.explode_outer("context"))
    asked = without.withColumn("w", F.explode("keywords"))
    some = asked.join(words.where("w IS NOT NULL"), "w").select("query_id", "keywords", "context").distinct()
    free = contexts.where(F.size("context") == 0)
    everywhere = without.join(free, F.lit(True)).select("query_id", "keywords", "context")  # one context at most
    inside = some.unionByName(everywhere).where((F.size(F.array_except("context", "keywords")) == 0) & (F.size("context") < F.size("keywords"))).select("query_id", "context")
    a, b = inside.alias("a"), inside.alias("b")
    larger = (F.col("a.query_id") == F.col("b.query_id")) & (F.size("a.context") < F.size("b.context")) & (F.size(F.array_except("a.context", "b.context")) == 0)
    return a.join(b, larger, "left_anti").select("query_id", F.array_join("context", "+").alias("context"))
