"""Choosing k answers: quotas by level and keyword, and greedy max-min dispersal.

Candidates are (level, keyword, answer_id, size, tids) rows; a tree counts for its lowest level and
there for every keyword it was computed for. The greedy choice is order dependent and sequential:
pools of at most `cap` trees a keyword are chosen from in one task per query, larger ones by
`dispersal_by_rounds`, one round per pick over the whole pool. Both give the same picks.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Callable, Iterable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from prefsearch.operators import goodness

CAP = 500


# -- quotas --------------------------------------------------------------------------------------
def _integers(shares: list[float], total: int) -> list[int]:
    """Largest remainders; ties to the earlier place."""
    low = [math.floor(s + 1e-9) for s in shares]
    order = sorted(range(len(shares)), key=lambda k: (-(shares[k] - low[k]), k))
    for k in order[: total - sum(low)]:
        low[k] += 1
    return low


def quotas(k: int, spread: int, levels: int, kind: str = "linear") -> list[int]:
    """How many of k trees each of the levels 1..levels+1 (the last: leftovers) contributes. linear:
    weights spread, spread-1, ..., 1, 0, ...; first_level_only; uniform (over the first `spread`)."""
    n = levels + 1
    weights = {"linear": [max(0, spread - i) for i in range(n)], "first_level_only": [1] + [0] * (n - 1), "uniform": [int(i < spread) for i in range(n)]}[kind]
    total = sum(weights)
    return _integers([k * w / total for w in weights], k)


def keyword_quotas(quota: int, keywords: Iterable[str]) -> dict[str, int]:
    """An even split over the keywords of a level; what is left goes to the first by name."""
    names = sorted(set(keywords))
    return dict(zip(names, _integers([quota / len(names)] * len(names), quota), strict=True)) if names else {}


# -- greedy dispersal on a bounded pool ----------------------------------------------------------
def jaccard(a: frozenset, b: frozenset) -> float:
    both = len(a & b)
    return 1.0 - both / (len(a) + len(b) - both) if a or b else 0.0


class Pool:
    """Candidates of one query: id -> level, size, content, keywords at that level."""

    def __init__(self, rows: Iterable[tuple[int, str | None, str, int, Iterable]], distance: Callable = jaccard):
        self.level: dict[str, int] = {}
        self.size: dict[str, int] = {}
        self.content: dict[str, object] = {}
        self.keywords: dict[str, set] = {}
        self.distance = distance
        for level, keyword, answer, size, content in rows:
            if answer not in self.level or level < self.level[answer]:
                self.level[answer], self.keywords[answer] = level, set()
            if level == self.level[answer] and keyword is not None:
                self.keywords[answer].add(keyword)
            self.size[answer] = size
            self.content[answer] = frozenset(content) if distance is jaccard else content

    def apart(self, a: str, b: str) -> float:
        return self.distance(self.content[a], self.content[b])

    def plain_order(self, a: str):
        return self.size[a], a

    def farthest(self, among: list[str]) -> tuple[str, str] | None:
        """The pair of largest distance; the first at distance 1 in order ends the search."""
        best, pair = -1.0, None
        ordered = sorted(among, key=self.plain_order)
        for a, b in itertools.combinations(ordered, 2):
            d = self.apart(a, b)
            if d > best + 1e-12:
                best, pair = d, (a, b)
                if self.distance is jaccard and d >= 1.0:
                    break
        return pair


class _InMemory:
    """Where `_spend` picks from: a Pool."""

    def __init__(self, pool: Pool, incremental: bool, diversity: bool):
        self.pool, self.incremental, self.diversity = pool, incremental, diversity
        self.taken: set[str] = set()
        self.near: dict[str, float] = {}
        self.by_level: dict[int, list[str]] = {}
        for a, level in pool.level.items():
            self.by_level.setdefault(level, []).append(a)

    def words(self, level: int) -> set[str]:
        return {w for a in self.by_level.get(level, ()) for w in self.pool.keywords[a]}

    def _ready(self, level: int, open_: set[str] | None) -> list[str]:
        return [a for a in self.by_level.get(level, ()) if a not in self.taken and (open_ is None or self.pool.keywords[a] & open_)]

    def _far(self, a: str) -> float:
        if not self.taken:
            return 1.0
        return self.near[a] if self.incremental else min(self.pool.apart(a, b) for b in self.taken)

    def best(self, level: int, open_: set[str] | None) -> tuple[str, set[str]] | None:
        order = lambda a: (-round(self._far(a), 12) if self.diversity else 0, *self.pool.plain_order(a))
        a = min(self._ready(level, open_), key=order, default=None)
        return None if a is None else (a, self.pool.keywords[a])

    def pair(self, level: int, open_: set[str] | None) -> list[tuple[str, set[str]]]:
        return [(a, self.pool.keywords[a]) for a in self.pool.farthest(self._ready(level, open_)) or ()]

    def take(self, a: str) -> None:
        self.taken.add(a)
        if self.incremental and self.diversity:
            for b in self.pool.level:
                if b not in self.taken:
                    self.near[b] = min(self.near.get(b, math.inf), self.pool.apart(b, a))


def _spend(source, level_quotas: list[int], diversity: bool, coverage: bool) -> list[tuple[str, int, str | None]]:
    """Picks from a source by quotas of levels and keywords; the source finds the next tree."""
    chosen: list[tuple[str, int, str | None]] = []

    def take(found: tuple[str, set[str]], level: int, counters: dict[str, int]) -> None:
        a, words = found
        word = min(words, key=lambda w: (-counters.get(w, 0), w)) if words else None
        if word in counters:
            counters[word] -= 1
        chosen.append((a, level, word))
        source.take(a)

    def still(counters: dict[str, int]) -> set[str] | None:
        return {w for w, n in counters.items() if n > 0} if counters else None

    last = len(level_quotas)
    owed = 0
    for level, quota in enumerate(level_quotas, 1):
        left = quota + owed
        if not left:
            continue
        counters = keyword_quotas(quota, source.words(level)) if coverage and level < last else {}
        if level == 1 and diversity and left >= 2 and not chosen:
            for found in source.pair(level, still(counters)):
                take(found, level, counters)
                left -= 1
        while left and (found := source.best(level, still(counters))):
            take(found, level, counters)
            left -= 1
        while left and (found := source.best(level, None)):
            take(found, level, {})
            left -= 1
        owed = left
    for level in range(last - 1, 0, -1):
        while owed and (found := source.best(level, None)):
            take(found, level, {})
            owed -= 1
    return chosen


def greedy_dispersal(pool: Pool, level_quotas: list[int], incremental: bool = True, diversity: bool = True, coverage: bool = True) -> list[tuple[str, int, str | None]]:
    """(answer_id, level, charged keyword) in order of picking. A level that cannot fill its quota
    passes the rest on: to its own exhausted keywords, to later levels, then back to earlier ones."""
    return _spend(_InMemory(pool, incremental, diversity), level_quotas, diversity, coverage)


def mean_distance(pool: Pool, chosen: Iterable[str]) -> float | None:
    pairs = list(itertools.combinations(chosen, 2))
    return sum(pool.apart(a, b) for a, b in pairs) / len(pairs) if pairs else None


def exact(pool: Pool, k: int, level_quotas: list[int] | None = None, most: int = 200_000) -> tuple[list[str], float]:
    """The k candidates of largest mean distance, by trying all sets (with quotas: those that take
    so many of each level). Refuses more than `most` sets."""
    ids = sorted(pool.level, key=pool.plain_order)
    if level_quotas is None:
        groups = [(ids, k)]
    else:
        groups = [([a for a in ids if pool.level[a] == n], q) for n, q in enumerate(level_quotas, 1) if q]
    sets = math.prod(math.comb(len(g), q) for g, q in groups)
    if sets > most:
        raise ValueError(f"{sets} sets to try, limit {most}")
    best, found = -1.0, None
    for parts in itertools.product(*(itertools.combinations(g, q) for g, q in groups)):
        some = [a for p in parts for a in p]
        d = mean_distance(pool, some)
        if d is not None and d > best + 1e-12:
            best, found = d, some
    return found or [], best


# -- on tables -----------------------------------------------------------------------------------
PICKS = "query_id string, rank int, answer_id string, level int, keyword string"


def capped(pools: DataFrame, cap: int | None = CAP) -> DataFrame:
    """The `cap` smallest trees of each query, level and keyword."""
    if cap is None:
        return pools
    order = Window.partitionBy("query_id", "level", "keyword").orderBy("size", "answer_id")
    return pools.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= cap).drop("_n")


def trees_of(pools: DataFrame, of: str = "tids") -> DataFrame:
    """One row per query and tree: its lowest level, the keywords it was computed for there, size
    and content."""
    seen = F.collect_set(F.struct("level", "keyword"))
    rows = pools.groupBy("query_id", "answer_id").agg(F.min("level").alias("level"), seen.alias("_seen"), F.min("size").alias("size"), F.first(of).alias("content"))
    here = F.filter("_seen", lambda x: (x["level"] == F.col("level")) & x["keyword"].isNotNull())
    return rows.select("query_id", "answer_id", "level", F.array_sort(F.transform(here, lambda x: x["keyword"])).alias("keywords"), "size", "content")


def top_k(pools: DataFrame, level_quotas: list[int], cap: int | None = CAP, distance: str = "jaccard", of: str = "tids", **how) -> DataFrame:
    """Picks for many queries at once. pools: query_id, level, keyword, answer_id, size, tids (or
    the column `of`). Queries with at most `cap` trees a level and keyword are chosen from in one
    task each; the others (cap=None: all) by rounds over their whole pool. Both give the same picks."""
    from prefsearch.sources.tables import materialize

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        flat = ((level, w, a, n, c) for level, words, a, n, c in zip(rows["level"], rows["keywords"], rows["answer_id"], rows["size"], rows["content"], strict=True) for w in (list(words) or [None]))
        picked = greedy_dispersal(Pool(flat, LOCAL[distance]), level_quotas, **how)
        return pd.DataFrame({"query_id": rows["query_id"].iloc[0], "rank": range(1, len(picked) + 1), "answer_id": [p[0] for p in picked], "level": [p[1] for p in picked], "keyword": [p[2] for p in picked]})

    trees = trees_of(pools, of)
    if not how.get("diversity", True):
        # by size and id alone: of trees with the same level and keywords, only the first k can be picked
        order = Window.partitionBy("query_id", "level", "keywords").orderBy("size", "answer_id")
        first = trees.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= sum(level_quotas)).drop("_n")
        return first.groupBy("query_id").applyInPandas(one, PICKS)
    trees = materialize(trees, "pools")
    pool_sizes = trees.select("query_id", "level", F.explode_outer("keywords").alias("keyword")).groupBy("query_id", "level", "keyword").count()
    large = [r.query_id for r in pool_sizes.where(F.col("count") > (0 if cap is None else cap)).select("query_id").distinct().collect()]
    out = trees.where(~F.col("query_id").isin(large)).groupBy("query_id").applyInPandas(one, PICKS) if cap is not None else None
    how.pop("incremental", None)
    heads = heads_of(trees.where(F.col("query_id").isin(large))) if large and distance == "jaccard" else {}
    rows = [(q, n, *pick) for q in sorted(large) for n, pick in enumerate(dispersal_by_rounds(trees.where(F.col("query_id") == q), level_quotas, distance, heads=heads.get(q), **how), 1)]
    chosen = trees.sparkSession.createDataFrame(rows, PICKS)
    return chosen if out is None else out.unionByName(chosen) if large else out


def diverse_k(pool: DataFrame, k: int, cap: int | None = CAP, distance: str = "jaccard", of: str = "tids") -> DataFrame:
    """k diverse trees of a single pool, without levels or keywords."""
    rows = pool.withColumn("level", F.lit(1)).withColumn("keyword", F.lit(None).cast("string"))
    return top_k(rows, [k, 0], cap, distance, of, coverage=False)


# -- greedy dispersal on a pool of any size -------------------------------------------------------
def cosine(a, b) -> float:
    a, b = np.asarray(a, dtype=float), np.asarray(b, dtype=float)
    return 1.0 - float(a @ b) / math.sqrt(float(a @ a) * float(b @ b))


LOCAL = {"jaccard": jaccard, "cosine": cosine}
#: Vectors of a block when all pairs are compared; tuples of a tree whose subsets are counted.
BLOCK, SUBSETS = 2048, 10


#: Trees of each query, level and set of keywords that are looked at before a round over all trees.
HEAD = 500


def heads_of(trees: DataFrame, n: int = HEAD) -> dict[str, list]:
    """query_id -> the first n trees (by size and id) of each level and set of keywords."""
    order = Window.partitionBy("query_id", "level", "keywords").orderBy("size", "answer_id")
    first = trees.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= n).drop("_n")
    out: dict[str, list] = {}
    for r in first.collect():
        out.setdefault(r.query_id, []).append(r)
    return out


class _Heads:
    """The first trees of each level and set of keywords of one query. They tell the next pick where
    they hold all trees in question, or where one of them is at distance 1 of all taken: nothing is
    farther, and trees that are not here come after those of their kind that are."""

    def __init__(self, rows: list, n: int):
        self.kinds: dict[tuple[int, frozenset], list] = {}
        for r in sorted(rows, key=lambda r: (r["size"], r.answer_id)):
            self.kinds.setdefault((r.level, frozenset(r.keywords)), []).append((r, frozenset(r.content)))
        self.n = n
        self.taken: dict[str, frozenset] = {}

    def best(self, level: int, open_: set[str] | None, diversity: bool):
        """Whether these trees tell, and the next one (None: none is left)."""
        order = lambda r: (r["size"], r.answer_id)
        found, open_kinds = None, []
        for (at, words), rows in self.kinds.items():
            if at != level or (open_ is not None and not words & open_):
                continue
            far = lambda c: round(min((jaccard(c, x) for x in self.taken.values()), default=1.0), 12) if diversity else 1.0
            mine = min(((-far(c), order(r), r) for r, c in rows if r.answer_id not in self.taken), default=None, key=lambda x: x[:2])
            if len(rows) >= self.n and (mine is None or mine[0] > -1.0):
                open_kinds.append(order(rows[-1][0]))
            if mine is not None and (found is None or mine[:2] < found[:2]):
                found = mine
        if open_kinds and (found is None or found[0] > -1.0 or any(found[1] > last for last in open_kinds)):
            return False, None
        return True, found and found[2]


class _Rounds:
    """Where `_spend` picks from: a table of trees. A pick that its heads do not tell is one filter,
    one distance and a top-1."""

    def __init__(self, trees: DataFrame, distance: str, diversity: bool, heads: list | None = None):
        self.heads = None if heads is None else _Heads(heads, HEAD)
        self.waiting: list[str] = []
        self.now, self.name, self.distance, self.diversity = trees.withColumn("near", F.lit(1.0)), distance, goodness.distance(distance), diversity
        self.n_taken, self.content = 0, {}
        found = trees.select("level", F.explode("keywords").alias("w")).distinct().collect()  # names of choices
        self.by_level: dict[int, set[str]] = {}
        for r in found:
            self.by_level.setdefault(r.level, set()).add(r.w)

    def words(self, level: int) -> set[str]:
        return self.by_level.get(level, set())

    def _ready(self, level: int, open_: set[str] | None) -> DataFrame:
        some = self.now.where(F.col("level") == level)
        if open_ is None:
            return some
        return some.where(F.arrays_overlap("keywords", F.array(*(F.lit(w) for w in sorted(open_)))) if open_ else F.lit(False))

    def best(self, level: int, open_: set[str] | None) -> tuple[str, set[str]] | None:
        if open_ is not None and not open_:
            return None
        told, row = self.heads.best(level, open_, self.diversity) if self.heads else (False, None)
        if told:
            return self._found(row) if row else None
        self._taken()
        far = [F.desc(F.round("near", 12))] if self.diversity else []
        found = self._ready(level, open_).orderBy(*far, "size", "answer_id").limit(1).collect()
        return self._found(found[0]) if found else None

    def _found(self, row) -> tuple[str, set[str]]:
        self.content[row.answer_id] = row.content
        return row.answer_id, set(row.keywords)

    def pair(self, level: int, open_: set[str] | None) -> list[tuple[str, set[str]]]:
        if self.heads:
            told, a = self.heads.best(level, open_, True)
            if told and a:
                self.heads.taken[a.answer_id] = frozenset(a.content)
                told, b = self.heads.best(level, open_, True)
                del self.heads.taken[a.answer_id]
                if told and b and not set(a.content) & set(b.content):
                    return [self._found(a), self._found(b)]
        self._taken()
        some = self._ready(level, open_).select("answer_id", "size", "keywords", "content")
        return [self._found(r) for r in farthest_pair(some, self.name)]

    def take(self, a: str) -> None:
        self.waiting.append(a)
        if self.heads:
            self.heads.taken[a] = frozenset(self.content[a])

    def _taken(self) -> None:
        """Brings the table up to date with what was taken since the last round."""
        from prefsearch.sources.tables import materialize

        for a in self.waiting:
            self.now = self.now.where(F.col("answer_id") != a)
            if self.diversity:
                near = self.distance(F.col("content"), F.array(*(F.lit(x) for x in self.content.pop(a))))
                self.now = self.now.withColumn("near", F.least("near", near) if self.n_taken else near)
            self.n_taken += 1
            if self.n_taken % 8 == 0:
                self.now = materialize(self.now, "pool")
        self.waiting = []


def dispersal_by_rounds(trees: DataFrame, level_quotas: list[int], distance: str = "jaccard", diversity: bool = True, coverage: bool = True, heads: list | None = None) -> list[tuple[str, int, str | None]]:
    """greedy_dispersal over all trees of one query (rows of trees_of, read once a pick: keep them in
    a table). A pick changes only distances of trees to it, so every round is a filter and a top-1.
    heads: the query's rows of heads_of(), which spare most rounds."""
    return _spend(_Rounds(trees, distance, diversity, heads), level_quotas, diversity, coverage)


def farthest_pair(trees: DataFrame, distance: str = "jaccard") -> list:
    """The two rows of largest distance, the first such pair by size and id; none if fewer than two.
    trees: answer_id, size, content, and what else is to come along."""
    first = trees.orderBy("size", "answer_id").limit(1).collect()
    if not first:
        return []
    a = first[0]
    if distance == "jaccard":
        apart = lambda x: goodness.distance(distance)(F.col("content"), F.array(*(F.lit(t) for t in x.content)))
        b = _first_at(trees, a, apart(a), 1.0)
        if b:
            return [a, *b]  # nothing is farther than 1, no pair comes before
        reach = _largest_jaccard(trees) if trees.agg(F.max(F.size("content"))).first()[0] <= SUBSETS else None
        if reach is not None:
            found = reach.orderBy(F.desc(F.round("_far", 12)), "size", "answer_id").limit(1).collect()
            if not found or found[0]["_far"] is None:
                return []
            a = trees.where(F.col("answer_id") == found[0].answer_id).limit(1).collect()[0]
            return [a, *_first_at(trees, a, apart(a), found[0]["_far"])]
    best = _block_pairs(trees, distance).orderBy(F.desc(F.round("d", 12)), "size_a", "a", "size_b", "b").limit(1).collect()
    if not best:
        return []
    both = {r.answer_id: r for r in trees.where(F.col("answer_id").isin(best[0].a, best[0].b)).collect()}
    return [both[best[0].a], both[best[0].b]]


def _first_at(trees: DataFrame, a, far, at_least: float) -> list:
    return trees.where((F.col("answer_id") != a.answer_id) & (far >= at_least - 1e-12)).orderBy("size", "answer_id").limit(1).collect()


def shared_tuples(trees: DataFrame) -> tuple[DataFrame, list[tuple[int, int]]]:
    """answer_id, size, n, and s{z}_{o}: how many other trees of z tuples share exactly o with a tree
    of n; and the (z, o) there are. No pairs are formed: the counts follow by inclusion and exclusion
    from how many trees hold each subset of a tree's tuples."""
    totals = dict(trees.groupBy(F.size("content").alias("n")).count().collect())
    sizes, top = sorted(totals), max(totals, default=0)
    bits = F.sequence(F.lit(1), F.call_function("shiftleft", F.lit(1), F.size("content")) - 1)
    subset = F.transform(bits, lambda m: F.filter("_c", lambda t, i: F.call_function("getbit", m, i) == 1))
    held = trees.select("answer_id", "size", F.array_sort("content").alias("_c"), F.size("content").alias("n"), "content").select("answer_id", "size", "n", F.explode(subset).alias("sub"))
    counts = held.groupBy("sub").agg(*(F.sum((F.col("n") == z).cast("long")).alias(f"c{z}") for z in sizes))
    j = F.size("sub")
    kinds = [(z, o) for z in sizes for o in range(z + 1)]
    share = []
    for z, o in kinds:
        factor = F.lit(0)
        for k in range(max(o, 1), top + 1):
            factor = F.when(j == k, (-1) ** (k - o) * math.comb(k, o)).otherwise(factor)
        share.append(F.sum(factor * F.col(f"c{z}")).alias(f"_{z}_{o}"))
    per = held.join(counts, "sub").groupBy("answer_id", "size", "n").agg(*share) if sizes else held.select("answer_id", "size", "n")
    itself = lambda z, o: ((F.col("n") == z) & (F.col("n") == o)).cast("long")
    return per.select("answer_id", "size", "n", *((F.col(f"_{z}_{o}") + (totals[z] if o == 0 else 0) - itself(z, o)).alias(f"s{z}_{o}") for z, o in kinds)), kinds


def _apart(z: int, o: int):
    return 1.0 - F.lit(float(o)) / (F.col("n") + z - o)


def _largest_jaccard(trees: DataFrame) -> DataFrame:
    """answer_id, size, _far: each tree's largest distance to another one."""
    per, kinds = shared_tuples(trees)
    return per.select("answer_id", "size", F.array_max(F.array(*(F.when(F.col(f"s{z}_{o}") > 0, _apart(z, o)) for z, o in kinds))).alias("_far"))


def whole_diversity(trees: DataFrame) -> DataFrame:
    """One row: the mean distance over all pairs of any number of trees (null if fewer than two).
    trees: answer_id, size, tids."""
    per, kinds = shared_tuples(trees.select("answer_id", "size", F.col("tids").alias("content")))
    zero = F.lit(0.0)
    total = F.sum(sum((F.when(F.col(f"s{z}_{o}") > 0, F.col(f"s{z}_{o}") * _apart(z, o)).otherwise(zero) for z, o in kinds), zero))
    n = F.count(F.lit(1)).cast("double")
    return per.agg(F.when(n > 1, total / F.nullif(n * (n - 1), F.lit(0.0))).alias("diversity"))


def _block_pairs(trees: DataFrame, distance: str) -> DataFrame:
    """a, b, d and sizes: the farthest pair of each two blocks of rows. All pairs are compared, in
    blocks that a task can hold; only one row a pair of blocks comes out."""
    n = trees.count()
    blocks = max(1, -(-n // BLOCK))
    dealt = trees.select(F.pmod(F.xxhash64("answer_id"), F.lit(blocks)).cast("int").alias("x"), F.struct("size", "answer_id", "content").alias("row"))
    pairs = trees.sparkSession.range(blocks).select(F.col("id").cast("int").alias("x")).select("x", F.explode(F.sequence(F.col("x"), F.lit(blocks - 1))).alias("y"))
    both = pairs.select("x", "y", F.explode(F.array_distinct(F.array("x", "y"))).alias("at")).join(dealt.withColumnRenamed("x", "at"), "at").select("x", "y", "at", "row.*")

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        x, y = int(rows["x"].iloc[0]), int(rows["y"].iloc[0])
        rows = rows.sort_values(["size", "answer_id"], ignore_index=True)
        left, right = rows[rows["at"] == x], rows[rows["at"] == y]
        if distance == "cosine":
            a, b = (np.vstack([np.asarray(v, dtype=float) for v in part["content"]]) if len(part) else np.zeros((0, 1)) for part in (left, right))
            far = 1.0 - (a / np.linalg.norm(a, axis=1, keepdims=True)) @ (b / np.linalg.norm(b, axis=1, keepdims=True)).T if len(a) and len(b) else np.zeros((len(a), len(b)))
        else:
            contents = [[frozenset(c) for c in part["content"]] if distance == "jaccard" else list(part["content"]) for part in (left, right)]
            far = np.array([[LOCAL[distance](p, q) for q in contents[1]] for p in contents[0]]).reshape(len(left), len(right))
        far = np.round(far, 12)
        if x == y:
            far[np.tril_indices(len(left))] = -np.inf
        if not far.size or far.max() == -np.inf:
            return pd.DataFrame({"a": [], "size_a": [], "b": [], "size_b": [], "d": []}, dtype=object)
        # of equal distances the pair that comes first, its smaller tree first
        found = [sorted(((int(left["size"].iloc[i]), left["answer_id"].iloc[i]), (int(right["size"].iloc[k]), right["answer_id"].iloc[k]))) for i, k in np.argwhere(far == far.max())]
        (size_a, a_id), (size_b, b_id) = min(found)
        return pd.DataFrame({"a": [a_id], "size_a": [size_a], "b": [b_id], "size_b": [size_b], "d": [float(far.max())]})

    return both.groupBy("x", "y").applyInPandas(one, "a string, size_a long, b string, size_b long, d double")


def greedy_distributed(pool: DataFrame, k: int, distance: str = "jaccard", of: str = "tids") -> DataFrame:
    """k diverse rows of a single pool of any size, one round per pick after the farthest pair. pool:
    answer_id, size, tids (or the column `of`)."""
    from prefsearch.sources.tables import materialize

    rows = pool.select(F.lit("q").alias("query_id"), F.lit(1).alias("level"), F.lit(None).cast("string").alias("keyword"), "answer_id", "size", of)
    picked = dispersal_by_rounds(materialize(trees_of(rows, of), "pool"), [k, 0], distance, coverage=False)
    return pool.sparkSession.createDataFrame([(n, a) for n, (a, _, _) in enumerate(picked, 1)], "rank int, answer_id string")
