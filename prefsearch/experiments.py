"""The experiments as tables: growth, dispersal, spread of quotas, coverage, pruning, judges."""

from __future__ import annotations

import itertools
import random
import time
from statistics import mean

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch import workloads
from prefsearch.catalog import trade
from prefsearch.operators import dominance, goodness, topk
from prefsearch.operators.groups import Keywords, group_counts
from prefsearch.operators.preferences import Profile, levels
from prefsearch.plans.networks import GrowthStats, grow, grow_independent, grow_inherited
from prefsearch.plans.search import ALL, Personal, measures
from prefsearch.sources.tables import materialize


def relation_sizes(spark: SparkSession, sf_dir: str) -> dict[str, int]:
    counts = group_counts(spark, sf_dir, trade(), Keywords([]))
    return {r: n for (r, _), n in counts.items()}


def growth_run(rows: dict[str, int], x: float, size: int, n_query: int, n_choices: int, seed: int, mode: str) -> list[tuple]:
    """One drawing of planted keywords: (method, ms, joins, raw joins) of both ways of growth."""
    catalog = trade()
    groups = workloads.planted_groups(catalog, rows, n_query + n_choices, x, seed)
    q = (1 << n_query) - 1
    choices = [1 << (n_query + k) for k in range(n_choices)]
    out = []
    for method, growth in (("independent", grow_independent), ("inherited", grow_inherited)):
        stats = GrowthStats()
        began = time.perf_counter()
        growth(catalog.graph, groups, q, choices, size, stats, mode)
        out.append((method, 1000 * (time.perf_counter() - began), stats.joins, stats.joins_raw))
    return out


def growth_table(spark: SparkSession, sf_dir: str, xs=(10, 8, 6), sizes=(3, 4, 5), n_query: int = 3, n_choices: int = 10, seeds: int = 20, mode: str = "paper") -> DataFrame:
    """x, s, method, ms, joins, joins_raw: means over drawings; empty: share of drawings in which
    nothing is joined."""
    rows = relation_sizes(spark, sf_dir)
    out = []
    for x, s in itertools.product(xs, sizes):
        runs = [growth_run(rows, x, s, n_query, n_choices, seed, mode) for seed in range(seeds)]
        for k, method in enumerate(("independent", "inherited")):
            out.append((float(x), s, method, *(float(mean(r[k][j] for r in runs)) for j in (1, 2, 3)), float(mean(r[k][3] == 0 for r in runs))))
    return spark.createDataFrame(out, "x double, s int, method string, ms double, joins double, joins_raw double, empty double")


def growth_sweep(spark: SparkSession, sf_dir: str, cells: list[tuple[int, int]], sizes=(3, 4, 5), x: float = 10, seeds: int = 20) -> DataFrame:
    """q, w, s, method, ms, joins, joins_raw: growth_table for pairs of numbers of query keywords and
    choices."""
    out = None
    for q, w in cells:
        part = growth_table(spark, sf_dir, (x,), sizes, q, w, seeds).select(F.lit(q).alias("q"), F.lit(w).alias("w"), "s", "method", "ms", "joins", "joins_raw", "empty")
        out = part if out is None else out.unionByName(part)
    return out


#: Picked keywords of the given tables: queries of few and of many answers, and their choices.
PICKED = (
    (("building",), ("nation_3", "nation_7", "asia", "high", "1996", "urgent")),
    (("medium", "building"), ("nation_3", "asia", "urgent", "1996", "brand#4", "red")),
    (("red", "asia", "urgent"), ("building", "nation_7", "1996", "promo", "high", "large")),
)


def growth_on_picked(spark: SparkSession, sf_dir: str, sizes=(3, 4, 5)) -> DataFrame:
    """query, s, method, ms, joins, joins_raw: growth on the groups that picked keywords really have."""
    out = []
    for query, words in PICKED:
        me = Personal(spark, sf_dir, trade(), frozenset(query), Profile.from_list([(query, w, words[-1]) for w in words[:-1]]), max(sizes))
        for s, (method, growth) in itertools.product(sizes, (("independent", grow_independent), ("inherited", grow_inherited))):
            stats = GrowthStats()
            began = time.perf_counter()
            growth(me.catalog.graph, me.search.groups, me.q, list(me.choices.values()), s, stats, "paper")
            out.append((" ".join(query), s, method, 1000 * (time.perf_counter() - began), stats.joins, stats.joins_raw))
    return spark.createDataFrame(out, "query string, s int, method string, ms double, joins long, joins_raw long")


#: Pairs of m and k of the published table.
TABLE2 = ((10, 4), (10, 8), (20, 4), (20, 8), (20, 12), (20, 16), (30, 4), (30, 8), (30, 12), (30, 16), (30, 20))


def _pool(spark: SparkSession, sf_dir: str, m: int) -> topk.Pool:
    """m explained trees of the running example, drawn by hash among those that share nations or
    regions with others."""
    me = Personal(spark, sf_dir, trade(), frozenset(["building"]), workloads.profile("running"), 3)
    near = me.explained().where(F.col("keyword").isin("asia", "nation_3", "nation_7")).dropDuplicates(["answer_id"])
    rows = near.orderBy(F.xxhash64("answer_id"), "answer_id").limit(m).select("answer_id", "size", "tids").collect()
    return topk.Pool((1, None, r.answer_id, r["size"], r.tids) for r in rows)


def dispersal_table(spark: SparkSession, sf_dir: str, grid=TABLE2, most: int = 200_000) -> DataFrame:
    """m, k, greedy and exact diversity and ms; exact only where few sets are to be tried."""
    whole = _pool(spark, sf_dir, max(m for m, _ in grid))
    out = []
    for m, k in grid:
        ids = list(whole.level)[:m]
        pool = topk.Pool((1, None, a, whole.size[a], whole.content[a]) for a in ids)
        began = time.perf_counter()
        picked = [a for a, _, _ in topk.greedy_dispersal(pool, [k, 0], coverage=False)]
        greedy_ms = 1000 * (time.perf_counter() - began)
        began = time.perf_counter()
        try:
            best = topk.exact(pool, min(k, len(ids)), most=most)[1]
        except ValueError:
            best = None
        out.append((m, k, topk.mean_distance(pool, picked), best, greedy_ms, 1000 * (time.perf_counter() - began)))
    return spark.createDataFrame(out, "m int, k int, greedy double, exact double, greedy_ms double, exact_ms double")


def spread_table(spark: SparkSession, sf_dir: str, size: int = 3, k: int = 10) -> DataFrame:
    """L, dominance, relevance, coverage, diversity of the top k as quotas spread over more levels."""
    me = Personal(spark, sf_dir, trade(), frozenset(["building"]), workloads.profile("five_levels"), size)
    last = max(me.level.values())
    pools = materialize(me.pools(picks=k), "pools")
    trees = materialize(topk.trees_of(pools), "pool")
    heads = topk.heads_of(trees).get("q", [])
    chosen = {spread: topk.dispersal_by_rounds(trees, topk.quotas(k, spread, last), heads=heads) for spread in range(1, last + 2)}
    picked = sorted({a for some in chosen.values() for a, _, _ in some})
    shown = pools.where(F.col("answer_id").isin(picked)).dropDuplicates(["answer_id"])  # at most k a spread
    own = {r.answer_id: r for r in shown.select("answer_id", "size", "tids", dominance.own_level("masks", me.choices, me.level).alias("own"), dominance.held_choices("masks", me.choices).alias("held")).collect()}
    pool = topk.Pool((1, None, a, r["size"], r.tids) for a, r in own.items())
    out = []
    for spread, some in chosen.items():
        ids = [a for a, _, _ in some]
        words = {w for a in ids for w in own[a].held}  # choices contained in the set, whatever a pick was charged to
        out.append((spread, mean((last + 1 - (own[a].own or last + 1)) / last for a in ids), mean((size + 1 - pool.size[a]) / size for a in ids), len(words) / len(me.choices), topk.mean_distance(pool, ids)))
    return spark.createDataFrame(out, "spread int, dominance double, relevance double, coverage double, diversity double")


def coverage_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Coverage with and without the even split over keywords, for choices of similar and of skewed
    popularity."""
    similar = [("building", f"nation_{a}", f"nation_{b}") for a, b in ((3, 9), (7, 9), (11, 9), (15, 9))]
    skewed = [("building", a, "asia") for a in ("nation_3", "nation_7", "urgent", "1996")]
    out = None
    for name, pairs in (("similar", similar), ("skewed", skewed)):
        me = Personal(spark, sf_dir, trade(), frozenset(["building"]), Profile.from_list(pairs), 3)
        for heuristic in (True, False):
            criteria = ALL if heuristic else ALL - {"coverage"}
            row = measures(me, me.show(me.top_k(10, 5, criteria))).select(F.lit(name).alias("profile"), F.lit(heuristic).alias("heuristic"), "coverage", "diversity", "dominance", "relevance")
            out = row if out is None else out.unionByName(row)
    return out


def diversity_table(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """Set diversity within the first level, with and without dispersal."""
    me = Personal(spark, sf_dir, trade(), frozenset(["building"]), workloads.profile("running"), 3)
    out = None
    for heuristic in (True, False):
        picks = me.top_k(k, 1, ALL if heuristic else ALL - {"diversity"})
        row = goodness.set_diversity(me.show(picks)).select(F.lit(heuristic).alias("heuristic"), "diversity")
        out = row if out is None else out.unionByName(row)
    return out


PRUNING = {
    "small": ["nation_3", "nation_7", "supplier#000000003", "nation_11", "nation_15", "supplier#000000005", "nation_1", "nation_2", "supplier#000000007", "nation_4", "nation_5", "supplier#000000009"],
    "large": ["urgent", "1996", "standard", "high", "1997", "low", "1995", "1994", "promo", "economy", "1993", "1992"],
}


def pruning_table(spark: SparkSession, sf_dir: str, sizes=(2, 3, 4), widths=(3, 6, 8, 10, 12)) -> DataFrame:
    """Trees of the query and explained trees for profiles of small and large selectivity with w
    choices, the signed share pruned, and what growth takes beyond the query's own. A profile's trees
    are evaluated once, for its largest w and s; those of fewer choices and tuples are among them."""
    q = frozenset(["medium", "building"])
    out = []
    plain: dict[int, int] = {}
    for name, words in PRUNING.items():
        words = words[: max(widths)]
        me = Personal(spark, sf_dir, trade(), q, Profile.from_list([(tuple(q), w, words[2]) for w in words if w != words[2]]), max(sizes))
        place = F.create_map(*(x for n, w in enumerate(words, 1) for x in (F.lit(w), F.lit(n))))
        needs = {w: me.q | me.choices[w] for w in words}
        trees = me.search.tallied(needs, max(sizes), distinct=True).withColumn("w", F.array_min(F.transform("keywords", lambda k: place[k])))
        counts = trees.groupBy("size", "w").agg(F.sum("n").alias("count")).collect()  # a row for each size and choice
        plain = plain or {r["size"]: r["count"] for r in me.search.tallied({None: me.q}, max(sizes)).groupBy("size").agg(F.sum("n").alias("count")).collect()}
        for s, w in itertools.product(sizes, widths):
            choices = [me.choices[c] for c in words[:w]]
            keep = me.q | sum(choices)
            groups = {r: frozenset(m & keep for m in masks) for r, masks in me.search.groups.items()}
            began = time.perf_counter()
            grow(me.catalog.graph, groups, me.q, s)
            middle = time.perf_counter()
            grow_inherited(me.catalog.graph, groups, me.q, choices, s)
            own, both = middle - began, time.perf_counter() - middle
            all_, mine = sum(n for z, n in plain.items() if z <= s), sum(r["count"] for r in counts if r["size"] <= s and r.w <= w)
            out.append((name, w, s, goodness.profile_selectivity(me.search.counts, choices), all_, mine, 1 - mine / all_ if all_ else None, both / own - 1 if own else None))
    return spark.createDataFrame(out, "profile string, w int, s int, selectivity double, plain long, explained long, pruned double, overhead double")


#: Chance that a simulated judge likes an answer whose best choice has this place in their order;
#: the last for answers with none of their choices.
LIKES = (0.97, 0.95, 0.85, 0.6, 0.35, 0.2, 0.05)
SETTINGS = ("none", "context_free", "relaxed", "contextual_two", "contextual_all")


def judges_table(spark: SparkSession, sf_dir: str, users: int = 10, k: int = 10, seed: int = 5) -> DataFrame:
    """Simulated users in place of a study. Each has an order of six choices for the context building
    and urgent, an own stored profile, and likes an answer with a chance that falls with the place of
    its best choice. The five settings choose by the system's own top k: no preferences; a part of
    the order without any context; the order's first four stored for a smaller context and found by
    relaxing the query's; the whole order by dominance and relevance; and by all four criteria."""
    words = ["nation_3", "nation_7", "1996", "1997", "red", "high", "asia", "europe"]
    query = ("building", "urgent")
    rnd = random.Random(seed)
    chains = lambda context, order: [(context, a, b) for a, b in itertools.pairwise(order)]
    orders, places = {}, []
    for user in range(users):
        order = rnd.sample(words, 6)
        orders[user] = order
        known = {
            "context_free": chains((), rnd.sample(order, 3)),
            "relaxed": chains(("building",), order[:4]),
            "contextual_two": chains(query, order),
            "contextual_all": chains(query, order),
        }
        for setting, rows in known.items():
            pairs = Profile.from_list(rows).resolve(frozenset(query), setting in ("relaxed", "context_free"))
            places += [(f"{user}:{setting}", next(iter(c)), n) for c, n in levels(pairs).items()]
    # one evaluation for all users: every choice's trees, and the query's own answers
    base = Personal(spark, sf_dir, trade(), frozenset(query), Profile.from_list(chains(query, words)), 4)
    trees = materialize(base.explained(picks=k).withColumn("held", dominance.held_choices("masks", base.choices)).select("keyword", "size", "answer_id", "tids", "held"), "judged")
    plain = materialize(base.answers(k).withColumn("held", dominance.held_choices("masks", base.choices)).select("size", "answer_id", "tids", "held"), "plain")
    placed = spark.createDataFrame(places, "query_id string, keyword string, level int")
    columns = ["query_id", "level", "keyword", "answer_id", "size", "tids"]
    pools = materialize(trees.join(F.broadcast(placed), "keyword").select(columns), "pools")  # at most users * settings * words rows
    none = plain.select(F.lit("all:none").alias("query_id"), F.lit(1).alias("level"), F.lit(None).cast("string").alias("keyword"), "answer_id", "size", "tids")
    shares = topk.quotas(k, 4, len(words))
    of = lambda *names: pools.where(F.substring_index("query_id", ":", -1).isin(*names))
    picks = [
        topk.top_k(none, [k], diversity=False, coverage=False),
        topk.top_k(of("context_free", "relaxed", "contextual_two"), shares, diversity=False, coverage=False),
        topk.top_k(of("contextual_all"), shares),
    ]
    known = trees.select("answer_id", "size", "tids", "held").unionByName(plain).dropDuplicates(["answer_id"])
    shown: dict[str, list] = {}
    for part in picks:  # k rows a user and setting
        for r in part.select("query_id", "answer_id").join(known, "answer_id").collect():
            shown.setdefault(r.query_id, []).append(r)
    out = []
    for user, order in orders.items():
        for setting in SETTINGS:
            rows = shown.get("all:none" if setting == "none" else f"{user}:{setting}", [])
            liked = []
            for r in rows:
                best = min((order.index(w) for w in r.held if w in order), default=len(LIKES) - 1)
                liked.append(random.Random(f"{user}:{r.answer_id}").random() < LIKES[best])
            pool = topk.Pool((1, None, r.answer_id, r["size"], r.tids) for r in rows)
            covered = {w for r in rows for w in r.held if w in order}
            precision = sum(liked) / k
            out.append((user, setting, precision, goodness.satisfaction(precision, len(covered) / len(order), topk.mean_distance(pool, [r.answer_id for r in rows]) if len(rows) > 1 else 0.0)))
    df = spark.createDataFrame(out, "user int, setting string, precision double, satisfaction double")
    return df.groupBy("setting").agg(F.round(F.avg("precision"), 6).alias("precision"), F.round(F.avg("satisfaction"), 6).alias("satisfaction"))
