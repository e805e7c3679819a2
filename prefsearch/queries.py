"""Queries of the driver contract: one per method, measure, workload or operator, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch import experiments, oracles, workloads
from prefsearch.catalog import check_foreign_keys, texts, trade
from prefsearch.functions.masks import cosine_distance, tree_distance
from prefsearch.functions.text import token_list
from prefsearch.operators import dominance, goodness, preferences, profilegen, relational, topk
from prefsearch.operators.groups import Keywords, build_postings, group_counts, match_groups, with_mask
from prefsearch.plans.search import Personal, measures
from prefsearch.sources.tables import materialize, table
from prefsearch.streaming import profiles as streams

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def personal(spark, sf_dir, words, name: str, size: int, strategy: str = "fused") -> Personal:
    return Personal(spark, sf_dir, trade(), frozenset(words), workloads.profile(name), size, strategy)


def shown(df: DataFrame) -> DataFrame:
    return df.select(F.coalesce("keyword", F.lit("")).alias("keyword"), F.col("size").cast("long").alias("size"), "answer_id")


# -- groups and postings -------------------------------------------------------------------------
RUN_WORDS = ["building", "1996", "asia", "high", "nation_3", "nation_7", "urgent"]
RUN_LEVELS = {"nation_3": 1, "nation_7": 1, "1996": 1, "asia": 2, "high": 2, "urgent": 2}
RUN_TREES = ["cn", "cnr", "oc"]
ALL_RELATIONS = ("region", "nation", "supplier", "customer", "orders", "lineitem", "part")


@query(f"WITH {oracles.masked(RUN_WORDS, ['customer'])} SELECT tid, mask FROM k_customer WHERE mask <> 0")
def keyword_masks(spark, sf_dir):
    return with_mask(spark, sf_dir, trade(), "customer", Keywords(RUN_WORDS)).select("tid", "mask").where("mask <> 0")


@query(f"WITH {oracles.masked(RUN_WORDS, ALL_RELATIONS)} " + " UNION ALL ".join(f"SELECT '{r}' AS rel, mask, count(*) AS n_rows FROM k_{r} GROUP BY mask" for r in ALL_RELATIONS))
def match_groups_running(spark, sf_dir):
    return match_groups(spark, sf_dir, trade(), Keywords(RUN_WORDS))


POSTED = ("region", "nation", "supplier", "customer", "part")


@query("SELECT rel, keyword, count(*) AS df, sum(tf) AS tf FROM (" + " UNION ALL ".join(f"SELECT '{r}' AS rel, w AS keyword, id, count(*) AS tf FROM (SELECT {oracles.TEXTS[r][0]} AS id, unnest({oracles.SPLIT.format(oracles.TEXTS[r][1])}) AS w FROM {r}) WHERE w <> '' GROUP BY w, id" for r in POSTED) + ") GROUP BY rel, keyword")
def postings_df_counts(spark, sf_dir):
    return build_postings(spark, sf_dir, trade(), list(POSTED)).groupBy("rel", "keyword").agg(F.count(F.lit(1)).alias("df"), F.sum("tf").alias("tf"))


_FKS = [("lineitem", "l_orderkey", "orders", "o_orderkey"), ("lineitem", "l_partkey", "part", "p_partkey"), ("lineitem", "l_suppkey", "supplier", "s_suppkey"), ("orders", "o_custkey", "customer", "c_custkey"), ("customer", "c_nationkey", "nation", "n_nationkey"), ("supplier", "s_nationkey", "nation", "n_nationkey"), ("nation", "n_regionkey", "region", "r_regionkey")]


@query(" UNION ALL ".join(f"SELECT '{c}.{k}>{p}' AS foreign_key, count({k}) AS n_rows, count({k}) FILTER ({k} NOT IN (SELECT {pk} FROM {p})) AS orphans FROM {c}" for c, k, p, pk in _FKS))
def fk_orphans(spark, sf_dir):
    return check_foreign_keys(spark, sf_dir, trade())


# -- plain and explained answers -----------------------------------------------------------------
def _answers_sql(words, q, trees_) -> str:
    return oracles.workload(words, q, [], trees_, with_query=True) + " SELECT keyword, size, answer_id FROM t"


@query(_answers_sql(["building"], ["building"], ["customer"]))
def answers_single(spark, sf_dir):
    return shown(personal(spark, sf_dir, ["building"], "running", 3).answers())


@query(_answers_sql(["anvil", "brand#4"], ["anvil", "brand#4"], ["part", "plsn", "plo", "pls"]))
def answers_two_keywords(spark, sf_dir):
    return shown(personal(spark, sf_dir, ["anvil", "brand#4"], "inside", 4).answers())


@query(_answers_sql(["medium"], ["medium"], ["orders", "part"]))
def answers_ambiguous(spark, sf_dir):
    return shown(personal(spark, sf_dir, ["medium"], "ambiguous", 3).answers())


@query(oracles.workload(["medium", "urgent"], ["medium"], [["urgent"]], ["oco", "plo"]) + " SELECT keyword, size, answer_id FROM t")
def answers_self_relation(spark, sf_dir):
    me = personal(spark, sf_dir, ["medium"], "ambiguous", 3)
    return shown(me.explained().where("keyword = 'urgent'"))


@query(oracles.workload(["promo", "nation_3", "red", "blue"], ["promo", "nation_3"], [["red"], ["blue"]], ["plsn"], with_query=True) + " SELECT keyword, size, answer_id FROM t")
def answers_long_path(spark, sf_dir):
    me = personal(spark, sf_dir, ["promo", "nation_3"], "long_path", 4)
    return shown(me.answers().unionByName(me.explained().drop("shrunken", "emit_level", "own_level", "choices")))


_RUN = oracles.workload(RUN_WORDS, ["building"], [[w] for w in RUN_LEVELS], RUN_TREES, project=True)
_RUN_ALL = oracles.workload(RUN_WORDS, ["building"], [[w] for w in RUN_LEVELS], ["customer", *RUN_TREES], with_query=True, project=True)
_RUN_OWN = oracles.level_case(RUN_WORDS, RUN_LEVELS)
_EMIT = "CASE" + "".join(f" WHEN keyword = '{w}' THEN {n}" for w, n in RUN_LEVELS.items()) + " END"


def _explained(df: DataFrame) -> DataFrame:
    return df.select("keyword", F.col("size").cast("long").alias("size"), "answer_id", F.col("emit_level").cast("long").alias("emit_level"), F.col("own_level").cast("long").alias("own_level"))


_EXPLAINED_SQL = f"{_RUN} SELECT keyword, size, answer_id, {_EMIT} AS emit_level, {_RUN_OWN} AS own_level FROM t"


@query(_EXPLAINED_SQL)
def explained_answers(spark, sf_dir):
    """Flagship: the fused strategy on the running example."""
    return _explained(personal(spark, sf_dir, ["building"], "running", 3).explained())


@query(_EXPLAINED_SQL)
def explained_inherited(spark, sf_dir):
    return _explained(personal(spark, sf_dir, ["building"], "running", 3, "inherited").explained())


@query(_EXPLAINED_SQL)
def explained_independent(spark, sf_dir):
    return _explained(personal(spark, sf_dir, ["building"], "running", 3, "independent").explained())


INSIDE_WORDS = ["anvil", "brand#4", "large", "nation_3", "supplier#000000003", "supplier#000000007"]
INSIDE_LEVELS = {"large": 1, "supplier#000000003": 1, "supplier#000000007": 2, "nation_3": 3}
_INSIDE = oracles.workload(INSIDE_WORDS, INSIDE_WORDS[:2], [[w] for w in INSIDE_LEVELS], ["part", "pls", "plsn"], project=True)


@query(f"{_INSIDE} SELECT keyword, size, answer_id, own, {oracles.level_case(INSIDE_WORDS, INSIDE_LEVELS)} AS own_level FROM t")
def explained_with_shrunken(spark, sf_dir):
    """Choices inside the query's own tuple and far from it; each tree's shrunken answer."""
    rows = personal(spark, sf_dir, INSIDE_WORDS[:2], "inside", 4).explained()
    return rows.select("keyword", F.col("size").cast("long").alias("size"), "answer_id", F.array_join("shrunken", ",").alias("own"), F.col("own_level").cast("long").alias("own_level"))


@query(oracles.workload(["red", "supplier#000000003", "supplier#000000007", "supplier#000000009"], ["red"], [[f"supplier#00000000{n}"] for n in (3, 7, 9)], ["pls"]) + " SELECT keyword, size, answer_id FROM t")
def explained_suppliers(spark, sf_dir):
    return shown(personal(spark, sf_dir, ["red"], "suppliers", 3).explained().where("keyword LIKE 'supplier%'"))


@query(oracles.workload(["promo", "blue", "nation_3", "nation_7", "red"], ["promo"], [["nation_3", "red"], ["blue", "nation_7"]], ["plsn"]) + " SELECT keyword, size, answer_id FROM t")
def composite_answers(spark, sf_dir):
    return shown(personal(spark, sf_dir, ["promo"], "composite", 4).explained())


@query(f"{_RUN} SELECT count(*) AS fused, count(*) AS inherited, count(*) AS independent, count(*) - (SELECT count(*) FROM (SELECT DISTINCT keyword, answer_id FROM t)) AS differences FROM t")
def strategies_agree(spark, sf_dir):
    """Rows of each strategy, and those that one gives and another does not, with multiplicity."""
    a, b, c = (shown(personal(spark, sf_dir, ["building"], "running", 3, s).explained()) for s in ("fused", "inherited", "independent"))
    parts = a.exceptAll(b).unionByName(b.exceptAll(a)).unionByName(a.exceptAll(c)).unionByName(c.exceptAll(a))
    rows = parts.select(F.lit("differences").alias("what"))
    for name, df in (("fused", a), ("inherited", b), ("independent", c)):
        rows = rows.unionByName(df.select(F.lit(name).alias("what")))
    return rows.agg(*(F.count_if(F.col("what") == n).alias(n) for n in ("fused", "inherited", "independent", "differences")))


@query(oracles.workload(["building", "high", "nation_3", "asia"], ["building", "high"], [["nation_3"], ["asia"]], ["ocn"]) + " SELECT keyword, size, answer_id FROM t")
def search_relaxed(spark, sf_dir):
    """No preference has just this context: those of the largest context inside it apply."""
    return shown(Personal(spark, sf_dir, trade(), frozenset({"building", "high"}), workloads.profile("contexts"), 3, relax=True).explained())


@query(f"{oracles.workload(RUN_WORDS, ['building'], [[w] for w in sorted(RUN_LEVELS)], RUN_TREES, project=True)} SELECT own AS shown, count(DISTINCT answer_id) AS trees, min({oracles.level_case(RUN_WORDS, RUN_LEVELS)}) AS level FROM t GROUP BY own")
def search_shrunken(spark, sf_dir):
    """Explained trees presented as the query's own answers inside them."""
    rows = personal(spark, sf_dir, ["building"], "running", 3).explained()
    return rows.select(F.explode("shrunken").alias("shown"), "answer_id", "own_level").groupBy("shown").agg(F.count_distinct("answer_id").alias("trees"), F.min("own_level").alias("level"))


# -- preferences ---------------------------------------------------------------------------------
def _edge_values(*names: str) -> str:
    rows = sorted({("+".join(sorted(p.context)), "+".join(sorted(p.better)), "+".join(sorted(p.worse))) for n in names for p in workloads.profile(n).preferences})
    return "e(context, better, worse) AS (VALUES " + ", ".join(f"('{a}', '{b}', '{c}')" for a, b, c in rows) + ")"


_CLOSED = "c(context, better, worse) AS (SELECT * FROM e UNION SELECT c.context, c.better, e.worse FROM c JOIN e ON c.context = e.context AND c.worse = e.better)"
_LONGEST = "p(context, keyword, level) AS (SELECT context, better, 1 FROM e UNION SELECT e.context, e.worse, p.level + 1 FROM p JOIN e ON p.context = e.context AND p.keyword = e.better)"


def _generated(log: str, minf: float, context: str | None) -> str:
    if context == "":
        pairs = "SELECT '' AS context, w AS keyword FROM (SELECT unnest(kw) AS w FROM h)"
    else:
        only = f" AND c = '{context}'" if context else ""
        pairs = f"SELECT c AS context, w AS keyword FROM (SELECT kw, unnest(kw) AS c FROM h), LATERAL (SELECT unnest(kw) AS w) WHERE w <> c{only}"
    return f"WITH {log}, f AS (SELECT context, keyword, count(*) AS freq FROM ({pairs}) GROUP BY ALL), n AS (SELECT count(*) AS n FROM h) SELECT x.context, x.keyword AS better, y.keyword AS worse, x.freq AS better_freq, y.freq AS worse_freq FROM f x JOIN f y ON x.context = y.context, n WHERE x.freq - y.freq >= {minf} * n - 1e-9"


_BASKETS = "h AS (SELECT o_orderkey AS qid, [lower(c_mktsegment), trim(split_part(lower(o_orderpriority), '-', -1)), lower(o_orderstatus), CAST(year(o_orderdate) AS VARCHAR)] AS kw FROM orders JOIN customer ON o_custkey = c_custkey)"
_LEARNED = f"e AS MATERIALIZED (SELECT context, better, worse FROM ({_generated(_BASKETS, 0.005, None)}) WHERE better_freq <= 3 * worse_freq)"


def _learned(spark, sf_dir) -> DataFrame:
    """Preferences from the orders, between choices of similar frequency: what is far apart follows
    by transitivity only."""
    made = profilegen.generate_profile(profilegen.basket_log(spark, sf_dir), 0.005, 1, min_context=1)
    return made.where("better_freq <= 3 * worse_freq")


def _learned_for(spark, sf_dir, word: str):
    rows = _learned(spark, sf_dir).where(F.array_contains("context", word))
    return preferences.Profile.from_df(rows).for_context(word)


@query(f"WITH RECURSIVE {_LEARNED}, {_LONGEST} SELECT keyword, max(level) AS level FROM p WHERE context = 'building' GROUP BY keyword")
def levels_w1(spark, sf_dir):
    found = preferences.levels(_learned_for(spark, sf_dir, "building"))
    return spark.createDataFrame([("+".join(sorted(c)), n) for c, n in found.items()], "keyword string, level int")


def _edges(spark, *names: str) -> DataFrame:
    return preferences.edges_of(workloads.profile_table(spark, list(names)))


@query(f"WITH RECURSIVE {_edge_values('five_levels', 'inside', 'composite')}, {_LONGEST} SELECT context, keyword, max(level) AS level FROM p GROUP BY context, keyword")
def levels_distributed(spark, sf_dir):
    return preferences.levels_distributed(_edges(spark, "five_levels", "inside", "composite"))


@query(f"WITH RECURSIVE {_LEARNED}, {_CLOSED} SELECT context, better, worse FROM c")
def closure_all(spark, sf_dir):
    return preferences.closure(spark, preferences.edges_of(_learned(spark, sf_dir)))


@query(f"WITH RECURSIVE {_LEARNED}, {_CLOSED} SELECT DISTINCT context, better, worse FROM e WHERE NOT EXISTS (SELECT 1 FROM c x JOIN c y ON x.context = y.context AND x.worse = y.better WHERE x.context = e.context AND x.better = e.better AND y.worse = e.worse)")
def choice_graph(spark, sf_dir):
    closed = preferences.closure(spark, preferences.edges_of(_learned(spark, sf_dir)))
    return preferences.choice_graph(closed, closed)


@query(f"WITH RECURSIVE {_LEARNED}, {_LONGEST} SELECT keyword FROM p WHERE context = 'building' GROUP BY keyword HAVING max(level) = 2")
def winnow_level2(spark, sf_dir):
    found = preferences.winnow(_learned_for(spark, sf_dir, "building"), 2)
    return spark.createDataFrame([("+".join(sorted(c)),) for c in found], "keyword string")


_LOGGED = "SELECT DISTINCT array_to_string(words, '+') AS query_id, words FROM (SELECT list_sort([lower(c_mktsegment), CAST(year(o_orderdate) AS VARCHAR), lower(r_name)]) AS words FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT [lower(c_mktsegment)] FROM customer)"
_CONTEXTS = ", ".join(f"({sorted(c)}{'' if c else '::VARCHAR[]'})" for c in sorted({tuple(sorted(p.context)) for p in workloads.profile("contexts").preferences}))


@query(f"WITH c(context) AS (VALUES {_CONTEXTS}), q AS ({_LOGGED}), i AS (SELECT query_id, context FROM q, c WHERE list_has_all(words, context) AND NOT EXISTS (SELECT 1 FROM c e WHERE list_has_all(words, e.context) AND len(e.context) = len(words))) SELECT query_id, array_to_string(context, '+') AS context FROM i x WHERE NOT EXISTS (SELECT 1 FROM i y WHERE y.query_id = x.query_id AND len(y.context) > len(x.context) AND list_has_all(y.context, x.context))")
def relaxed_contexts(spark, sf_dir):
    """For every distinct query of the log of orders (segment, year, region) and customers (segment)."""
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", F.lower("c_mktsegment").alias("segment"))
    places = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", F.lower("r_name").alias("region"))
    orders = table(spark, sf_dir, "orders").join(customers, F.col("o_custkey") == F.col("c_custkey")).join(places, F.col("c_nationkey") == F.col("n_nationkey"))
    logged = orders.select(F.array_sort(F.array("segment", F.year("o_orderdate").cast("string"), "region")).alias("keywords")).unionByName(customers.select(F.array("segment").alias("keywords")))
    asked = logged.distinct().select(F.array_join("keywords", "+").alias("query_id"), "keywords")
    return preferences.relaxed_contexts(workloads.profile("contexts").to_df(spark), asked)


# -- dominance -----------------------------------------------------------------------------------
_HELD = "list_filter([" + ", ".join(f"CASE WHEN (mask & {1 << INSIDE_WORDS.index(w)}) <> 0 THEN '{w}' END" for w in sorted(INSIDE_LEVELS)) + "], lambda x: x IS NOT NULL)"
_BEATS = f"b(better, worse) AS (SELECT better, worse FROM (WITH RECURSIVE {_edge_values('inside')}, {_CLOSED} SELECT better, worse FROM c))"
_DIRECT = "EXISTS (SELECT 1 FROM (SELECT unnest({0}.held) AS w) u WHERE NOT EXISTS (SELECT 1 FROM (SELECT unnest({1}.held) AS v) o JOIN b ON b.better = o.v AND b.worse = u.w))"
_TREES = f"{_INSIDE}, {_BEATS}, d AS (SELECT DISTINCT answer_id, own, {_HELD} AS held FROM t)"


def _inside(spark, sf_dir) -> Personal:
    return personal(spark, sf_dir, INSIDE_WORDS[:2], "inside", 4)


@query(f"{_TREES} SELECT x.answer_id AS winner, y.answer_id AS loser FROM d x JOIN d y ON x.answer_id <> y.answer_id WHERE {_DIRECT.format('x', 'y')}")
def direct_dominance_pairs(spark, sf_dir):
    me = _inside(spark, sf_dir)
    return dominance.directly_dominates(me.explained_answers(), me.closed)


@query(f"{_TREES} SELECT x.answer_id AS first, y.answer_id AS second, CASE WHEN {_DIRECT.format('x', 'y')} AND {_DIRECT.format('y', 'x')} THEN 'equal' WHEN {_DIRECT.format('x', 'y')} THEN 'first' WHEN {_DIRECT.format('y', 'x')} THEN 'second' ELSE 'incomparable' END AS relation FROM d x JOIN d y ON x.answer_id < y.answer_id")
def dominance_relations(spark, sf_dir):
    me = _inside(spark, sf_dir)
    return dominance.compare(me.explained_answers(), me.closed)


_PLAIN = oracles.trees(INSIDE_WORDS, {"": 3}, ["part"])


@query(f"{_TREES}, a AS ({_PLAIN}) SELECT DISTINCT x.own AS winner, a.answer_id AS loser FROM d x JOIN a ON a.answer_id <> x.own WHERE NOT EXISTS (SELECT 1 FROM d y WHERE y.own = a.answer_id AND {_DIRECT.format('y', 'x')})")
def indirect_dominance_pairs(spark, sf_dir):
    me = _inside(spark, sf_dir)
    return dominance.indirectly_dominates(me.explained(), me.answers(), me.closed)


@query(f"{_RUN} SELECT answer_id, min({_RUN_OWN}) AS own_level, count(*) AS n_keywords FROM t GROUP BY answer_id")
def own_level(spark, sf_dir):
    rows = personal(spark, sf_dir, ["building"], "running", 3).explained()
    return rows.groupBy("answer_id").agg(F.min("own_level").alias("own_level"), F.count(F.lit(1)).alias("n_keywords"))


_PROJECTED = f"{_RUN_ALL}, a AS (SELECT answer_id, size FROM t WHERE keyword = ''), r AS (SELECT own, min({_RUN_OWN}) AS level FROM t WHERE keyword <> '' GROUP BY own), z AS (SELECT a.answer_id, a.size, r.level FROM a LEFT JOIN r ON r.own = a.answer_id)"


@query(f"{_PROJECTED} SELECT row_number() OVER (ORDER BY level NULLS LAST, size, answer_id) AS rank, answer_id, level FROM z QUALIFY rank <= 100")
def projected_level_rank(spark, sf_dir):
    """The first 100 answers in order of indirect domination."""
    from pyspark.sql import Window

    top = personal(spark, sf_dir, ["building"], "running", 3).rank().limit(100)
    order = Window.orderBy(F.asc_nulls_last("level"), "size", "answer_id")  # 100 rows
    return top.select(F.row_number().over(order).cast("long").alias("rank"), "answer_id", F.col("level").cast("long").alias("level"))


@query(f"{_PROJECTED} SELECT answer_id FROM z WHERE level IS NULL")
def leftovers(spark, sf_dir):
    me = personal(spark, sf_dir, ["building"], "running", 3)
    return dominance.leftovers(me.explained(), me.answers()).select("answer_id")


# -- goodness and top k --------------------------------------------------------------------------
_FIRST30 = f"{_RUN}, f AS (SELECT DISTINCT answer_id, size, mask, string_split(answer_id, '|') AS tids FROM t ORDER BY size, answer_id LIMIT 30)"
_DIST = "1.0 - len(list_intersect(x.tids, y.tids)) / (len(x.tids) + len(y.tids) - len(list_intersect(x.tids, y.tids)))"


def _first30(spark, sf_dir) -> tuple[Personal, DataFrame]:
    me = personal(spark, sf_dir, ["building"], "running", 3)
    return me, me.explained_answers().orderBy("size", "answer_id").limit(30)


@query(f"{_FIRST30} SELECT round((" + " + ".join(f"max(CASE WHEN (mask & {1 << RUN_WORDS.index(w)}) <> 0 THEN 1 ELSE 0 END)" for w in RUN_LEVELS) + ") / 6.0, 6) AS coverage FROM f")
def coverage_set(spark, sf_dir):
    me, some = _first30(spark, sf_dir)
    return goodness.coverage(some, list(me.choices.values())).select(F.round("coverage", 6).alias("coverage"))


@query(f"{_FIRST30} SELECT x.answer_id AS a, y.answer_id AS b, round({_DIST}, 6) AS distance FROM f x JOIN f y ON x.answer_id < y.answer_id")
def tree_distances(spark, sf_dir):
    _, some = _first30(spark, sf_dir)
    a, b = some.select(F.col("answer_id").alias("a"), F.col("tids").alias("x")), some.select(F.col("answer_id").alias("b"), F.col("tids").alias("y"))
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", F.round(tree_distance(F.col("x"), F.col("y")), 6).alias("distance"))


@query(f"{_FIRST30} SELECT round(avg({_DIST}), 6) AS diversity FROM f x JOIN f y ON x.answer_id < y.answer_id")
def set_diversity(spark, sf_dir):
    _, some = _first30(spark, sf_dir)
    return goodness.set_diversity(some).select(F.round("diversity", 6).alias("diversity"))


_ALL_TREES = f"{_RUN}, f AS (SELECT DISTINCT answer_id, size, mask, string_split(answer_id, '|') AS tids FROM t)"


@query(f"{_ALL_TREES} SELECT round((" + " + ".join(f"max(CASE WHEN (mask & {1 << RUN_WORDS.index(w)}) <> 0 THEN 1 ELSE 0 END)" for w in RUN_LEVELS) + ") / 6.0, 6) AS coverage FROM f")
def coverage_explained(spark, sf_dir):
    """Coverage over all explained trees."""
    me = personal(spark, sf_dir, ["building"], "running", 3)
    return goodness.coverage(me.explained_answers(), list(me.choices.values())).select(F.round("coverage", 6).alias("coverage"))


@query(f"{_ALL_TREES} SELECT round(avg({_DIST}), 6) AS diversity FROM f x JOIN f y ON x.answer_id < y.answer_id")
def diversity_explained(spark, sf_dir):
    """Mean distance over all pairs of explained trees, from counts of shared tuples."""
    rows = personal(spark, sf_dir, ["building"], "running", 3).explained_answers()
    return topk.whole_diversity(materialize(rows.select("answer_id", "size", "tids"), "pool")).select(F.round("diversity", 6).alias("diversity"))


def _picked(spark, sf_dir) -> tuple[Personal, DataFrame]:
    me = personal(spark, sf_dir, ["building"], "running", 3)
    return me, me.show(me.top_k(10, 2))


@query()
def tree_distances_topk(spark, sf_dir):
    """Distances within the ten answers of the running example."""
    _, some = _picked(spark, sf_dir)
    a, b = some.select(F.col("answer_id").alias("a"), F.col("tids").alias("x")), some.select(F.col("answer_id").alias("b"), F.col("tids").alias("y"))
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", F.round(tree_distance(F.col("x"), F.col("y")), 6).alias("distance"))


@query()
def measures_topk(spark, sf_dir):
    """Coverage, diversity, dominance and relevance of the ten answers of the running example."""
    return measures(*_picked(spark, sf_dir))


@query(f"WITH RECURSIVE {_LEARNED}, {_LONGEST}, m AS (SELECT context, max(level) + 1 AS n FROM p GROUP BY context), w AS (SELECT context, l.spread, v.level, greatest(0, l.spread - v.level + 1) AS weight FROM m, LATERAL (SELECT unnest(range(1, n + 1)) AS spread) l, LATERAL (SELECT unnest(range(1, n + 1)) AS level) v), s AS (SELECT *, 10.0 * weight / sum(weight) OVER (PARTITION BY context, spread) AS share FROM w), f AS (SELECT *, floor(share + 1e-9) AS low FROM s), r AS (SELECT *, row_number() OVER (PARTITION BY context, spread ORDER BY round(share - low, 9) DESC, level) AS n, 10 - sum(low) OVER (PARTITION BY context, spread) AS missing FROM f) SELECT context, spread, level, CAST(low + CASE WHEN n <= missing THEN 1 ELSE 0 END AS BIGINT) AS quota FROM r")
def quotas_linear(spark, sf_dir):
    """Quotas of ten answers over the levels of each context's preferences, for every spread."""

    def shares(edges: pd.DataFrame) -> pd.DataFrame:  # a context's: pairs of words of the log at most
        last = max(preferences.levels((frozenset([a]), frozenset([b])) for a, b in zip(edges["better"], edges["worse"], strict=True)).values())
        rows = [(edges["context"].iloc[0], s, n, q) for s in range(1, last + 2) for n, q in enumerate(topk.quotas(10, s, last), 1)]
        return pd.DataFrame(rows, columns=["context", "spread", "level", "quota"])

    return preferences.edges_of(_learned(spark, sf_dir)).groupBy("context").applyInPandas(shares, "context string, spread long, level long, quota long")


@query(f"{_FIRST30} SELECT round(max(d), 6) AS diversity FROM (SELECT ((" + ") + (".join(_DIST.replace("x.", f"{a}.").replace("y.", f"{b}.") for a, b in ("pq", "pr", "qr")) + ")) / 3.0 AS d FROM f p JOIN f q ON p.answer_id < q.answer_id JOIN f r ON q.answer_id < r.answer_id)")
def topk_exact_k3(spark, sf_dir):
    """Largest mean distance of three of the 30 smallest trees."""
    _, some = _first30(spark, sf_dir)
    rows = some.select("answer_id", "size", "tids").collect()  # 30 rows
    pool = topk.Pool((1, None, r.answer_id, r["size"], r.tids) for r in rows)
    return spark.createDataFrame([(round(topk.exact(pool, min(3, len(rows)))[1], 6),)], "diversity double")


@query()
def topk_running(spark, sf_dir):
    """Ten answers of the running example by all four criteria."""
    return personal(spark, sf_dir, ["building"], "running", 3).top_k(10, 2).select("rank", "answer_id", "level", "keyword")


@query()
def topk_without_heuristics(spark, sf_dir):
    return personal(spark, sf_dir, ["building"], "running", 3).top_k(10, 2, frozenset({"dominance", "relevance"})).select("rank", "answer_id", "level", "keyword")


@query()
def topk_distributed_pool(spark, sf_dir):
    """Ten diverse trees of an unbounded pool, one round per pick."""
    rows = personal(spark, sf_dir, ["building"], "running", 3).explained_answers()
    return topk.greedy_distributed(rows, 10)


@query("SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_distance(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 6) AS distance FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id AND a.vec_id < 40 AND b.vec_id < 40")
def diverse_vectors(spark, sf_dir):
    """The pluggable distance: cosine distances within a pool of 40 vectors."""
    v = table(spark, sf_dir, "embeddings").where("vec_id < 40")
    a, b = v.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x")), v.select(F.col("vec_id").alias("b"), F.col("embedding").alias("y"))
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", F.round(cosine_distance(F.col("x"), F.col("y")), 6).alias("distance"))


@query()
def diverse_k_vectors(spark, sf_dir):
    """Ten diverse vectors of all embeddings by cosine distance, from the farthest pair on."""
    v = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("string").alias("answer_id"), F.lit(1).alias("size"), "embedding")
    return topk.greedy_distributed(v, 10, "cosine", "embedding").select("rank", F.col("answer_id").cast("long").alias("vec_id"))


# -- relevance -----------------------------------------------------------------------------------
_DEGREES = "g AS (" + " UNION ALL ".join([f"SELECT '{c}:' || ({oracles.TEXTS[c][0]}) AS tid, 1 AS n FROM {c} WHERE {k} IS NOT NULL" for c, k, _, _ in _FKS] + [f"SELECT '{p}:' || {k}, count(*) FROM {c} WHERE {k} IS NOT NULL GROUP BY {k}" for c, k, p, _ in _FKS]) + "), deg AS (SELECT tid, sum(n) AS degree FROM g GROUP BY tid)"
_SUP = oracles.workload(["red", "supplier#000000003"], ["red"], [["supplier#000000003"]], ["pls"])


def _supplier_trees(spark, sf_dir) -> DataFrame:
    rows = personal(spark, sf_dir, ["red"], "suppliers", 3).explained()
    return rows.where("keyword = 'supplier#000000003'").select("answer_id", "size", "tids")


@query(f"{_SUP}, {_DEGREES}, x AS (SELECT answer_id, unnest(string_split(answer_id, '|')) AS tid FROM t) SELECT answer_id, round(avg(coalesce(degree, 0)), 6) AS relevance FROM x LEFT JOIN deg USING (tid) GROUP BY answer_id")
def relevance_degree(spark, sf_dir):
    out = goodness.relevance_by_degree(_supplier_trees(spark, sf_dir), goodness.neighbor_counts(spark, sf_dir, trade()))
    return out.select("answer_id", F.round("relevance", 6).alias("relevance"))


@query(f"{_SUP}, {_DEGREES}, x AS (SELECT answer_id, unnest(string_split(answer_id, '|')) AS tid FROM t) SELECT answer_id, round(avg(1.0 / greatest(coalesce(degree, 1), 1)), 6) AS relevance FROM x LEFT JOIN deg USING (tid) GROUP BY answer_id")
def relevance_links(spark, sf_dir):
    out = goodness.relevance_by_links(_supplier_trees(spark, sf_dir), goodness.neighbor_counts(spark, sf_dir, trade()))
    return out.select("answer_id", F.round("relevance", 6).alias("relevance"))


_DOC_TOKENS = oracles.SPLIT.format("concat_ws(' ', text, lang, source)")


@query(f"WITH p AS (SELECT doc_id, w, count(*) AS tf FROM (SELECT doc_id, unnest({_DOC_TOKENS}) AS w FROM documents) WHERE w IN ('license', 'public') GROUP BY doc_id, w), d AS (SELECT w, count(*) AS df FROM p GROUP BY w), n AS (SELECT count(*) AS n FROM documents) SELECT 'documents:' || doc_id AS answer_id, round(sum((1 + ln(tf)) * ln(1 + n.n / CAST(df AS DOUBLE))), 6) AS relevance FROM p JOIN d USING (w), n GROUP BY doc_id HAVING count(*) = 2")
def relevance_text(spark, sf_dir):
    """Keyword search over documents with term weights."""
    catalog = texts()
    me = Personal(spark, sf_dir, catalog, frozenset({"license", "public"}), workloads.Profile([]), 1)
    docs = me.answers().where("answer_id LIKE 'documents:%'")
    postings = build_postings(spark, sf_dir, catalog, ["documents"])
    scored = goodness.relevance_by_text(docs, postings, ["license", "public"], me.search.rows["documents"])
    return scored.select("answer_id", F.round("relevance", 6).alias("relevance"))


# -- profiles from logs --------------------------------------------------------------------------
_ORDER_LOG = r"""h AS (SELECT o_orderkey AS qid, list_distinct(list_concat([lower(c_mktsegment), trim(split_part(lower(o_orderpriority), '-', -1))], coalesce((SELECT list(DISTINCT w) FROM (SELECT unnest(string_split_regex(lower(p_type), '[^\p{L}\p{N}#_]+')) AS w FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_orderkey = o_orderkey)), []))) AS kw FROM orders JOIN customer ON o_custkey = c_custkey)"""
_EVENT_LOG = "h AS (SELECT user_id, CAST(ts AS DATE) AS d, list(DISTINCT event_type) AS kw FROM events GROUP BY ALL)"


def _shown_profile(df: DataFrame) -> DataFrame:
    return df.select(F.array_join("context", "+").alias("context"), F.array_join("better", "+").alias("better"), F.array_join("worse", "+").alias("worse"), "better_freq", "worse_freq")


@query(_generated(_ORDER_LOG, 0.02, "building"))
def profile_from_orders(spark, sf_dir):
    made = profilegen.generate_profile(profilegen.order_log(spark, sf_dir), 0.02, 1, min_context=1)
    return _shown_profile(made.where(F.array_contains("context", "building")))


@query(_generated(_EVENT_LOG, 0.01, None))
def profile_from_events(spark, sf_dir):
    return _shown_profile(profilegen.generate_profile(profilegen.event_log(spark, sf_dir), 0.01, 1, min_context=1))


@query(_generated(_ORDER_LOG, 0.02, ""))
def context_free_profile(spark, sf_dir):
    return _shown_profile(profilegen.context_free_profile(profilegen.order_log(spark, sf_dir), 0.02))


_PART_LOG = f"h AS (SELECT p_partkey AS qid, list_distinct(list_filter({oracles.SPLIT.format("concat_ws(' ', p_name, p_brand, p_type)")}, lambda x: x <> '')) AS kw FROM part)"


@query(f"SELECT context, better, worse FROM ({_generated(_PART_LOG, 0.01, 'promo')})")
def profile_small_log(spark, sf_dir):
    """Preferences in one context of the log of parts."""
    made = _shown_profile(profilegen.generate_profile(profilegen.part_log(spark, sf_dir), 0.01, 1, min_context=1))
    return made.select("context", "better", "worse").where("context = 'promo'")


# -- measures ------------------------------------------------------------------------------------
PRUNE_WORDS = ["building", "medium", "1996", "nation_3", "standard", "urgent"]


@query(oracles.workload(PRUNE_WORDS, ["building", "medium"], [["1996"], ["nation_3"], ["standard"], ["urgent"]], ["oc", "ocn", "oco", "ocnc", "ploc"], with_query=True) + " SELECT keyword, size, count(*) AS n FROM t GROUP BY keyword, size")
def pruning_counts(spark, sf_dir):
    """Answers of the query and of each choice by size, up to four tuples."""
    pairs = [(("medium", "building"), a, b) for a, b in (("urgent", "nation_3"), ("1996", "standard"))]
    me = Personal(spark, sf_dir, trade(), frozenset({"medium", "building"}), workloads.Profile.from_list(pairs), 4)
    rows = me.search.tallied({None: me.q, **{n: me.q | m for n, m in me.choices.items()}}, 4)
    each = rows.select(F.col("size").cast("long").alias("size"), F.explode("keywords").alias("keyword"), "n")
    return each.groupBy(F.coalesce("keyword", F.lit("")).alias("keyword"), "size").agg(F.sum("n").alias("n"))


_SELECT = " UNION ALL ".join(f"SELECT mask FROM k_{r}" for r in ALL_RELATIONS)


@query(f"WITH {oracles.masked(['nation_3', 'nation_7', '1996'], ALL_RELATIONS)}, m AS ({_SELECT}) SELECT round((" + " + ".join(f"sum(CASE WHEN (mask & {1 << k}) <> 0 THEN 1 ELSE 0 END)" for k in range(3)) + ") / CAST(count(*) AS DOUBLE), 9) AS selectivity FROM m")
def profile_selectivity(spark, sf_dir):
    words = Keywords(["nation_3", "nation_7", "1996"])
    counts = group_counts(spark, sf_dir, trade(), words)
    return spark.createDataFrame([(round(goodness.profile_selectivity(counts, [1, 2, 4]), 9),)], "selectivity double")


_USER_TOKENS = oracles.SPLIT.format("text")


@query(f"SELECT w AS keyword, count(*) AS n FROM (SELECT unnest(list_distinct({_USER_TOKENS})) AS w FROM conversations WHERE role = 'user') WHERE w <> '' GROUP BY w HAVING count(*) >= 20")
def conversation_keywords(spark, sf_dir):
    log = profilegen.conversation_log(spark, sf_dir)
    return log.select(F.explode("keywords").alias("keyword")).groupBy("keyword").agg(F.count(F.lit(1)).alias("n")).where("n >= 20")


@query(f"SELECT item_id, list_sort(list_filter({oracles.SPLIT.format('text')}, lambda x: x <> ''))[1] AS first_token, len(list_filter({oracles.SPLIT.format('text')}, lambda x: x <> '')) AS n FROM benchmark")
def benchmark_tokens(spark, sf_dir):
    t = token_list(F.lower("text"))
    return table(spark, sf_dir, "benchmark").select("item_id", F.array_sort(t)[0].alias("first_token"), F.size(t).cast("long").alias("n"))


# -- relational operators around the methods -----------------------------------------------------
@query("SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")
def interval_feedback(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    clicks = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("clicked_at"), F.col("event_id").alias("click_id"))
    buys = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("bought_at"), F.col("event_id").alias("purchase_id"))
    return relational.interval_join(clicks, buys, "user_id", "clicked_at", "bought_at", 3600).select("click_id", "purchase_id")


@query("SELECT p.event_id, (SELECT max_by(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts) AS view_id FROM events p WHERE p.event_type = 'purchase'")
def asof_last_view(spark, sf_dir):
    """The last view before each purchase of the same user."""
    e = table(spark, sf_dir, "events")
    buys = e.where("event_type = 'purchase'").select("user_id", "ts", "event_id")
    views = e.where("event_type = 'view'").select("user_id", F.col("ts").alias("viewed_at"), F.col("event_id").alias("view_id"))
    return relational.as_of_join(buys, views, "user_id", "ts", "viewed_at", ["view_id"]).select("event_id", "view_id")


_GAP = "CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) <= 86400000000 THEN 0 ELSE 1 END"


@query(f"SELECT user_id, CAST(session AS BIGINT) AS session, count(*) AS n, count(DISTINCT event_type) AS types FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM (SELECT *, {_GAP} AS new FROM events)) GROUP BY ALL")
def session_report(spark, sf_dir):
    rows = relational.sessions(table(spark, sf_dir, "events"), "user_id", "ts", 86400)
    return rows.groupBy("user_id", "session").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("event_type").alias("types"))


@query(f"{_RUN}, x AS (SELECT {_EMIT} AS level, keyword, size FROM t) SELECT coalesce(level, -1) AS level, coalesce(keyword, '*') AS keyword, coalesce(size, -1) AS size, count(*) AS n FROM x GROUP BY CUBE (level, keyword, size)")
def cube_answers(spark, sf_dir):
    rows = personal(spark, sf_dir, ["building"], "running", 3).explained().select(F.col("emit_level").alias("level"), "keyword", "size")
    made = relational.report(rows, "level", "keyword", "size")
    return made.select(F.coalesce("level", F.lit(-1)).alias("level"), F.coalesce("keyword", F.lit("*")).alias("keyword"), F.coalesce("size", F.lit(-1)).alias("size"), "n")


@query(f"{_RUN} SELECT keyword, size, answer_id, row_number() OVER (PARTITION BY keyword ORDER BY size, answer_id) AS n FROM t QUALIFY n <= 5")
def capped_pools(spark, sf_dir):
    """The five smallest trees of each keyword: the cap of a pool as a window."""
    from pyspark.sql import Window

    rows = shown(personal(spark, sf_dir, ["building"], "running", 3).explained())
    order = Window.partitionBy("keyword").orderBy("size", "answer_id")
    return rows.withColumn("n", F.row_number().over(order)).where("n <= 5")


@query(f"{_RUN} SELECT size, " + ", ".join(f"count(*) FILTER (keyword = '{w}') AS \"{w}\"" for w in sorted(RUN_LEVELS)) + " FROM t GROUP BY size")
def pivot_keywords(spark, sf_dir):
    rows = shown(personal(spark, sf_dir, ["building"], "running", 3).explained())
    made = rows.groupBy("size").pivot("keyword", sorted(RUN_LEVELS)).agg(F.count(F.lit(1)))
    return made.na.fill(0)


@query(f"{_RUN} SELECT answer_id FROM t WHERE keyword = 'high' INTERSECT SELECT answer_id FROM t WHERE keyword = '1996' OR keyword = 'high' EXCEPT SELECT answer_id FROM t WHERE keyword = 'urgent'")
def set_operations(spark, sf_dir):
    rows = shown(personal(spark, sf_dir, ["building"], "running", 3).explained())
    of = lambda *k: rows.where(F.col("keyword").isin(*k)).select("answer_id")
    return of("high").intersect(of("1996", "high")).subtract(of("urgent"))


@query("SELECT strftime(CAST(d AS DATE), '%Y-%m-%d') AS day, context, keyword, count(*) AS freq FROM (SELECT d, c AS context, w AS keyword FROM (SELECT user_id, CAST(ts AS DATE) AS d, list(DISTINCT event_type) AS kw FROM events GROUP BY ALL), LATERAL (SELECT unnest(kw) AS c), LATERAL (SELECT unnest(kw) AS w) WHERE c <> w) GROUP BY ALL")
def daily_pairs(spark, sf_dir):
    """The plan of the streaming log, run as a batch."""
    rows = streams.daily_pairs(table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")))
    return rows.select(F.date_format("day", "yyyy-MM-dd").alias("day"), "context", "keyword", "freq")


@query("SELECT event_type, strftime(date_trunc('day', ts) - to_days(CAST(k AS INTEGER)), '%Y-%m-%d') AS start, count(*) AS n FROM events, range(0, 7) r(k) GROUP BY ALL")
def sliding_popularity(spark, sf_dir):
    rows = streams.popularity(table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")))
    return rows.select("event_type", F.date_format("start", "yyyy-MM-dd").alias("start"), "n")


@query(f"{_RUN}, x AS (SELECT {_EMIT} AS level, keyword FROM t) SELECT coalesce(level, -1) AS level, coalesce(keyword, '*') AS keyword, count(*) AS n FROM x GROUP BY ROLLUP (level, keyword)")
def rollup_answers(spark, sf_dir):
    rows = personal(spark, sf_dir, ["building"], "running", 3).explained().select(F.col("emit_level").alias("level"), "keyword")
    made = rows.rollup("level", "keyword").agg(F.count(F.lit(1)).alias("n"))
    return made.select(F.coalesce("level", F.lit(-1)).alias("level"), F.coalesce("keyword", F.lit("*")).alias("keyword"), "n")


@query(f"{_RUN} SELECT size, keyword, count(*) AS n FROM t GROUP BY size, keyword")
def unpivot_keywords(spark, sf_dir):
    """The pivoted counts as rows again."""
    wide = pivot_keywords(spark, sf_dir)
    return wide.unpivot("size", [F.col(f"`{w}`") for w in sorted(RUN_LEVELS)], "keyword", "n").where("n > 0")


@query(f"{_RUN} SELECT keyword, answer_id, rank() OVER w AS place, dense_rank() OVER w AS step, round(percent_rank() OVER w, 6) AS share, CAST(ntile(4) OVER (PARTITION BY keyword ORDER BY size, answer_id) AS BIGINT) AS quarter FROM t WINDOW w AS (PARTITION BY keyword ORDER BY size)")
def ranked_windows(spark, sf_dir):
    from pyspark.sql import Window

    rows = shown(personal(spark, sf_dir, ["building"], "running", 3).explained())
    by_size = Window.partitionBy("keyword").orderBy("size")
    quarter = F.ntile(4).over(Window.partitionBy("keyword").orderBy("size", "answer_id"))
    return rows.select("keyword", "answer_id", F.rank().over(by_size).alias("place"), F.dense_rank().over(by_size).alias("step"), F.round(F.percent_rank().over(by_size), 6).alias("share"), quarter.cast("long").alias("quarter"))


@query(f"{_RUN} SELECT DISTINCT answer_id, size FROM t ORDER BY size, answer_id LIMIT 10 OFFSET 10")
def second_page(spark, sf_dir):
    """The second ten of the answers."""
    rows = shown(personal(spark, sf_dir, ["building"], "running", 3).explained())
    return rows.select("answer_id", "size").distinct().orderBy("size", "answer_id").offset(10).limit(10)


@query(f"{_RUN} SELECT size FROM t WHERE keyword = 'high' INTERSECT ALL SELECT size FROM t WHERE keyword = 'urgent' EXCEPT ALL SELECT size FROM t WHERE keyword = 'asia'")
def multiset_operations(spark, sf_dir):
    rows = shown(personal(spark, sf_dir, ["building"], "running", 3).explained())
    of = lambda k: rows.where(F.col("keyword") == k).select("size")
    return of("high").intersectAll(of("urgent")).exceptAll(of("asia"))


@query("SELECT c_custkey FROM customer WHERE lower(c_mktsegment) = 'building' AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority LIKE '1-%') AND EXISTS (SELECT 1 FROM nation WHERE n_nationkey = c_nationkey AND lower(n_name) = 'nation_3')")
def reduced_connectors(spark, sf_dir):
    """Connecting tuples that can be part of an answer: semi joins with what is to be reached."""
    asked = table(spark, sf_dir, "orders").where("o_orderpriority LIKE '1-%'").select(F.col("o_custkey").alias("c_custkey"))
    places = table(spark, sf_dir, "nation").where("lower(n_name) = 'nation_3'").select(F.col("n_nationkey").alias("c_nationkey"))
    return table(spark, sf_dir, "customer").where("lower(c_mktsegment) = 'building'").join(asked, "c_custkey", "left_semi").join(places, "c_nationkey", "left_semi").select("c_custkey")


_ABOVE = "SELECT o_orderpriority, count(*) AS n FROM {} o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM {}) AND o_custkey IN (SELECT c_custkey FROM {} WHERE c_mktsegment = 'BUILDING') GROUP BY o_orderpriority"


@query(_ABOVE.format("orders", "orders", "customer"))
def subquery_filters(spark, sf_dir):
    """A scalar subquery and a membership one."""
    return spark.sql(_ABOVE.format("{o}", "{o}", "{c}"), o=table(spark, sf_dir, "orders"), c=table(spark, sf_dir, "customer"))


_STEPS = "p(context, keyword, level) AS (SELECT DISTINCT context, better, 1 FROM {e} UNION ALL SELECT e.context, e.worse, p.level + 1 FROM p JOIN {e} e ON p.context = e.context AND p.keyword = e.better) SELECT context, keyword, max(level) AS level FROM p GROUP BY context, keyword"


@query(f"WITH RECURSIVE {_LEARNED}, r AS (SELECT * FROM e WHERE context IN ('building', 'machinery', 'furniture')), {_STEPS.format(e='r')}")
def levels_recursive(spark, sf_dir):
    """Levels by one recursive statement: the longest chain of preferences above each choice."""
    edges = preferences.edges_of(_learned(spark, sf_dir)).where("context IN ('building', 'machinery', 'furniture')")
    return spark.sql(f"WITH RECURSIVE {_STEPS}", e=materialize(edges, "edges"))


@query("SELECT o_orderpriority, quantile_disc(o_totalprice, 0.5) AS median, quantile_disc(o_totalprice, 0.9) AS high FROM orders GROUP BY o_orderpriority")
def approximate_quantiles(spark, sf_dir):
    """Quantiles by a mergeable sketch; exact up to its accuracy's reciprocal in rows."""
    q = F.percentile_approx("o_totalprice", [0.5, 0.9], 1_000_000)
    return table(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(q.alias("q")).select("o_orderpriority", F.col("q")[0].alias("median"), F.col("q")[1].alias("high"))


# -- experiments ---------------------------------------------------------------------------------
@query()
def growth_joins(spark, sf_dir):
    """Joins and time of network growth, independent against inherited, on planted keywords."""
    return experiments.growth_table(spark, sf_dir)


@query()
def growth_on_picked(spark, sf_dir):
    """Growth on picked keywords of the tables."""
    return experiments.growth_on_picked(spark, sf_dir)


@query()
def growth_by_query(spark, sf_dir):
    """Growth for one to five query keywords and ten choices."""
    return experiments.growth_sweep(spark, sf_dir, [(q, 10) for q in range(1, 6)])


@query()
def growth_by_profile(spark, sf_dir):
    """Growth for three query keywords and 6 to 14 choices."""
    return experiments.growth_sweep(spark, sf_dir, [(3, w) for w in range(6, 15, 2)])


@query()
def greedy_against_exact(spark, sf_dir):
    return experiments.dispersal_table(spark, sf_dir)


@query()
def dominance_by_spread(spark, sf_dir):
    return experiments.spread_table(spark, sf_dir)


@query()
def dominance_by_spread_s4(spark, sf_dir):
    """The same with trees of up to four tuples."""
    return experiments.spread_table(spark, sf_dir, 4)


@query()
def coverage_with_heuristic(spark, sf_dir):
    return experiments.coverage_table(spark, sf_dir)


@query()
def diversity_in_level(spark, sf_dir):
    return experiments.diversity_table(spark, sf_dir)


@query()
def pruning_and_overhead(spark, sf_dir):
    return experiments.pruning_table(spark, sf_dir)


@query()
def simulated_judges(spark, sf_dir):
    return experiments.judges_table(spark, sf_dir)
