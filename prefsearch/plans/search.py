"""End-to-end personalised search."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.catalog import Catalog
from prefsearch.operators import dominance, goodness, topk
from prefsearch.operators.groups import Keywords
from prefsearch.operators.preferences import Profile, levels, local_closure
from prefsearch.plans.evaluate import ANSWER, Search, _shrunken
from prefsearch.plans.networks import GrowthStats, grow, grow_independent, grow_inherited

STRATEGIES = ("fused", "inherited", "independent")
ALL = frozenset({"dominance", "relevance", "coverage", "diversity"})


def name_of(choice: frozenset[str]) -> str:
    return "+".join(sorted(choice))


@dataclass
class Personal:
    """One query with the preferences that apply to it."""

    spark: SparkSession
    sf_dir: str
    catalog: Catalog
    query: frozenset[str]
    profile: Profile
    size: int = 3
    strategy: str = "fused"
    relax: bool = False
    pick: str = "first"
    most_answers: float | None = None
    modes: dict[str, str] = field(default_factory=dict)

    def __post_init__(self):
        self.query = frozenset(k.lower() for k in self.query)
        self.pairs = self.profile.resolve(self.query, self.relax, self.pick)
        self.level = {name_of(c): n for c, n in levels(self.pairs).items()}
        self.closed = [(name_of(a), name_of(b)) for a, b in local_closure(self.pairs)]
        choices = {name_of(c): c for pair in self.pairs for c in pair}
        words = sorted(self.query) + sorted({w for c in choices.values() for w in c} - self.query)
        self.keywords = Keywords(words, self.modes)
        self.q = self.keywords.mask(self.query)
        self.choices = {n: self.keywords.mask(c) for n, c in sorted(choices.items())}
        self.search = Search(self.spark, self.sf_dir, self.catalog, self.keywords, self.most_answers)
        self.stats = GrowthStats()

    # -- answers ----------------------------------------------------------------------------
    def answers(self, picks: int | None = None) -> DataFrame:
        """The query's own answers; with picks, those that a greedy choice of so many can take."""
        if self.strategy == "fused":
            return self.search.fused({None: self.q}, self.size, picks=picks)
        nets = grow(self.catalog.graph, self.search.groups, self.q, self.size, self.stats)
        return self.search.evaluate_all({None: (self.q, nets)})

    def explained(self, up_to_level: int | None = None, picks: int | None = None) -> DataFrame:
        """One row per tree and choice it was computed for, with the choice's level (emit_level),
        the lowest level of all choices in the tree (own_level), their names (choices), and the
        query's answers inside it (shrunken). Levels beyond up_to_level are not planned at all. With
        picks (fused only), trees that a greedy choice of so many cannot take are left out."""
        some = {n: m for n, m in self.choices.items() if up_to_level is None or self.level[n] <= up_to_level}
        if self.strategy == "fused":
            rows = self.search.fused({n: self.q | m for n, m in some.items()}, self.size, self.q, picks)
        else:
            growth = grow_inherited if self.strategy == "inherited" else grow_independent
            nets = growth(self.catalog.graph, self.search.groups, self.q, list(some.values()), self.size, self.stats)
            parts = []
            for n, m in some.items():
                for net in nets[m]:
                    filtered = self._evaluate(net, self.q | m, n)
                    parts.append(filtered)
            rows = reduce(DataFrame.unionByName, parts) if parts else self.search.empty(ANSWER + ", shrunken array<string>")
        level = F.create_map(*(x for n in self.level for x in (F.lit(n), F.lit(self.level[n])))) if self.level else F.create_map().cast("map<string,int>")
        return rows.withColumn("emit_level", F.try_element_at(level, F.col("keyword"))).withColumn("own_level", dominance.own_level("masks", self.choices, self.level)).withColumn("choices", dominance.held_choices("masks", self.choices))

    def _evaluate(self, net, need: int, keyword: str) -> DataFrame:
        wanted = F.lit(need).cast("long")
        filters = [F.col("mask").bitwiseAND(wanted) == F.lit(m).cast("long") for _, m in net.nodes]
        weight = [float(sum(n for (r, m), n in self.search.counts.items() if r == rel and m & need == mask)) for rel, mask in net.nodes]
        same = [(a, b) for a in range(net.size) for b in range(a + 1, net.size) if net.nodes[a] == net.nodes[b]]
        rows = self.search.join(net, filters, weight, same)
        shrunken = _shrunken(net, [F.col(f"m{k}") for k in range(net.size)], self.q)
        return self.search._shown(net, rows, F.lit(keyword), shrunken.alias("shrunken"))

    def explained_answers(self) -> DataFrame:
        """Distinct explained trees."""
        return self.explained().dropDuplicates(["answer_id"])

    def projected(self) -> DataFrame:
        """The query's answers with the level at which they are reached (null: never)."""
        return dominance.projected_level(self.explained(), self.answers())

    def rank(self) -> DataFrame:
        """Answers in order of indirect domination; unreached ones last."""
        return self.projected().orderBy(F.asc_nulls_last("level"), "size", "answer_id")

    # -- top k ------------------------------------------------------------------------------
    def pools(self, query_id: str = "q", picks: int | None = None) -> DataFrame:
        """level, keyword, answer_id, size, tids, masks; leftovers at the level after the last. With
        picks (fused only), explained trees that a greedy choice of so many cannot take are left out."""
        last = max(self.level.values(), default=0) + 1
        explained = self.explained(picks=picks)
        cols = ["query_id", "level", "keyword", "answer_id", "size", "tids", "masks"]
        own = explained.select(F.lit(query_id).alias("query_id"), F.col("emit_level").alias("level"), "keyword", "answer_id", "size", "tids", "masks")
        if picks is None:
            rest = dominance.leftovers(explained, self.answers())
        else:
            reached = self.search.reached({n: self.q | m for n, m in self.choices.items()}, self.size, self.q)
            rest = self.answers().join(reached, "answer_id", "left_anti")
        rest = rest.select(F.lit(query_id).alias("query_id"), F.lit(last).alias("level"), F.lit(None).cast("string").alias("keyword"), "answer_id", "size", "tids", "masks")
        return own.select(cols).unionByName(rest.select(cols))

    def top_k(self, k: int, spread: int, criteria: frozenset[str] = ALL, cap: int | None = topk.CAP, kind: str = "linear") -> DataFrame:
        last = max(self.level.values(), default=0)
        shares = topk.quotas(k, spread, last, kind)
        if "dominance" not in criteria:
            pool = self.answers().select(F.lit("q").alias("query_id"), F.lit(1).alias("level"), F.lit(None).cast("string").alias("keyword"), "answer_id", "size", "tids")
            return topk.top_k(pool, [k], cap, diversity="diversity" in criteria, coverage=False)
        return topk.top_k(self.pools(), shares, cap, diversity="diversity" in criteria, coverage="coverage" in criteria)

    def show(self, picks: DataFrame, present: str = "explained") -> DataFrame:
        """Picks with their trees: as explained, or shrunken to the query's own answers."""
        trees = self.pools().select("answer_id", "size", "tids", "masks").dropDuplicates(["answer_id"])
        out = picks.join(trees, "answer_id")
        if present == "shrunken":
            own = self.explained().select("answer_id", "shrunken").dropDuplicates(["answer_id"])
            out = out.join(own, "answer_id", "left").withColumn("shown", F.coalesce(F.array_min("shrunken"), F.col("answer_id"))).drop("shrunken")
        return out.orderBy("rank")


def search(spark: SparkSession, sf_dir: str, catalog: Catalog, query, profile=None, k: int = 10, size: int = 3, spread: int = 3, strategy: str = "fused", relax: bool = False, present: str = "explained", criteria: frozenset[str] = ALL) -> DataFrame:
    """The k answers to show. profile: None, a Profile, a list of (context, better, worse), or a
    profile table."""
    if profile is None:
        own, criteria = Profile([]), frozenset({"relevance"})
    elif isinstance(profile, DataFrame):
        own = Profile.from_df(profile)
    else:
        own = profile if isinstance(profile, Profile) else Profile.from_list(profile)
    me = Personal(spark, sf_dir, catalog, frozenset(query), own, size, strategy, relax)
    if not me.level:
        return me.answers().orderBy("size", "answer_id").limit(k)
    return me.show(me.top_k(k, spread, criteria), present)


def measures(me: Personal, chosen: DataFrame) -> DataFrame:
    """One row: coverage, diversity, dominance and relevance of shown picks."""
    own = chosen.withColumn("own_level", dominance.own_level("masks", me.choices, me.level))
    last = max(me.level.values(), default=1)
    one = goodness.coverage(chosen, list(me.choices.values())).withColumn("_", F.lit(1))
    for part in (goodness.set_diversity(chosen), goodness.avg_dominance(own, last, "own_level"), goodness.avg_relevance(chosen, me.size)):
        one = one.join(part.withColumn("_", F.lit(1)), "_")
    return one.drop("_")
