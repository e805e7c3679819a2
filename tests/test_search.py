"""All strategies against a literal enumeration of tuple trees on a small database."""

import itertools

import pytest
from pyspark.sql import functions as F

from prefsearch.catalog import Catalog, ForeignKey, Relation, SchemaGraph
from prefsearch.operators import dominance
from prefsearch.operators.preferences import Profile, local_closure
from prefsearch.plans.evaluate import TooManyAnswers
from prefsearch.plans.search import STRATEGIES, Personal, measures, search

#: title(id, name, genre, year, maker), cast(title_id, person_id), person(id, name, gender, born)
TITLES = [(1, "Night Rain", "crime", 1992, "Vale"), (2, "Glass Road", "crime", 1996, "Moss"), (3, "Iron Lake", "crime", 1995, "Vale"), (4, "Salt Wind", "comedy", 1996, "Reed"), (5, "Crime Song", "comedy", 1992, "Reed"), (6, "Pale Sun", "crime", 2001, None)]
CAST = [(1, 1), (2, 2), (2, 3), (3, 2), (4, 1), (5, 3), (5, 2), (6, 4)]
PERSONS = [(1, "Ada Finch", "f", 1958), (2, "Bo Crane", "m", 1963), (3, "Cy Moss", "m", 1960), (4, "Di Vale", "f", 1971)]


def catalog():
    made = {
        "title": (TITLES, "id long, name string, genre string, year int, maker string"),
        "casting": (CAST, "title_id long, person_id long"),
        "person": (PERSONS, "pid long, pname string, gender string, born int"),
    }
    load = lambda n: lambda spark, _: spark.createDataFrame(*made[n])
    rels = [
        Relation("title", "id", ("name", "genre", "cast(year as string)", "maker"), derive=load("title")),
        Relation("casting", "concat_ws('/', title_id, person_id)", (), derive=load("casting")),
        Relation("person", "pid", ("pname", "gender", "cast(born as string)"), derive=load("person")),
    ]
    keys = [ForeignKey("casting", "title_id", "title", "id"), ForeignKey("casting", "person_id", "person", "pid")]
    return Catalog({r.name: r for r in rels}, SchemaGraph([r.name for r in rels], keys))


def tuples():
    words = lambda *xs: {w.lower() for x in xs if x is not None for w in str(x).split()}
    out = {f"title:{t[0]}": words(*t[1:]) for t in TITLES}
    out |= {f"casting:{a}/{b}": set() for a, b in CAST}
    out |= {f"person:{p[0]}": words(*p[1:]) for p in PERSONS}
    links = {frozenset((f"casting:{a}/{b}", f"title:{a}")) for a, b in CAST} | {frozenset((f"casting:{a}/{b}", f"person:{b}")) for a, b in CAST}
    return out, links


def literal(need, size):
    """Answers by the definitions: connected sets (all trees here), covering, no tuple removable."""
    held, links = tuples()
    near = {t: {next(iter(x - {t})) for x in links if t in x} for t in held}
    layer = {frozenset([t]) for t in held}
    found = set(layer)
    for _ in range(size - 1):
        layer = {s | {n} for s in layer for t in s for n in near[t] if n not in s}
        found |= layer
    out = set()
    for s in found:
        edges = [x for x in links if x <= s]
        if len(edges) != len(s) - 1:
            continue  # not a tree
        cover = lambda ts: need <= set().union(*(held[t] for t in ts)) if ts else False
        leaves = [t for t in s if sum(t in e for e in edges) <= 1]
        if cover(s) and not any(len(s) > 1 and cover(s - {t}) for t in leaves):
            out.add("|".join(sorted(s)))
    return out


PROFILE = [("crime", "finch", "crane"), ("crime", "moss", "crane"), ("crime", "vale", "1996"), ("crime", "1992", "1996"), ("crime", "nowhere", "1996")]


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_against_the_definitions(spark, strategy):
    me = Personal(spark, "", catalog(), frozenset({"crime"}), Profile.from_list(PROFILE), 5, strategy)
    assert {r.answer_id for r in me.answers().collect()} == literal({"crime"}, 5)
    rows = me.explained().collect()
    for w in me.choices:
        got = [r.answer_id for r in rows if r.keyword == w]
        assert len(got) == len(set(got)) and set(got) == literal({"crime", w}, 5), w
    held, _ = tuples()
    for r in rows:
        words = set().union(*(held[t] for t in r.tids))
        assert r.own_level == min(me.level[w] for w in me.choices if w in words)
        assert set(r.choices) == {w for w in me.choices if w in words}
        own = literal({"crime"}, 5)
        assert set(r.shrunken) == {a for a in own if set(a.split("|")) <= set(r.tids)} and len(r.shrunken) == 1


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_two_keywords_and_composites(spark, strategy):
    profile = Profile.from_list([(("crime", "crane"), ("moss", "1996"), ("vale", "1995"))])
    me = Personal(spark, "", catalog(), frozenset({"crime", "crane"}), profile, 5, strategy)
    assert {r.answer_id for r in me.answers().collect()} == literal({"crime", "crane"}, 5)
    rows = me.explained().collect()
    for name, words in (("1996+moss", {"1996", "moss"}), ("1995+vale", {"1995", "vale"})):
        assert {r.answer_id for r in rows if r.keyword == name} == literal({"crime", "crane"} | words, 5)


def test_order_theorems(spark):
    me = Personal(spark, "", catalog(), frozenset({"crime"}), Profile.from_list(PROFILE), 5)
    explained = me.explained().cache()
    level = {r.answer_id: r.level for r in me.projected().collect()}
    pairs = {(r.winner, r.loser) for r in dominance.indirectly_dominates(explained, me.answers(), me.closed).collect()}
    reached = {a for a, n in level.items() if n is not None}
    for a, b in itertools.permutations(level, 2):
        if level[a] is not None and level[b] is not None and level[a] < level[b]:
            assert (a, b) in pairs  # the lower level dominates, perhaps mutually
        if a in reached and b not in reached:
            assert (a, b) in pairs and (b, a) not in pairs
    assert {r.answer_id for r in dominance.leftovers(explained, me.answers()).collect()} == set(level) - reached
    direct = {(r.winner, r.loser) for r in dominance.directly_dominates(me.explained_answers(), me.closed).collect()}
    own = {r.answer_id: r.own_level for r in explained.collect()}
    for a, b in itertools.permutations(own, 2):
        if own[a] < own[b]:
            assert (a, b) in direct
    explained.unpersist()


def test_dominance_of_the_chain_example(spark):
    closed = [(next(iter(a)), next(iter(b))) for a, b in local_closure([(frozenset([x]), frozenset([y])) for x, y in ("12", "23", "42")])]
    trees = spark.createDataFrame([("t1", ["1", "3"]), ("t2", ["2"]), ("t3", ["4"]), ("t4", [])], "answer_id string, choices array<string>")
    got = {(r.first, r.second): r.relation for r in dominance.compare(trees, closed).collect()}
    assert got == {("t1", "t2"): "first", ("t1", "t3"): "equal", ("t1", "t4"): "first", ("t2", "t3"): "second", ("t2", "t4"): "first", ("t3", "t4"): "first"}
    none = trees.where("size(choices) = 0").unionByName(spark.createDataFrame([("t5", [])], "answer_id string, choices array<string>"))
    assert [r.relation for r in dominance.compare(none, closed).collect()] == ["incomparable"]


def test_search_end_to_end(spark):
    own = Profile.from_list(PROFILE)
    plain = search(spark, "", catalog(), ["crime"], None, 3, 3).collect()
    assert len(plain) == 3 and all(r["size"] == 1 for r in plain)
    best = search(spark, "", catalog(), ["crime"], own, 6, 5, 2).collect()
    assert [r["rank"] for r in best] == list(range(1, 7)) and best[0].level == 1
    shrunk = search(spark, "", catalog(), ["crime"], PROFILE, 4, 5, 2, present="shrunken").collect()
    assert all(r.shown in literal({"crime"}, 5) for r in shrunk)
    stored = search(spark, "", catalog(), ["crime"], own.to_df(spark), 4, 5, 2)
    assert stored.count() == 4
    relaxed = search(spark, "", catalog(), ["crime", "crane"], own, 3, 5, relax=True)
    assert relaxed.where("level = 1").count() >= 1
    me = Personal(spark, "", catalog(), frozenset({"crime"}), own, 5)
    row = measures(me, me.show(me.top_k(5, 2))).first()
    assert 0 <= row.coverage <= 1 and 0 <= row.diversity <= 1 and 0 <= row.dominance <= 1
    assert search(spark, "", catalog(), ["nothinghere"], own, 3, 3).count() == 0


def test_levels_limit_and_guard(spark):
    me = Personal(spark, "", catalog(), frozenset({"crime"}), Profile.from_list(PROFILE), 5)
    first = {r.keyword for r in me.explained(up_to_level=1).select("keyword").distinct().collect()}
    assert first <= {w for w, n in me.level.items() if n == 1}
    with pytest.raises(TooManyAnswers):
        Personal(spark, "", catalog(), frozenset({"crime"}), Profile.from_list(PROFILE), 5, most_answers=1).explained().count()


def test_modes(spark):
    me = Personal(spark, "", catalog(), frozenset({"night rain"}), Profile([]), 1, modes={"night rain": "phrase"})
    assert [r.answer_id for r in me.answers().collect()] == ["title:1"]
    me = Personal(spark, "", catalog(), frozenset({"glass road"}), Profile([]), 1, modes={"glass road": "value"})
    assert [r.answer_id for r in me.answers().collect()] == ["title:2"]


def test_plans_stay_in_the_engine(spark):
    me = Personal(spark, "/root/testdata/sf0.01", __import__("prefsearch.catalog", fromlist=["x"]).trade(), frozenset({"building"}), Profile.from_list([("building", "nation_3", "asia")]), 3)
    plan = me.explained()._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Cartesian" not in plan and "ArrowEval" not in plan
    assert F is not None
