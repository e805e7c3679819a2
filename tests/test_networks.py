import itertools
import random
from collections import Counter

import pytest

from prefsearch.experiments import growth_run
from prefsearch.catalog import trade
from prefsearch.plans.networks import GrowthStats, Network, grow, grow_independent, grow_inherited, schema_trees

GRAPH = trade().graph


def full(bits):
    return {r: frozenset(range(1 << bits)) for r in GRAPH.relations}


def names(nets):
    return {n.canonical() for n in nets}


def test_schema_trees():
    assert Counter(n.size for n in schema_trees(GRAPH, 5)) == {1: 7, 2: 7, 3: 16, 4: 36, 5: 96}


@pytest.mark.parametrize(("bits", "size", "count"), [(1, 3, 7), (2, 3, 46), (2, 4, 86), (3, 3, 541)])
def test_minimal_networks(bits, size, count):
    need = (1 << bits) - 1
    by_start = [names(grow(GRAPH, full(bits), need, size, start=1 << b)) for b in range(bits)]
    assert all(x == by_start[0] and len(x) == count for x in by_start)
    brute = set()
    for shape in schema_trees(GRAPH, size):
        for masks in itertools.product(range(1 << bits), repeat=shape.size):
            net = shape.relabelled(masks)
            if net.minimal(need):
                brute.add(net.canonical())
    assert by_start[0] == brute


def test_published_rule_misses_networks():
    """The literal expansion rule loses trees whose inner node repeats a keyword."""
    found = grow(GRAPH, full(3), 7, 3, mode="paper")
    assert len(found) == 441 and names(found) < names(grow(GRAPH, full(3), 7, 3))
    assert len(grow(GRAPH, full(2), 3, 3, mode="paper")) == 46


def sparse(seed, bits=5):
    rnd = random.Random(seed)
    return {r: frozenset([0, *(m for m in range(1, 1 << bits) if rnd.random() < 0.12)]) for r in GRAPH.relations}


@pytest.mark.parametrize("seed", range(6))
def test_inherited_equals_independent(seed):
    groups = sparse(seed)
    choices = [4, 8, 16, 4 | 8, 8 | 16]
    a, b = GrowthStats(), GrowthStats()
    one = grow_independent(GRAPH, groups, 3, choices, 4, a)
    two = grow_inherited(GRAPH, groups, 3, choices, 4, b)
    assert {w: names(n) for w, n in one.items()} == {w: names(n) for w, n in two.items()}
    assert b.joins < a.joins


def test_empty_groups_and_keys():
    groups = {r: frozenset([0]) for r in GRAPH.relations}
    assert grow(GRAPH, groups, 1, 4) == [] and grow(GRAPH, {}, 1, 3) == []
    orders = next(k for k in GRAPH.keys if k.child == "orders")
    twice = Network((("orders", 1), ("customer", 0), ("customer", 2)), ((0, 1, orders), (0, 2, orders)))
    assert twice.breaks_key() and not Network((("orders", 1), ("customer", 2)), ((0, 1, orders),)).breaks_key()


def test_leaf_with_repeated_keyword_is_droppable():
    fk = next(k for k in GRAPH.keys if k.child == "customer")
    assert not Network((("customer", 1), ("nation", 1)), ((0, 1, fk),)).minimal(1)
    assert not Network((("customer", 1), ("nation", 0)), ((0, 1, fk),)).minimal(1)
    assert Network((("customer", 1), ("nation", 2)), ((0, 1, fk),)).minimal(3)
    assert Network((("customer", 1 | 8), ("nation", 2 | 4)), ((0, 1, fk),)).minimal(3)  # other bits do not matter


def test_growth_on_planted_keywords_follows_the_published_trends():
    rows = {"region": 5, "nation": 25, "supplier": 1000, "customer": 15000, "part": 20000, "orders": 150000, "lineitem": 600000}
    joins = {}
    for x in (10, 6):
        runs = [growth_run(rows, x, 3, 3, 10, seed, "paper") for seed in range(20)]
        joins[x] = [sum(r[k][3] for r in runs) for k in (0, 1)]
    assert joins[6][0] > 1.4 * joins[10][0] and joins[6][1] > 1.4 * joins[10][1]
    assert all(0.15 < shared / alone < 0.25 for alone, shared in joins.values())
