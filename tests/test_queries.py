"""Every query with SQL against DuckDB at the smallest size, and the driver contract."""

import glob
import os

import duckdb
import pytest

import __spark_entry__
from prefsearch.queries import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for f in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f).split('.')[0]} AS SELECT * FROM '{f}'")
    return con


def plain(rows):
    return sorted((tuple(float(v) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v) for v in r) for r in rows), key=str)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_equals_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    result = duck.execute(ORACLES[name])
    assert sorted(d[0] for d in result.description) == columns
    order = sorted(range(len(columns)), key=lambda k: result.description[k][0])
    assert plain(tuple(r) for r in df.select(columns).collect()) == plain(tuple(r[k] for k in order) for r in result.fetchall())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES) - {"growth_joins"}))
def test_runs(spark, name):
    assert QUERIES[name](spark, SF).count() > 0


def test_growth_reproduces_the_published_trends(spark):
    from prefsearch.experiments import growth_table

    rows = {(r.x, r.s, r.method): r for r in growth_table(spark, SF, xs=(10, 6), sizes=(3, 4), n_choices=5, seeds=2).collect()}
    for x in (10.0, 6.0):
        for s in (3, 4):
            assert rows[x, s, "inherited"].joins_raw < rows[x, s, "independent"].joins_raw
        assert rows[x, 3, "independent"].joins_raw < rows[x, 4, "independent"].joins_raw
    assert rows[10.0, 4, "independent"].joins_raw < rows[6.0, 4, "independent"].joins_raw


def test_contract(spark):
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
    assert __spark_entry__.entry(spark).count() > 0


def test_experiments_hold_the_whole_grids(spark):
    from prefsearch.catalog import trade
    from prefsearch.experiments import PRUNING, pruning_table
    from prefsearch.operators.preferences import Profile
    from prefsearch.plans.search import Personal

    cells = {(r.m, r.k): r for r in QUERIES["greedy_against_exact"](spark, "/root/testdata/sf0.01").collect()}
    assert set(cells) == {(10, 4), (10, 8), (20, 4), (20, 8), (20, 12), (20, 16), *((30, k) for k in (4, 8, 12, 16, 20))}
    assert cells[30, 16].exact is None and cells[30, 16].greedy > 0
    rows = {(r.profile, r.w, r.s): r for r in pruning_table(spark, SF).collect()}
    assert {(p, w, s) for p in ("small", "large") for w in (6, 8, 10, 12) for s in (3, 4)} <= set(rows)
    q, words = ("medium", "building"), PRUNING["large"][:6]
    alone = Personal(spark, SF, trade(), frozenset(q), Profile.from_list([(q, w, words[2]) for w in words if w != words[2]]), 4)
    assert (rows["large", 6, 4].plain, rows["large", 6, 4].explained) == (alone.answers().count(), alone.explained_answers().count())
