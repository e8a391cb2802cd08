"""Every registered query of the engine against its SQL, on the smallest tables that hold all cases."""

import os

import duckdb
import pytest

from pairjoin.plans.queries import ORACLES, QUERIES

SF = "/root/testdata/sf0.01"
#: Sweeps take minutes; tests/test_workloads.py runs their parts. The methods' rows are checked by tests/test_assignment.py, a few of them here.
CHOSEN = [n for n in QUERIES if n in ORACLES and not n.startswith(("pairs_", "cap_", "points_", "w"))] + ["win_rank", "win_fill", "w9_optimal_answers", "pairs_hybrid", "pairs_kdeep", "pairs_uni_zipf", "pairs_emb2", "pairs_file_ring", "cap_both_sides", "points_part_gau", "points_orders_zipf", "pairs_by_nation"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("set timezone = 'UTC'")
    for name in os.listdir(SF):
        con.execute(f"create view {name.removesuffix('.parquet')} as select * from '{SF}/{name}'")
    return con


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    return list(v) if isinstance(v, (list, tuple)) else v


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, duck, name):
    got = QUERIES[name](spark, SF)
    want = duck.sql(ORACLES[name])
    assert sorted(got.columns) == sorted(want.columns)
    order = [want.columns.index(c) for c in got.columns]
    key = lambda r: str([plain(v) for v in r])
    assert sorted(key(tuple(r)) for r in got.collect()) == sorted(key([r[i] for i in order]) for r in want.fetchall())


def test_entry_and_names():
    import __spark_entry__ as entry

    assert set(ORACLES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())
