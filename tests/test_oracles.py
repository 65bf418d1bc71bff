"""Every query of the core with SQL, on the smallest tables."""

import math
import os

import duckdb
import pytest

from corrjoin.plans import method_queries, operator_queries
from corrjoin.sources.tables import SCHEMAS

QUERIES = {**method_queries.QUERIES, **operator_queries.QUERIES}
ORACLES = {**method_queries.ORACLES, **operator_queries.ORACLES}


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in SCHEMAS:
        p = f"{sf}/{t}.parquet"
        c.sql(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return c


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 9) + 0.0
    if isinstance(v, (list, tuple)):
        return tuple(plain(x) for x in v)
    return v


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_its_sql(spark, sf, con, name):
    df = QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted(repr(tuple(plain(x) for x in row)) for row in df.select(*columns).collect())
    want = con.sql(ORACLES[name])
    assert sorted(want.columns) == columns
    assert got == sorted(repr(tuple(plain(x) for x in row)) for row in want.select(*[f'"{c}"' for c in columns]).fetchall())


#: Sweeps over many runs; the bench and the driver run them.
LONG = {"pruning_grid", "comm_sensitivity_eps", "comm_sensitivity_parallelism", "comm_sensitivity_h", "latency_sensitivity_eps", "latency_sensitivity_parallelism", "latency_sensitivity_h", "peak_capacity"}
#: Held against a plain walk through the method in test_walk.py.
WALKED = {"greedy_groups", "udtf_greedy_groups", "group_tuples", "group_pair_prune", "verdict_counts", "recalled_pairs", "cost_model_counters", "pruning_power", "comm_cost_all_methods", "lsh_pairs"}
#: Few series match on the smallest tables.
MAY_BE_EMPTY = {"nation_month_pairs"}


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES) - LONG - WALKED))
def test_query_without_sql_gives_rows(spark, sf, name):
    """Rows without nulls; what they hold is tested where the method is (test_units, test_whole, test_walk)."""
    rows = QUERIES[name](spark, sf).collect()
    assert rows or name in MAY_BE_EMPTY
    assert all(v is not None for r in rows for v in r) or name == "exact_vs_greedy"


def test_entry_and_guard(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["i", "j", "rho"]
    assert set(e.oracle_sql()) <= set(e.queries())
