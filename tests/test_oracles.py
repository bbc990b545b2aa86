"""Every query of the engine against its DuckDB oracle on the smallest tables."""

import glob
import os

import duckdb
import pytest

from graphagg import registry

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return c


def shown(v):
    return repr(round(v, 6) + 0.0) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(registry.queries()))
def test_query(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(shown(r[c]) for c in cols) for r in df.collect())
    assert got
    if name in registry.oracle_sql():
        r = duck.sql(registry.oracle_sql()[name])
        assert sorted(r.columns) == cols
        at = [r.columns.index(c) for c in cols]
        assert got == sorted(tuple(shown(x[i]) for i in at) for x in r.fetchall())


@pytest.mark.parametrize("name", ["c1_script_while", "c2_recursive_cte", "m7_aggregate_evaluations"])
def test_results_come_from_tables(spark, name):
    query = registry.queries()[name]
    assert query(spark, SF).collect() != query(spark, "/root/testdata/sf0.01").collect()
