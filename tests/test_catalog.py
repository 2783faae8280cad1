"""Every catalog query with SQL against DuckDB on the smallest tables; the others must give rows."""

import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from routed_sketch import catalog

# spread over the run: SLOW ones only on request, they take seconds each on the smallest tables too
SLOW = {"appendix_charge", "fig8_skew_sweep", "fig10a_query_cost", "fig5b_mix", "fig5c_mix", "fig9b_coalesce", "x04_f_sweep", "agg_pivot_are", "fig10b_query_cost", "fig7_rate_sweep"}
NAMES = sorted(n for n in catalog.queries() if n not in SLOW or os.environ.get("ALL_QUERIES"))


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in os.listdir(sf):
        con.sql(f"CREATE VIEW {t.split('.')[0]} AS SELECT * FROM '{sf}/{t}'")
    return con


def plain(v):
    if v is None or v is pd.NA or (isinstance(v, float) and v != v):
        return None
    if isinstance(v, (bool, str)):
        return v
    try:
        x = float(v)
    except (TypeError, ValueError):
        return str(v)
    return int(x) if x == int(x) else round(x, 6)


def rows(df, columns):
    return sorted(repr([plain(v) for v in r]) for r in df[columns].astype(object).itertuples(index=False, name=None))


@pytest.mark.parametrize("name", NAMES)
def test_query(spark, sf, duck, name):
    got = catalog.queries()[name](spark, sf).toPandas()
    sql = catalog.oracle_sql().get(name)
    if sql is None:
        assert len(got)
        return
    want = duck.sql(sql).df()
    assert sorted(got.columns) == sorted(want.columns)
    columns = sorted(got.columns)
    assert rows(got, columns) == rows(want, columns)


def test_entry(spark):
    out = entry.entry(spark)
    assert out.columns == ["key", "est", "truth", "abs_error"] and out.where("est < truth").isEmpty() and not out.isEmpty()
    assert set(entry.oracle_sql()) <= set(entry.queries())
