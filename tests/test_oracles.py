"""Every query that has an SQL twin gives its rows, on the smallest tables."""

import math

import pytest

import __spark_entry__ as entry
from tests.conftest import SF

ORACLES = entry.oracle_sql()
QUERIES = entry.queries()
#: The costly adaptive runs are covered one by one in test_runs.
SLOW = {n for n in ORACLES if n[0] == "w" and n not in ("w1_layout", "w2_layout", "w3_lanes", "w5_ds1_none", "w9_ds2_both")}
NAMES = sorted(n for n in ORACLES if n not in SLOW and not n.startswith(("op", "pipeline")))


def plain(v):
    import datetime
    import decimal

    if v is None or (isinstance(v, float) and math.isnan(v)):
        return "null"
    if isinstance(v, (float, decimal.Decimal)):
        return f"{float(v):.5f}"
    if isinstance(v, bool):
        return str(v)
    if isinstance(v, int):
        return f"{float(v):.5f}"
    if isinstance(v, datetime.datetime):
        return str(v.date()) if v.time() == datetime.time() else str(v)
    return str(v)


def rows(columns, table):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted([tuple(plain(r[i]) for i in order) for r in table])


@pytest.mark.parametrize("name", NAMES)
def test_query_matches_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    expected = duck.sql(ORACLES[name])
    assert sorted(df.columns) == sorted(expected.columns)
    assert rows(df.columns, df.collect()) == rows(expected.columns, expected.fetchall())


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0


def test_every_oracle_has_a_query():
    assert set(ORACLES) <= set(QUERIES)
