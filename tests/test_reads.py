"""Queries whose figures come from a given table change with it."""

import duckdb
import pytest

from tests.conftest import SF
from tests.test_oracles import QUERIES


@pytest.fixture(scope="module")
def lopsided(tmp_path_factory):
    """The tables, with only those orders that the placements give to their first and third lanes (and, with idle lanes, to the first)."""
    at = tmp_path_factory.mktemp("lopsided")
    for t in ("orders", "lineitem"):
        key = f"{t[0] if t == 'orders' else 'l'}_orderkey"
        duckdb.sql(f"COPY (SELECT * FROM '{SF}/{t}.parquet' WHERE {key} % 24 IN (0, 6, 10)) TO '{at}/{t}.parquet'")
    return str(at)


@pytest.mark.parametrize("name", ["c02_elapsed", "c04_trace", "c07_weight_trace", "c08_moves_trace", "c18_read_done", "m32_rate_change", "o63_apply_in_pandas", "w10_scaleup", "w11_idle_times"])
def test_modelled_runs_follow_the_orders(spark, lopsided, name):
    whole, few = (sorted(map(tuple, QUERIES[name](spark, d).collect())) for d in (SF, lopsided))
    assert whole and few and whole != few


def test_python_source_reads_the_lines(spark, lopsided):
    found = [tuple(r) for r in QUERIES["o10_python_source"](spark, lopsided).collect()]
    assert sorted(found) == sorted(duckdb.sql(f"SELECT DISTINCT l_orderkey, l_partkey % 50 FROM '{lopsided}/lineitem.parquet'").fetchall())


def test_inspected_plan_is_run(spark):
    found = {r["what"]: r["value"] for r in QUERIES["o70_inspect"](spark, SF).collect()}
    count = lambda q: duckdb.sql(f"SELECT count(*) FROM {q}").fetchall()[0][0]
    assert int(found["rows read"]) == sum(count(f"'{SF}/{t}.parquet'") for t in ("lineitem", "part", "orders"))
    assert int(found["rows"]) == count(f"(SELECT DISTINCT o_custkey, p_brand FROM '{SF}/lineitem.parquet' JOIN '{SF}/part.parquet' ON l_partkey = p_partkey JOIN '{SF}/orders.parquet' ON l_orderkey = o_orderkey)")
