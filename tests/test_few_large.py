"""Tables on which few sets are large: a pass that finds none is a result, not an error."""

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from tests.test_oracles import ORACLES, QUERIES, rows


@pytest.fixture(scope="module")
def few(tmp_path_factory):
    """Ten customers with an order each. By brand, one pair is large at half support and no triple; by brand and type, no pair at all."""
    at = tmp_path_factory.mktemp("few")
    bought = [[0, 1, 2 + c % 2] if c < 6 else [0, 4 + c] for c in range(10)]
    orders = 5000
    lines = [(c, p) for c, ps in enumerate(bought) for p in ps] + [(o, 100 + o) for o in range(10, orders)]
    pq.write_table(pa.table({"p_partkey": [*range(14), *range(110, 100 + orders)], "p_brand": [f"Brand#{i}" for i in range(14)] + ["Brand#0"] * (orders - 10), "p_type": [f"T{i}" for i in range(14)] + [f"S{i}" for i in range(orders - 10)]}), at / "part.parquet")
    pq.write_table(pa.table({"o_orderkey": [*range(orders)], "o_custkey": [o % 10 for o in range(orders)]}), at / "orders.parquet")
    pq.write_table(pa.table({"l_orderkey": [o for o, _ in lines], "l_partkey": [p for _, p in lines]}), at / "lineitem.parquet")
    return str(at)


@pytest.mark.parametrize("name", ["m10_large2", "m10_large3", "m08_prune", "o19_semi_join", "m12_pass_table"])
def test_no_large_set_of_a_size(spark, few, name):
    c = duckdb.connect()
    for t in ("part", "orders", "lineitem"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{few}/{t}.parquet'")
    df = QUERIES[name](spark, few)
    expected = c.sql(ORACLES[name])
    assert sorted(df.columns) == sorted(expected.columns)
    assert rows(df.columns, df.collect()) == rows(expected.columns, expected.fetchall())
