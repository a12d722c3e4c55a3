"""The tables of queries and oracles, and SQL pieces that several oracles share."""

from __future__ import annotations

from collections.abc import Callable
from decimal import Decimal

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable:
    """Register a query under ``name``, with its SQL where there is one."""

    def put(f: Callable) -> Callable:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


_ORDERS = "FROM lineitem JOIN part ON l_partkey = p_partkey"
_CUSTOMERS = f"{_ORDERS} JOIN orders ON l_orderkey = o_orderkey"
#: Distinct (tid, item) lines of every basket set.
LINES = {
    "cust_brand": f"SELECT DISTINCT o_custkey AS tid, p_brand AS item {_CUSTOMERS}",
    "cust_brandtype": f"SELECT DISTINCT o_custkey AS tid, p_brand || p_type AS item {_CUSTOMERS}",
    "order_brand": f"SELECT DISTINCT l_orderkey AS tid, p_brand AS item {_ORDERS}",
    "order_type": f"SELECT DISTINCT l_orderkey AS tid, p_type AS item {_ORDERS}",
    "order_brandtype": f"SELECT DISTINCT l_orderkey AS tid, p_brand || p_type AS item {_ORDERS}",
    "custhalf_part": "SELECT DISTINCT o_custkey * 2 + o_orderkey % 2 AS tid, l_partkey::VARCHAR AS item FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "doc_word": "SELECT DISTINCT doc_id AS tid, w AS item FROM (SELECT doc_id, unnest(string_split_regex(lower(text), '[^a-zà-ÿ]+')) AS w FROM documents) WHERE length(w) >= 3",
    "userday_event": "SELECT DISTINCT user_id * 100000 + date_diff('day', DATE '1970-01-01', ts::DATE) AS tid, event_type AS item FROM events",
}

_W = "('0x' || substr(md5({}), 1, 8))::BIGINT"


def _retail(where: str) -> str:
    """The experiments' baskets: items of falling popularity, and planted patterns."""
    n, u, p = (_W.format(f"tid || ':{x}'") for x in ("n", "' || j || '", "p"))
    return f"""SELECT DISTINCT tid, lpad(i::VARCHAR, 4, '0') AS item FROM (
  WITH t AS (SELECT o_orderkey AS tid FROM orders{where}),
  w AS (SELECT tid, unnest(generate_series(1, 15 + {n} % 11)) AS j FROM t),
  q AS (SELECT tid, p FROM (SELECT tid, {p} % 100 AS p FROM t) WHERE p < 46)
  SELECT tid, floor(-1000 * ln(({u} + 0.5) / 4294967296.0))::BIGINT % 5000 AS i FROM w
  UNION ALL SELECT tid, unnest(CASE WHEN p < 42 THEN [p // 3 * 20 + p % 3 * 5 + 1, p // 3 * 20 + (p + 1) % 3 * 5 + 1]
                                    ELSE [500 + 20 * (p - 42) + 1, 500 + 20 * (p - 42) + 6, 500 + 20 * (p - 42) + 11] END) FROM q)"""


LINES |= {"retail1": _retail(" WHERE o_orderkey % 3 < 2"), "retail2": _retail("")}


def tick_sql(tid: str = "tid", chunks: int = 8) -> str:
    """The interval of a basket id, of equal ones."""
    h = f"((((12345 + {tid} % 999983) % 2147483647 * 1000003 + 77 + 12345) % 2147483647) * 1000003 + {tid} % 1000003 + 12345) % 2147483647"
    return "1 + " + " + ".join(f"({h} >= {int((i + 1) / chunks * 2147483647)})::INTEGER" for i in range(chunks - 1))


def mined(name: str, min_support: str, k: int, strict: bool = False, lines: str | None = None) -> str:
    """WITH clause: b lines, d baskets, m threshold, ids, r lines of large items, l1..lk large sets as i1..ik."""
    ms = Decimal(min_support)
    den = 10 ** max(0, -ms.as_tuple().exponent)
    num = int(ms * den)
    least = f"(n * {num}) // {den} + 1" if strict else f"(n * {num} + {den - 1}) // {den}"
    parts = [
        f"b AS ({lines or LINES[name]})",
        "d AS (SELECT count(DISTINCT tid) AS n FROM b)",
        f"m AS (SELECT {least} AS mc FROM d)",
        "ids AS (SELECT item, row_number() OVER (ORDER BY item) AS id FROM (SELECT DISTINCT item FROM b))",
        "l1 AS (SELECT item AS i1, count(*) AS support FROM b GROUP BY 1 HAVING count(*) >= (SELECT mc FROM m))",
        "r AS (SELECT b.tid, b.item FROM b JOIN l1 ON b.item = l1.i1)",
        "h1 AS (SELECT tid, item AS i1 FROM r)",
    ]
    for j in range(2, k + 1):
        had = ", ".join(f"h.i{i}" for i in range(1, j))
        keys = ", ".join(f"i{i}" for i in range(1, j + 1))
        parts += [
            f"g{j} AS (SELECT h.tid, {had}, r.item AS i{j} FROM h{j - 1} h JOIN r ON h.tid = r.tid AND r.item > h.i{j - 1})",
            f"l{j} AS (SELECT {keys}, count(*) AS support FROM g{j} GROUP BY {keys} HAVING count(*) >= (SELECT mc FROM m))",
            f"h{j} AS (SELECT g{j}.* FROM g{j} SEMI JOIN l{j} USING ({keys}))",
        ]
    return "WITH " + ",\n".join(parts)


def label(k: int, prefix: str = "") -> str:
    return " || '|' || ".join(f"{prefix}i{i}" for i in range(1, k + 1))


def all_large(k: int) -> str:
    return " UNION ALL ".join(f"SELECT {j}::INTEGER AS k, {label(j)} AS label, support FROM l{j}" for j in range(1, k + 1))


def candidate_sql(k: int) -> str:
    """CTE c{k}: join of l{k-1} with itself and pruning."""
    if k == 2:
        return "c2 AS (SELECT a.i1, b.i1 AS i2, least(a.support, b.support) AS w FROM l1 a JOIN l1 b ON a.i1 < b.i1)"
    same = " AND ".join(f"a.i{i} = b.i{i}" for i in range(1, k - 1))
    keys = [f"a.i{i}" for i in range(1, k)] + [f"b.i{k - 1}"]
    checks, weights = [], ["a.support", "b.support"]
    joins = ""
    for out in range(k - 2):
        left = [x for i, x in enumerate(keys) if i != out]
        joins += f" JOIN l{k - 1} s{out} ON " + " AND ".join(f"s{out}.i{i + 1} = {x}" for i, x in enumerate(left))
        weights.append(f"s{out}.support")
    named = ", ".join(f"{x} AS i{i + 1}" for i, x in enumerate(keys))
    return f"c{k} AS (SELECT {named}, least({', '.join(weights)}) AS w FROM l{k - 1} a JOIN l{k - 1} b ON {same} AND a.i{k - 1} < b.i{k - 1}{joins})"


def slot_sql(ids: list[str], slots: int = 4096) -> str:
    """The portable hash of id expressions."""
    h = "0::BIGINT"
    for i in ids:
        h = f"(({h}) * 1000003 + {i} + 12345) % 2147483647"
    return f"({h}) % {slots}"
