"""Baskets: an identifier with a sorted set of item ids."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmine.functions.durable import small
from evenmine.sources import synth
from evenmine.sources.tables import table

#: Items up to which baskets are cut to large items by an array in the plan.
LITERAL_ITEMS = 5_000


def _order_lines(spark: SparkSession, sf_dir: str, item) -> DataFrame:
    part = table(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type")
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey")
    return lines.join(part, lines["l_partkey"] == part["p_partkey"]).select(F.col("l_orderkey").alias("tid"), item.alias("item"))


def _by_customer(spark: SparkSession, sf_dir: str, item) -> DataFrame:
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    lines = _order_lines(spark, sf_dir, item)
    return lines.join(orders, lines["tid"] == orders["o_orderkey"]).select(F.col("o_custkey").alias("tid"), "item")


def lines_of(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Distinct (tid, item) lines of one of the named basket sets."""
    brand, kind = F.col("p_brand"), F.col("p_type")
    if name == "cust_brand":
        raw = _by_customer(spark, sf_dir, brand)
    elif name == "cust_brandtype":
        raw = _by_customer(spark, sf_dir, F.concat(brand, kind))
    elif name == "order_brand":
        raw = _order_lines(spark, sf_dir, brand)
    elif name == "order_type":
        raw = _order_lines(spark, sf_dir, kind)
    elif name == "order_brandtype":
        raw = _order_lines(spark, sf_dir, F.concat(brand, kind))
    elif name == "custhalf_part":
        orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
        raw = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        raw = raw.select((F.col("o_custkey") * 2 + F.col("o_orderkey") % 2).alias("tid"), F.col("l_partkey").cast("string").alias("item"))
    elif name == "doc_word":
        words = F.explode(F.split(F.lower("text"), "[^a-zà-ÿ]+"))
        raw = table(spark, sf_dir, "documents", "doc_id", "text").select(F.col("doc_id").alias("tid"), words.alias("item")).where(F.char_length("item") >= 3)
    elif name == "userday_event":
        day = F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).cast("long")
        raw = table(spark, sf_dir, "events", "user_id", "ts", "event_type").select((F.col("user_id") * 100_000 + day).alias("tid"), F.col("event_type").alias("item"))
    elif name in ("retail1", "retail2"):
        orders = table(spark, sf_dir, "orders", "o_orderkey").select(F.col("o_orderkey").alias("tid"))
        return synth.retail(orders.where(F.col("tid") % 3 < 2) if name == "retail1" else orders)
    else:
        raise ValueError(f"no basket set {name!r}")
    return distinct_lines(raw)


def distinct_lines(raw: DataFrame) -> DataFrame:
    """Lines with an id and an item, each once: a basket is a set."""
    return raw.where(F.col("tid").isNotNull() & F.col("item").isNotNull()).select("tid", "item").distinct()


def build(lines: DataFrame, names: DataFrame, headers: DataFrame | None = None, how: str = "inner") -> DataFrame:
    """(tid, items) with ids ascending. With ``headers`` (tid), ids without a line become empty baskets;
    joined ``left``, so do those of which no item has a name."""
    ids = names.select(F.col("item_key").alias("item"), "item_id")
    grouped = lines.join(small(ids), "item", how).groupBy("tid").agg(F.array_sort(F.collect_set("item_id")).alias("items"))
    if headers is None:
        return grouped
    return headers.select("tid").distinct().join(grouped, "tid", "left").select("tid", F.coalesce("items", F.array().cast("array<int>")).alias("items"))


def restrict(baskets: DataFrame, large_items: DataFrame, n_items: int | None = None) -> DataFrame:
    """Baskets cut to the given items before anything is generated from them; other columns stay."""
    n = large_items.count() if n_items is None else n_items
    others = [c for c in baskets.columns if c != "items"]
    if n <= LITERAL_ITEMS:
        ids = sorted(r[0] for r in large_items.select("item_id").collect())
        return baskets.select(*others, F.array_intersect("items", F.expr(f"array({','.join(map(str, ids))})").cast("array<int>")).alias("items"))
    each = baskets.select(*others, F.explode("items").alias("item_id")).join(small(large_items.select("item_id"), n), "item_id", "left_semi")
    return each.groupBy(*others).agg(F.array_sort(F.collect_list("item_id")).alias("items"))


def by_layout(baskets: DataFrame, layout: str, lanes: int = 4, tid: str = "tid") -> DataFrame:
    """``baskets`` with the lane that holds each one, by a placement rule."""
    m8, m12 = F.pmod(F.col(tid), F.lit(8)), F.pmod(F.col(tid), F.lit(12))
    rules = {
        "set1": F.when(m8 <= 3, 1).when(m8 <= 5, 2).when(m8 == 6, 3).otherwise(4),
        "set2": F.when(m12 <= 7, 1).when(m12 <= 9, 2).when(m12 == 10, 3).otherwise(4),
        "idle": F.pmod(F.col(tid), F.lit(2)) + 1,
        "idle8": m8 + 1,
        # Units of four lanes, each with its own copy of the baskets: the last two digits tell the copy.
        "units": 4 * (F.col(tid) % 100) + F.when(F.floor(F.col(tid) / 100) % 8 <= 3, 1).when(F.floor(F.col(tid) / 100) % 8 <= 5, 2).when(F.floor(F.col(tid) / 100) % 8 == 6, 3).otherwise(4),
        "even": F.pmod(F.col(tid), F.lit(lanes)) + 1,
    }
    return baskets.withColumn("lane", rules[layout].cast("int"))
