"""Sequential patterns, level by level, and the library's for parity."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from evenmine.functions.durable import keep
from evenmine.operators.mine import min_count


def pairs(events: DataFrame, min_support: str) -> DataFrame:
    """(first_item, then_item, support) of events (tid, at, item): in how many sequences one item stands strictly before the other.

    It is enough to hold an item's first time against another's last, so every
    sequence gives each pair at most once and no join on all its events is needed.
    """
    span = events.groupBy("tid", "item").agg(F.min("at").alias("first"), F.max("at").alias("last"))
    total = span.select("tid").distinct().count()
    whole = span.groupBy("tid").agg(F.collect_list(F.struct("item", "first", "last")).alias("x"))
    left = whole.select("x", F.explode("x").alias("a"))
    both = left.select("a", F.explode("x").alias("b")).where(F.col("a.first") < F.col("b.last"))
    counted = both.groupBy(F.col("a.item").alias("first_item"), F.col("b.item").alias("then_item")).agg(F.count("*").alias("support"))
    return counted.where(F.col("support") >= min_count(min_support, total))


def levelwise(events: DataFrame, min_support: str, max_length: int | None = None) -> DataFrame:
    """(k, pattern, support) of events (tid, at, item): in how many sequences a pattern's items stand one strictly after the other.

    A sequence carries, for every large pattern it holds, the earliest time at which the
    pattern can end; only that needs extending, by large items that come later.
    """
    whole = events.where(F.col("tid").isNotNull() & F.col("at").isNotNull() & F.col("item").isNotNull()).select("tid", "at", "item").distinct()
    whole = keep(whole, "events")
    bound = min_count(min_support, whole.select("tid").distinct().count())
    held = whole.groupBy("tid", "item").agg(F.min("at").alias("end")).select("tid", F.array("item").alias("pattern"), "end")
    out, k, rows = None, 0, None
    while max_length is None or k < max_length:
        k += 1
        held = keep(held, f"held{k}")
        large = keep(held.groupBy("pattern").agg(F.count("*").alias("support")).where(F.col("support") >= bound), f"patterns{k}")
        level = large.select(F.lit(k).alias("k"), "pattern", "support")
        out = level if out is None else out.union(level)
        if large.isEmpty():
            break
        if rows is None:
            rows = keep(whole.join(large.select(F.col("pattern")[0].alias("item")), "item", "left_semi"), "large-events")
        longer = held.join(large.select("pattern"), "pattern", "left_semi").join(rows, "tid").where(F.col("at") > F.col("end"))
        held = longer.groupBy("tid", F.concat("pattern", F.array("item")).alias("pattern")).agg(F.min("at").alias("end"))
    return out


def library_pairs(events: DataFrame, min_support: float) -> DataFrame:
    from pyspark.ml.fpm import PrefixSpan

    each = events.groupBy("tid", "at").agg(F.array_sort(F.collect_set("item")).alias("set"))
    ordered = each.groupBy("tid").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "set"))), lambda x: x["set"]).alias("sequence"))
    found = PrefixSpan(minSupport=min_support, maxPatternLength=2, sequenceCol="sequence").findFrequentSequentialPatterns(ordered)
    two = found.where((F.size("sequence") == 2))
    return two.select(F.col("sequence")[0][0].alias("first_item"), F.col("sequence")[1][0].alias("then_item"), F.col("freq").alias("support"))


def next_in_order(rows: DataFrame, key: str, order: str, value: str) -> DataFrame:
    """(key, order, value, next_value): each row's follower within its sequence."""
    return rows.select(key, order, value, F.lead(value).over(Window.partitionBy(key).orderBy(order)).alias("next_value"))
