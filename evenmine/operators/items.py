"""Item dictionary: ids in the order of the item keys, with support counts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from evenmine.functions.durable import keep

#: Items up to which ids come from one global window.
GLOBAL_IDS = 1_000_000


def dictionary(lines: DataFrame, limit: int = GLOBAL_IDS) -> DataFrame:
    """(item_id, item_key, support) of distinct lines (tid, item); ids are dense and start at 1."""
    counted = keep(lines.groupBy("item").agg(F.count("*").alias("support")).withColumnRenamed("item", "item_key"), "items")
    if counted.count() <= limit:
        return counted.select(F.row_number().over(Window.orderBy("item_key")).alias("item_id"), "item_key", "support")
    return ranged_ids(counted)


def ranged_ids(counted: DataFrame, parts: int = 200) -> DataFrame:
    """The same ids without a global window: ranges of keys are numbered apart and shifted by what lies before them."""
    ranged = keep(counted.repartitionByRange(parts, "item_key").withColumn("_part", F.spark_partition_id()), "ranges")
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    shift = ranged.groupBy("_part").agg(F.count("*").alias("_n")).select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_shift"))
    local = F.row_number().over(Window.partitionBy("_part").orderBy("item_key"))
    return ranged.join(F.broadcast(shift), "_part").select((local + F.col("_shift")).cast("int").alias("item_id"), "item_key", "support")


def with_labels(itemsets: DataFrame, names: DataFrame, column: str = "itemset", label: str = "label") -> DataFrame:
    """``itemsets`` with the item keys of ``column`` joined by ``|``."""
    others = itemsets.columns
    each = itemsets.select(*others, F.posexplode(column).alias("_pos", "item_id")).join(names.select("item_id", "item_key"), "item_id")
    keys = F.transform(F.array_sort(F.collect_list(F.struct("_pos", "item_key"))), lambda x: x["item_key"])
    return each.groupBy(*others).agg(F.array_join(keys, "|").alias(label))
