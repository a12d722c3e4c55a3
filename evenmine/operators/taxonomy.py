"""Generalised mining: baskets extended with their items' ancestors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import keep
from evenmine.operators import mine


def closure(edges: DataFrame) -> DataFrame:
    """(child, ancestor) of edges (child, parent), to the top of the hierarchy. Stored.

    A round joins the pairs found last with the edges above them and keeps what is new, so
    a hierarchy that runs in a circle ends too.
    """
    up = keep(edges.where(F.col("child").isNotNull() & F.col("parent").isNotNull()).select(F.col("child").alias("ancestor"), "parent").distinct(), "edges")
    level = keep(up.select(F.col("ancestor").alias("child"), F.col("parent").alias("ancestor")), "level")
    out = level
    while not level.isEmpty():
        higher = level.join(up, "ancestor").select("child", F.col("parent").alias("ancestor")).distinct()
        level = keep(higher.join(out, ["child", "ancestor"], "left_anti"), "level")
        out = out.union(level)
    return out


def extend(lines: DataFrame, ancestors: DataFrame) -> DataFrame:
    """Distinct (tid, item) lines with every ancestor of an item added."""
    above = lines.join(ancestors, lines["item"] == ancestors["child"]).select("tid", F.col("ancestor").alias("item"))
    return lines.select("tid", "item").union(above).distinct()


def levelwise(lines: DataFrame, edges: DataFrame, min_support: str, max_k: int | None = None) -> DataFrame:
    """(k, label, support) of large sets that hold no item together with its own ancestor."""
    ancestors = closure(edges)
    found = mine.levelwise(extend(lines, ancestors), min_support, max_k)
    ids = found.names.select("item_id", "item_key")
    both = ancestors.join(ids.withColumnsRenamed({"item_id": "a", "item_key": "child"}), "child").join(ids.withColumnsRenamed({"item_id": "b", "item_key": "ancestor"}), "ancestor").select("a", "b")
    sets = found.all_large()
    held = sets.select("itemset", F.explode("itemset").alias("a")).join(both, "a").where(F.array_contains("itemset", F.col("b"))).select("itemset").distinct()
    from evenmine.operators.items import with_labels

    return with_labels(sets.join(held, "itemset", "left_anti"), found.names).select("k", "label", "support")
