"""Connected components by contraction: hook to the least neighbour, jump, relabel the links, repeat.

Every round at least halves the vertices that still have links; what is left of the
links is written to the shared folder, so lineage stays short and a lost executor
costs one round. Nothing is gathered on the driver but one count a round.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import staged


def components(links: DataFrame) -> DataFrame:
    """(node, root): for every node on a link of ``links`` (columns ``a``, ``b``), the least node reachable."""
    left = staged(links.select("a", "b").where(F.col("a") != F.col("b")).distinct(), "links")
    maps: list[DataFrame] = []
    while not left.isEmpty():
        both = left.union(left.select("b", "a"))
        hook = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("to"))
        up = hook.select(F.col("node").alias("to"), F.col("to").alias("up"))
        hook = staged(hook.join(up, "to").select("node", F.col("up").alias("to")), "hooks")
        maps.append(hook)
        la, lb = hook.select(F.col("node").alias("a"), F.col("to").alias("ra")), hook.select(F.col("node").alias("b"), F.col("to").alias("rb"))
        left = staged(
            left.join(la, "a").join(lb, "b").where(F.col("ra") != F.col("rb")).select(F.col("ra").alias("a"), F.col("rb").alias("b")).distinct(), "links"
        )
    if not maps:
        return links.select(F.col("a").alias("node"), F.col("a").alias("root")).limit(0)

    def onward(so_far: DataFrame, step: DataFrame) -> DataFrame:
        nxt = step.select(F.col("node").alias("root"), F.col("to").alias("_next"))
        return so_far.join(nxt, "root", "left").select("node", F.coalesce("_next", "root").alias("root"))

    labels = staged(reduce(onward, maps[1:], maps[0].select("node", F.col("to").alias("root"))), "labels")
    # A contraction keeps a node of the component as label, not always its least: settle that last.
    least = staged(labels.groupBy("root").agg(F.min("node").alias("least")), "least")
    return labels.join(least, "root").select("node", F.least("least", "root").alias("root"))
