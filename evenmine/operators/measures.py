"""Support, confidence, traffic and memory."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import small

#: Bytes of a candidate: its ids and a counter.
COUNTER_BYTES, ID_BYTES = 8, 4


def support(baskets: DataFrame, itemsets: DataFrame, total: int) -> DataFrame:
    """(itemset, support, ratio): baskets that contain each of a few itemsets, by one scan."""
    met = baskets.join(small(itemsets), F.size(F.array_except("itemset", "items")) == 0)
    return met.groupBy("itemset").agg(F.count("*").alias("support")).withColumn("ratio", F.col("support") / float(total))


def traffic(routed: DataFrame) -> DataFrame:
    """(lane, emitted, local, remote) by source lane."""
    own = (F.col("lane") == F.col("dest")).cast("long")
    return routed.groupBy("lane").agg(F.count("*").alias("emitted"), F.sum(own).alias("local"), F.sum(1 - own).alias("remote"))


def received(routed: DataFrame) -> DataFrame:
    """(lane, probes, probes_remote) by owning lane."""
    far = (F.col("lane") != F.col("dest")).cast("long")
    return routed.groupBy(F.col("dest").alias("lane")).agg(F.count("*").alias("probes"), F.sum(far).alias("probes_remote"))


def hits(routed: DataFrame, cands: DataFrame, k: int) -> DataFrame:
    """(lane, probes, hits, misses) by owning lane: equal itemsets are summed before they meet the candidates."""
    keys = [f"c{i}" for i in range(1, k + 1)]
    known = cands.select(*[F.col("itemset")[i].alias(c) for i, c in enumerate(keys)], F.lit(1).cast("long").alias("_hit"))
    sent = routed.groupBy(F.col("dest").alias("lane"), *keys).agg(F.count("*").alias("n")).join(known, keys, "left")
    found = F.sum(F.col("n") * F.coalesce("_hit", F.lit(0).cast("long")))
    return sent.groupBy("lane").agg(F.sum("n").alias("probes"), found.alias("hits"), (F.sum("n") - found).alias("misses"))


def memory(cands: DataFrame, k: int, budget: int) -> DataFrame:
    """(lane, candidates, bytes, overflow) of candidates with their owner."""
    size = F.count("*") * (COUNTER_BYTES + ID_BYTES * k)
    return cands.groupBy("lane").agg(F.count("*").alias("candidates"), size.alias("bytes")).withColumn("overflow", F.col("bytes") > budget)
