"""Candidate generation: join of large sets with equal prefixes, pruning by subsets, bucket filter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import small


def join_step(large: DataFrame, k: int) -> DataFrame:
    """(itemset) of size ``k``: two large sets that differ in their last item alone.

    For k = 2 every pair of large items is a candidate: a theta join. Neither the mining
    loop nor the adaptive run makes that table (``weights.pair_slots`` sums it up); only
    queries about candidates do.
    """
    a = large.select(F.slice("itemset", 1, k - 2).alias("_pa"), F.element_at("itemset", -1).alias("_la"))
    b = large.select(F.slice("itemset", 1, k - 2).alias("_pb"), F.element_at("itemset", -1).alias("_lb"))
    on = F.col("_la") < F.col("_lb")
    if k > 2:
        on &= F.col("_pa") == F.col("_pb")
    return a.join(b, on).select(F.concat("_pa", F.array("_la", "_lb")).alias("itemset"))


def subsets(cands: DataFrame, k: int) -> DataFrame:
    """(itemset, subset): every candidate with each subset of size k - 1."""
    drop = F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("_i")
    pairs = cands.select("itemset", drop)
    rest = F.concat(F.slice("itemset", F.lit(1), F.col("_i")), F.slice("itemset", F.col("_i") + 2, F.lit(k)))
    return pairs.select("itemset", rest.alias("subset"))


def prune(cands: DataFrame, large: DataFrame, k: int) -> DataFrame:
    """Candidates all of whose subsets are large: an anti join with those that miss one."""
    if k < 3:
        return cands
    known = large.select(F.col("itemset").alias("subset"))
    missing = subsets(cands, k).join(known, "subset", "left_anti").select("itemset")
    return cands.join(missing, "itemset", "left_anti")


def generate(large: DataFrame, k: int, pruned: bool = True) -> DataFrame:
    cands = join_step(large, k)
    return prune(cands, large, k) if pruned else cands


def bucket_filter(pairs: DataFrame, cands: DataFrame, min_count: int, buckets: int) -> DataFrame:
    """Candidate pairs whose bucket of generated pairs is heavy enough. ``pairs``: (itemset) as generated in pass 1."""
    from evenmine.operators.slots import slot_of

    heavy = pairs.select(slot_of(F.col("itemset"), buckets).alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n")).where(F.col("n") >= min_count)
    return cands.withColumn("bucket", slot_of(F.col("itemset"), buckets)).join(small(heavy.select("bucket")), "bucket", "left_semi").select("itemset")
