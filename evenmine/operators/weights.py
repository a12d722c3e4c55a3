"""Estimated load of candidates from the pass before."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from evenmine.functions.durable import BROADCAST_ROWS
from evenmine.operators import slots as sl
from evenmine.operators.candidates import join_step, subsets


def estimate(cands: DataFrame, large: DataFrame, k: int) -> DataFrame:
    """(itemset, weight): the least support of the large subsets of size k - 1, an upper bound of the true support."""
    known = large.select(F.col("itemset").alias("subset"), "support")
    return subsets(cands, k).join(known, "subset").groupBy("itemset").agg(F.min("support").alias("weight"))


def unit(cands: DataFrame) -> DataFrame:
    return cands.select("itemset", F.lit(1).cast("long").alias("weight"))


def audit(weights: DataFrame, counted: DataFrame) -> DataFrame:
    """Candidates whose estimate is below the true support; there are none."""
    return weights.join(counted, "itemset").where(F.col("weight") < F.col("support"))


def error(weights: DataFrame, counted: DataFrame) -> DataFrame:
    joined = weights.join(counted, "itemset", "left").withColumn("n", F.coalesce("support", F.lit(0)))
    return joined.agg(
        F.count("*").alias("cands"), F.sum("weight").alias("est"), F.sum("n").alias("seen"),
        F.sum((F.col("weight") < F.col("n")).cast("long")).alias("violations"), F.round(F.avg((F.col("weight") - F.col("n")).cast("double")), 6).alias("mean_excess"),
    )


def rank_correlation(weights: DataFrame, counted: DataFrame) -> DataFrame:
    """(rank_correlation): of estimate and true support, ties at their mean rank. Ranks come from the counts of each value, not from a sort of all candidates."""
    joined = weights.join(counted, "itemset", "left").select("weight", F.coalesce("support", F.lit(0)).cast("long").alias("n"))
    pairs = joined.groupBy("weight", "n").agg(F.count("*").alias("m"))

    def ranks(column: str, name: str) -> DataFrame:
        values = pairs.groupBy(column).agg(F.sum("m").alias("c"))
        before = F.coalesce(F.sum("c").over(Window.orderBy(column).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        return values.select(column, (before + (F.col("c") + 1) / 2).alias(name))

    both = pairs.join(ranks("weight", "a"), "weight").join(ranks("n", "b"), "n")
    total = F.sum("m")
    mean = lambda x: F.sum(F.col("m") * x) / total
    a, b = F.col("a"), F.col("b")
    cov = mean(a * b) - mean(a) * mean(b)
    return both.agg(F.round(cov / F.sqrt((mean(a * a) - mean(a) * mean(a)) * (mean(b * b) - mean(b) * mean(b))), 6).alias("rank_correlation"))


def by_slot(weights: DataFrame, slots: int = sl.SLOTS) -> DataFrame:
    """(slot, candidates, weight): the only form in which weights reach the planner."""
    return weights.groupBy(sl.slot_of(F.col("itemset"), slots).alias("slot")).agg(F.count("*").alias("candidates"), F.sum("weight").alias("weight"))


def pair_slots(large: DataFrame, n: int, slots: int = sl.SLOTS) -> DataFrame:
    """(slot, candidates, weight) of all pairs of ``n`` large items, without a table of pairs.

    Every task holds the items' ids and supports (12 bytes each, as long as ``n`` is within the bound of
    broadcasts), runs its own items against those of greater id, and ships one row a slot.
    Beyond the bound the pairs are joined.
    """
    if n > BROADCAST_ROWS:
        return by_slot(estimate(join_step(large, 2), large, 2), slots)
    items = large.select(F.col("itemset")[0].alias("id"), "support")
    rows = np.array(sorted(tuple(r) for r in items.collect()), np.int64).reshape(-1, 2)
    shared = large.sparkSession.sparkContext.broadcast((rows[:, 0].copy(), rows[:, 1].copy()))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, support = shared.value
        count, weight = np.zeros(slots, np.int64), np.zeros(slots, np.int64)
        for b in batches:
            for i in np.searchsorted(ids, b.column(0).to_numpy()):
                first = (int(ids[i]) + sl.INCREMENT) % sl.MODULUS
                at = (first * sl.MULTIPLIER + ids[i + 1 :] + sl.INCREMENT) % sl.MODULUS % slots
                count += np.bincount(at, minlength=slots)
                np.add.at(weight, at, np.minimum(support[i], support[i + 1 :]))
        on = np.flatnonzero(count)
        yield pa.RecordBatch.from_arrays([pa.array(on.astype(np.int32)), pa.array(count[on]), pa.array(weight[on])], names=["slot", "candidates", "weight"])

    tasks = max(1, min(n, large.sparkSession.sparkContext.defaultParallelism))
    parts = items.select("id").repartition(tasks).mapInArrow(run, "slot int, candidates bigint, weight bigint")
    return parts.groupBy("slot").agg(F.sum("candidates").alias("candidates"), F.sum("weight").alias("weight"))


def by_lane(slot_weight: DataFrame, slot_map: DataFrame) -> DataFrame:
    """(lane, candidates, weight)."""
    return sl.assign(slot_weight, slot_map).groupBy("lane").agg(F.sum("candidates").alias("candidates"), F.sum("weight").alias("weight"))


def learned(slot_weight: DataFrame, seen: DataFrame, fraction: float) -> DataFrame:
    """(slot, predicted): what a slot has received after ``fraction`` of the baskets, plus the rest of its estimate, scaled as the estimates have proved too high so far."""
    joined = slot_weight.join(seen, "slot", "left").withColumn("seen", F.coalesce("seen", F.lit(0)))
    scale = joined.agg((F.sum("seen") / (fraction * F.sum("weight"))).alias("scale"))
    return joined.join(F.broadcast(scale)).select("slot", (F.col("seen") + (1 - fraction) * F.col("scale") * F.col("weight")).alias("predicted"))
