"""Planning: candidate weights that level the remaining times, slot moves, delegated baskets.

Everything here works on one row per lane or per slot. What is solved for lanes is solved
by :mod:`evenmine.plans.control`; moves of slots or itemsets are laid out by windows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from evenmine.operators import slots as sl
from evenmine.plans import control


def _every():
    """All rows; lanes are few."""
    return Window.partitionBy()


def solve_weights(rested: DataFrame, clamp: str = "refit") -> DataFrame:
    """(lane, target, feasible): lane weights of equal remaining time under a fixed sum; ``feasible`` if none had to be clamped."""
    rows = sorted(rested.select("lane", "rest_emit_s", "per_weight", "cv").collect())
    target, feasible = control.level_weights([float(r[1]) for r in rows], [float(r[2]) for r in rows], sum(float(r[3]) for r in rows), clamp)
    return rested.sparkSession.createDataFrame([(r[0], t, feasible) for r, t in zip(rows, target, strict=True)], "lane int, target double, feasible boolean")


def reassign(units: DataFrame, targets: DataFrame, order: list[str]) -> DataFrame:
    """(order..., from_lane, to_lane, weight) of the units (slots or itemsets, with lane and weight) that move.

    A lane keeps its first units up to its target; the rest, laid end to end, fall on
    the deficits of the other lanes, laid end to end. Only what is surplus moves.
    """
    mine = Window.partitionBy("lane").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    placed = units.join(F.broadcast(targets.select("lane", "target")), "lane").withColumn("before", F.coalesce(F.sum("weight").over(mine), F.lit(0)).cast("double"))
    # The unit that straddles the target stays, so a lane never gives more than its surplus.
    spare = placed.where(F.col("before") >= F.col("target"))
    line = Window.partitionBy(F.lit(0)).orderBy("lane", *order).rowsBetween(Window.unboundedPreceding, -1)
    spare = spare.withColumn("x", F.coalesce(F.sum("weight").over(line), F.lit(0)).cast("double"))
    have = units.groupBy("lane").agg(F.sum("weight").cast("double").alias("have"))
    lack = targets.join(have, "lane", "left").na.fill(0.0, ["have"]).withColumn("gap", F.greatest(F.lit(0.0), F.col("target") - F.col("have"))).where(F.col("gap") > 0)
    upto = Window.partitionBy(F.lit(0)).orderBy("lane")
    lack = lack.withColumn("hi", F.sum("gap").over(upto)).withColumn("lo", F.col("hi") - F.col("gap"))
    lack = lack.select(F.col("lane").alias("to_lane"), "lo", "hi", F.max("hi").over(Window.partitionBy(F.lit(0))).alias("end"))
    met = spare.join(F.broadcast(lack), (F.least(F.col("x"), F.col("end") - 1e-9) >= F.col("lo")) & (F.least(F.col("x"), F.col("end") - 1e-9) < F.col("hi")))
    return met.select(*order, F.col("lane").alias("from_lane"), "to_lane", "weight")


def cut(units: DataFrame, targets: DataFrame) -> DataFrame:
    """(slot, from_lane, to_lane, weight): slots dealt anew as consecutive ranges with the target weights; simple, but more moves."""
    before = Window.partitionBy(F.lit(0)).orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    placed = units.withColumn("x", F.coalesce(F.sum("weight").over(before), F.lit(0)).cast("double"))
    upto = Window.partitionBy(F.lit(0)).orderBy("lane")
    bounds = targets.withColumn("hi", F.sum("target").over(upto)).withColumn("lo", F.col("hi") - F.col("target")).where(F.col("target") > 0)
    bounds = bounds.select(F.col("lane").alias("to_lane"), "lo", "hi", F.max("hi").over(Window.partitionBy(F.lit(0))).alias("end"))
    met = placed.join(F.broadcast(bounds), (F.least(F.col("x"), F.col("end") - 1e-9) >= F.col("lo")) & (F.least(F.col("x"), F.col("end") - 1e-9) < F.col("hi")))
    return met.where(F.col("lane") != F.col("to_lane")).select("slot", F.col("lane").alias("from_lane"), "to_lane", "weight")


def delegated(shares: DataFrame, remaining: DataFrame) -> DataFrame:
    """(lane, other, delegated): antisymmetric amounts of baskets; positive where ``lane`` takes from ``other``."""
    amount = shares.join(remaining.select(F.col("lane").alias("giver"), "baskets"), "giver").withColumn("x", F.col("share") * F.col("baskets"))
    return amount.select(F.col("taker").alias("lane"), F.col("giver").alias("other"), F.col("x").alias("delegated")).union(amount.select("giver", "taker", -F.col("x")))


def transport_shares(rested: DataFrame) -> DataFrame:
    """(giver, taker, share): the exact optimum with free delegation, surplus met with deficit in one pass. Needs lane, baskets, c_emit, rest_s."""
    level = F.sum(F.col("rest_s") / F.col("c_emit")).over(_every()) / F.sum(1 / F.col("c_emit")).over(_every())
    x = rested.withColumn("over", (F.col("rest_s") - level) / F.col("c_emit"))
    upto = Window.partitionBy(F.lit(0)).orderBy("lane")
    give = x.where(F.col("over") > 1e-9).withColumn("over", F.least("over", "baskets")).withColumn("ghi", F.sum("over").over(upto)).withColumn("glo", F.col("ghi") - F.col("over"))
    take = x.where(F.col("over") < -1e-9).withColumn("thi", F.sum(-F.col("over")).over(upto)).withColumn("tlo", F.col("thi") + F.col("over"))
    met = give.select(F.col("lane").alias("giver"), "baskets", "glo", "ghi").join(take.select(F.col("lane").alias("taker"), "tlo", "thi"), (F.col("glo") < F.col("thi")) & (F.col("tlo") < F.col("ghi")))
    part = F.least("ghi", "thi") - F.greatest("glo", "tlo")
    return met.select("giver", "taker", (part / F.col("baskets")).alias("share"))


def route(baskets: DataFrame, shares: DataFrame) -> DataFrame:
    """``baskets`` with ``expand_lane``: a fixed share of a giver's baskets, chosen by a hash of their id, goes to each taker."""
    upto = Window.partitionBy("giver").orderBy("taker")
    ranged = shares.withColumn("_hi", F.sum("share").over(upto)).withColumn("_lo", F.col("_hi") - F.col("share"))
    point = sl.portable_hash(F.array(F.col("tid") % 1_000_003, F.col("tid") % 999_983)) / float(sl.MODULUS)
    placed = baskets.withColumn("_u", point)
    on = (F.col("lane") == F.col("giver")) & (F.col("_u") >= F.col("_lo")) & (F.col("_u") < F.col("_hi"))
    return placed.join(F.broadcast(ranged), on, "left").withColumn("expand_lane", F.coalesce("taker", "lane")).select(*baskets.columns, "expand_lane")
