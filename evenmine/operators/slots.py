"""Slots: the hash of an itemset, and the map of slot ranges to lanes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the portable hash: multiplier, increment, modulus.
MULTIPLIER, INCREMENT, MODULUS = 1_000_003, 12_345, 2_147_483_647
SLOTS = 4096


def portable_hash(ids: Column) -> Column:
    """Fold of an id array; the intermediate stays below 2**53, so any SQL engine can reproduce it."""
    return F.aggregate(ids, F.lit(0).cast("long"), lambda h, x: F.pmod(h * MULTIPLIER + x.cast("long") + INCREMENT, F.lit(MODULUS)))


def slot_of(ids: Column, slots: int = SLOTS) -> Column:
    return F.pmod(portable_hash(ids), F.lit(slots)).cast("int")


def slot_of_columns(ids: list[str], slots: int = SLOTS) -> Column:
    """``slot_of`` of an itemset that lies in columns: plain arithmetic, which is compiled."""
    h = F.lit(0).cast("long")
    for c in ids:
        h = F.pmod(h * MULTIPLIER + F.col(c).cast("long") + INCREMENT, F.lit(MODULUS))
    return F.pmod(h, F.lit(slots)).cast("int")


def uniform_map(spark: SparkSession, lanes: list[int], slots: int = SLOTS) -> DataFrame:
    """Equal consecutive slot ranges [lo, hi) for the lanes in order."""
    n = len(lanes)
    return spark.createDataFrame([(slots * i // n, slots * (i + 1) // n, lane, 0) for i, lane in enumerate(lanes)], "lo int, hi int, lane int, version int")


def weighted_map(spark: SparkSession, slot_weight: DataFrame, shares: dict[int, float], version: int = 1) -> DataFrame:
    """Ranges cut so that each lane's slots carry its share of the weight (the contiguous grain)."""
    rows = slot_weight.orderBy("slot").collect()
    total, order = sum(float(r["weight"]) for r in rows), sorted(shares)
    bounds, acc = [], 0.0
    for lane in order:
        acc += shares[lane]
        bounds.append(acc * total)
    out, at, run, i = [], 0, 0.0, 0
    last = max((r["slot"] for r in rows), default=-1) + 1
    for r in rows:
        while i < len(order) - 1 and run >= bounds[i] - 1e-9:
            out.append((at, r["slot"], order[i], version))
            at, i = r["slot"], i + 1
        run += float(r["weight"])
    out.append((at, max(last, SLOTS), order[i], version))
    return spark.createDataFrame([o for o in out if o[0] < o[1]], "lo int, hi int, lane int, version int")


def looked_up(values: list[int], at: Column) -> Column:
    """The value at a place of a list of whole numbers, which travels in the plan as one expression."""
    return F.get(F.expr(f"array({','.join(map(str, values))})"), at)


def owner(slot: Column, slot_map: list[tuple[int, int, int]]) -> Column:
    """The lane that owns a slot, from the ranges themselves (their number is bounded by the slots)."""
    lanes = [0] * max(hi for _, hi, _ in slot_map)
    for lo, hi, lane in slot_map:
        lanes[lo:hi] = [lane] * (hi - lo)
    return looked_up(lanes, slot)


def assign(df: DataFrame, slot_map: DataFrame, slot: str = "slot", lane: str = "lane") -> DataFrame:
    """Range join of slots with the map."""
    m = F.broadcast(slot_map.select(F.col("lo").alias("_lo"), F.col("hi").alias("_hi"), F.col("lane").alias(lane)))
    return df.join(m, (F.col(slot) >= F.col("_lo")) & (F.col(slot) < F.col("_hi"))).drop("_lo", "_hi")
