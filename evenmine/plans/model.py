"""Cost model: samples of an interval, coefficients, remaining time, skew.

A lane's time has an emit side (read, generate, ship) and a probe side (receive, probe).
Per interval the counts of both are sampled; the coefficients are what a basket costs to
expand and what a unit of candidate weight costs per basket read anywhere.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmine.operators import count as ct
from evenmine.operators import slots as sl
from evenmine.plans import control

#: Modelled seconds of generating and of probing one itemset at rate 1.
EMIT_S, PROBE_S = 1.0e-4, 1.6e-4
#: Bytes of a basket on disk, for the terms that are usually left out.
BASKET_BYTES = 80.0
#: Fixed rows: lane, CPU rate, disk MB/s of the unequal four-lane unit.
LANES_T1 = [(1, 1.0, 10.0), (2, 1.0, 10.0), (3, 1.0, 10.0), (4, 1.665, 8.0)]


def lanes_t1(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(LANES_T1, "lane int, cpu_rate double, disk_mb_s double")


#: When a pass is checked, as shares of its baskets read: early at first, since fast lanes soon run dry, later in equal steps.
SCHEDULE = (0.1, 0.25, 0.5, 0.75, 1.0)


def chunked(baskets: DataFrame, schedule: int | tuple[float, ...] = 8) -> DataFrame:
    """``baskets`` with ``tick``: the interval in which each is read, by thresholds on a hash of its id, so nothing is sorted or moved.

    The hash is another one than that of ``solve.route``, so shares hold in every interval.
    """
    ends = schedule if isinstance(schedule, tuple) else tuple((i + 1) / schedule for i in range(schedule))
    h = sl.portable_hash(F.array(F.col("tid") % 999_983, F.lit(77).cast("long"), F.col("tid") % 1_000_003))
    tick = F.lit(1)
    for e in ends[:-1]:
        tick = tick + (h >= int(e * sl.MODULUS)).cast("int")
    return baskets.withColumn("tick", tick)


def samples(baskets: DataFrame, slot_map: list[tuple[int, int, int]], lanes: DataFrame, k: int = 2) -> DataFrame:
    """(tick, lane, baskets, emitted, probes, gen_s, probe_s) of chunked baskets, seconds modelled from the counts."""
    size = F.size("items").cast("long")
    emitted = size * (size - 1) / 2 if k == 2 else None
    own = baskets.groupBy("tick", "lane").agg(F.count("*").alias("baskets"), F.sum(emitted).cast("long").alias("emitted"))
    routed = ct.expand(baskets, k, keep=("tick", "lane"))
    dest = sl.owner(sl.slot_of(F.array(*[f"c{i}" for i in range(1, k + 1)])), slot_map)
    got = routed.groupBy("tick", dest.alias("lane")).agg(F.count("*").alias("probes"))
    both = own.join(got, ["tick", "lane"], "full").na.fill(0, ["baskets", "emitted", "probes"]).join(F.broadcast(lanes), "lane")
    return both.select(
        "tick", "lane", "baskets", "emitted", "probes", (F.col("emitted") * EMIT_S / F.col("cpu_rate")).alias("gen_s"), (F.col("probes") * PROBE_S / F.col("cpu_rate")).alias("probe_s")
    )


def fit(taken: DataFrame, weights: DataFrame, include_io: DataFrame | None = None) -> DataFrame:
    """(lane, c_probe, c_emit) from samples (lane, baskets, gen_s, probe_s) summed over an interval, and lane weights (lane, cv).

    One row a lane reaches the driver, where the planner fits.
    """
    base = taken.groupBy("lane").agg(F.sum("baskets").alias("baskets"), F.sum("gen_s").alias("gen_s"), F.sum("probe_s").alias("probe_s")).join(weights, "lane")
    if include_io is not None:
        read_s = F.col("baskets") * BASKET_BYTES / (F.col("disk_mb_s") * 1e6)
        base = base.join(include_io.select("lane", "disk_mb_s"), "lane").withColumn("gen_s", F.col("gen_s") + read_s)
    rows = sorted(base.select("lane", "baskets", "gen_s", "probe_s", "cv").collect())
    lane, n, gen, probe, cv = ([r[i] for r in rows] for i in range(5))
    p, e = control.coefficients(list(map(float, n)), gen, probe, list(map(float, cv)), float(sum(n)))
    return taken.sparkSession.createDataFrame(list(zip(lane, p, e, strict=True)), "lane int, c_probe double, c_emit double")


def rest(coefficients: DataFrame, remaining: DataFrame, weights: DataFrame, shares: DataFrame | None = None) -> DataFrame:
    """(lane, baskets, c_emit, rest_emit_s, per_weight, cv, rest_s): ``remaining`` has the baskets each lane has not read yet,
    ``shares`` (giver, taker, share) what is delegated of them. One row a lane reaches the driver."""
    joined = coefficients.join(weights, "lane").join(remaining, "lane", "left").na.fill(0, ["baskets"])
    rows = sorted(joined.select("lane", "baskets", "c_emit", "c_probe", "cv").collect())
    lane, left, emit, probe, cv = ([r[i] for r in rows] for i in range(5))
    place = {x: i for i, x in enumerate(lane)}
    given = {(place[r["giver"]], place[r["taker"]]): r["share"] for r in shares.collect()} if shares is not None else {}
    per = [p * float(sum(left)) for p in probe]
    weight = list(map(float, cv))
    time = control.remaining(emit, per, list(map(float, left)), weight, given)
    emit_s = control.remaining(emit, per, list(map(float, left)), [0.0] * len(lane), given)
    out = list(zip(lane, left, emit, emit_s, per, weight, time, strict=True))
    return coefficients.sparkSession.createDataFrame(out, "lane int, baskets bigint, c_emit double, rest_emit_s double, per_weight double, cv double, rest_s double")


def skew(rested: DataFrame, limit: float = 0.2) -> DataFrame:
    """(skew, exceeds): spread of remaining times over their mean."""
    found = control.skew([float(r[0]) for r in rested.select("rest_s").collect()])
    return rested.sparkSession.createDataFrame([(found, found > limit)], "skew double, exceeds boolean")


def timed(baskets: DataFrame) -> DataFrame:
    """(lane, baskets, emitted, cpu_s): processor time of generating pairs in Python, by the thread clock of each task."""
    import time
    from collections.abc import Iterable, Iterator

    import pyarrow as pa

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows: dict[int, list] = {}
            for lane, items in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                began, n = time.thread_time(), 0
                for i in range(len(items)):
                    for _ in items[i + 1 :]:
                        n += 1
                r = rows.setdefault(lane, [0, 0, 0.0])
                r[0], r[1], r[2] = r[0] + 1, r[1] + n, r[2] + time.thread_time() - began
            cols = list(zip(*[(k, *v) for k, v in rows.items()], strict=True)) or [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.int64(), pa.float64()), strict=True)], names=["lane", "baskets", "emitted", "cpu_s"])

    parts = baskets.select("lane", "items").mapInArrow(run, "lane int, baskets bigint, emitted bigint, cpu_s double")
    return parts.groupBy("lane").agg(*[F.sum(c).alias(c) for c in ("baskets", "emitted", "cpu_s")])
