"""Experiment runs: answers under every policy, measured loads, modelled times, scale-up, idle machines, sweeps.

Answers are exact and never depend on the policy. Loads and seconds of the ``w5`` to ``w11``
runs are measured in the tasks; queries on :mod:`evenmine.plans.simulate` model the time of
a cluster that one machine can not be, over the baskets that ``orders`` gives each lane.
"""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from evenmine.operators import baskets as bk
from evenmine.plans import adaptive, simulate
from evenmine.sources import synth
from evenmine.sources.tables import table
from evenmine.workloads.balance import LAYOUT2_SQL
from evenmine.workloads.mining import BASE, HALF
from evenmine.workloads.registry import all_large, candidate_sql, mined, query, slot_sql
from evenmine.workloads.schemes import LAYOUT_SQL

#: Minimum support of the experiments.
SUPPORT = "0.007"
IDLE = [(i, 1.0, 10.0) for i in range(1, 7)]
#: Query, baskets, placement, policy, lanes. The second set has half as many baskets again as the first.
RUNS = {
    "w5_ds1_none": ("retail1", "set1", "none", None), "w6_ds1_cm": ("retail1", "set1", "cm", None),
    "w7_ds2_none": ("retail2", "set2", "none", None), "w8_ds2_cm": ("retail2", "set2", "cm", None),
    "w9_ds2_both": ("retail2", "set2", "cm+tm", None), "w9_ds2_tm": ("retail2", "set2", "tm", None),
    "w11_idle": ("retail1", "idle", "cm+tm", IDLE),
}
PLACE = {"set1": LAYOUT_SQL, "set2": LAYOUT2_SQL, "idle": "tid % 2 + 1"}


def _emitted(name: str, place: str) -> str:
    """By lane: baskets, pairs generated, and pairs received under equal slot ranges."""
    return (
        f"{mined(name, SUPPORT, 1)}, bl AS (SELECT tid, {place} AS lane, count(*) AS t FROM r GROUP BY tid), e AS (SELECT DISTINCT tid, {place} AS lane FROM b), "
        f"s AS (SELECT lane, count(*) AS baskets, sum(coalesce(t, 0) * (coalesce(t, 0) - 1) // 2)::BIGINT AS emitted FROM e LEFT JOIN bl USING (tid, lane) GROUP BY 1), "
        f"p AS (SELECT ({slot_sql(['x.id', 'y.id'])}) * 4 // 4096 + 1 AS lane, count(*) AS probes FROM r a JOIN r b ON a.tid = b.tid AND a.item < b.item JOIN ids x ON x.item = a.item JOIN ids y ON y.item = b.item GROUP BY 1)"
    )


for _name, (_set, _layout, _policy, _lanes) in RUNS.items():

    @query(_name, f"{mined(_set, SUPPORT, 4)} {all_large(4)}")
    def answer(spark, sf_dir, name=_set, layout=_layout, policy=_policy, lanes=_lanes):
        return adaptive.run(bk.lines_of(spark, sf_dir, name), SUPPORT, layout, policy, lanes)[0].labelled()

    _sql = _emitted(_set, PLACE[_layout])
    _by_lane = f"{_sql} SELECT lane::INTEGER AS lane, baskets, emitted, probes FROM s JOIN p USING (lane)"
    _totals = f"{_sql} SELECT sum(baskets)::BIGINT AS baskets, sum(emitted)::BIGINT AS expanded_pairs, sum(emitted)::BIGINT AS probed_pairs FROM s"

    @query(f"{_name}_load", _by_lane if _policy == "none" else _totals)
    def load(spark, sf_dir, name=_set, layout=_layout, policy=_policy, lanes=_lanes):
        """Work of pass 2: by lane where nothing moves; where it does, its sums, which no plan may change."""
        log = adaptive.run(bk.lines_of(spark, sf_dir, name), SUPPORT, layout, policy, lanes, max_k=2)[1]
        rows = adaptive.load_table(spark, log).where("k = 2")
        if policy == "none":
            return rows.groupBy("lane").agg(F.sum("baskets").alias("baskets"), F.sum("emitted").alias("emitted"), F.sum("probes").alias("probes"))
        return rows.agg(F.sum("baskets").alias("baskets"), F.sum("emitted").alias("expanded_pairs"), F.sum("probes").alias("probed_pairs"))


for _n, _set in ((1, "retail1"), (2, "retail2")):
    _passes = " UNION ALL ".join(
        ["SELECT 1 AS k, (SELECT count(*) FROM ids) AS candidates, (SELECT count(*) FROM l1) AS large"]
        + [f"SELECT {k}, (SELECT count(*) FROM c{k}), (SELECT count(*) FROM l{k}) WHERE (SELECT count(*) FROM l{k - 1}) > 0" for k in (2, 3, 4)]
    )

    @query(f"w4_pass_table{_n}", f"{mined(_set, SUPPORT, 4)}, {candidate_sql(2)}, {candidate_sql(3)}, {candidate_sql(4)} SELECT k::INTEGER AS k, candidates, large FROM ({_passes})")
    def passes(spark, sf_dir, name=_set):
        """Candidates and large sets of every pass."""
        from evenmine.operators import mine

        return mine.levelwise(bk.lines_of(spark, sf_dir, name), SUPPORT).pass_table()


def measured(spark, sf_dir: str, runs: list[tuple[str, str, str]], max_k: int = 2):
    """(data_set, policy, lane, busy_s, plans) of (basket set, placement, policy) runs: seconds that the threads of each lane's tasks took in pass 2."""
    rows = []
    shared: dict[str, adaptive.Shared] = {}
    for name, layout, policy in runs:
        log = adaptive.run(bk.lines_of(spark, sf_dir, name), SUPPORT, layout, policy, max_k=max_k, shared=shared.setdefault(name, adaptive.Shared()))[1]
        rows += [(layout, policy, i + 1, round(x, 6), len(log.plans)) for i, x in enumerate(log.busy())]
    return spark.createDataFrame(rows, "data_set string, policy string, lane int, busy_s double, plans int")


@query("c12_measured")
def c12_measured(spark, sf_dir):
    """Measured finish of pass 2: the slowest lane's seconds and the spread of all, without balancing and with it."""
    lanes = measured(spark, sf_dir, [("retail1", "set1", "none"), ("retail1", "set1", "cm"), *(("retail2", "set2", p) for p in ("none", "cm", "cm+tm"))])
    spread = (F.max("busy_s") - F.min("busy_s")) / F.max("busy_s")
    return lanes.groupBy("data_set", "policy").agg(F.max("busy_s").alias("finish_s"), F.round(spread, 6).alias("finish_spread"), F.max("plans").alias("plans"))


VARIANTS = {"by pairs of lanes": {"policy": "pairwise"}, "without a barrier": {"barrier": False}, "learned weights": {"learn": True}}


@query("w18_variants", f"{mined('retail2', SUPPORT, 2)} SELECT v.v AS run, count(*) AS large, sum(support)::BIGINT AS support FROM l2, (VALUES ('by pairs of lanes'), ('without a barrier'), ('learned weights')) v(v) GROUP BY 1")
def w18_variants(spark, sf_dir):
    """The second data set without a coordinator, without a barrier, and with weights corrected on the way: equal answers."""
    out, shared = None, adaptive.Shared()
    for name, more in VARIANTS.items():
        found, _ = adaptive.run(bk.lines_of(spark, sf_dir, "retail2"), SUPPORT, "set2", max_k=2, shared=shared, **more)
        row = found.of(2).groupBy(F.lit(name).alias("run")).agg(F.count("*").alias("large"), F.sum("support").alias("support"))
        out = row if out is None else out.union(row)
    return out


def placed(spark, sf_dir):
    """(data_set, lane, units): the baskets of ``orders`` that each placement gives a lane, as a share of the first data set's; what the model's lanes have to read."""
    orders = table(spark, sf_dir, "orders", "o_orderkey").select(F.col("o_orderkey").alias("tid"))
    sets = {"set1": orders.where(F.col("tid") % 3 < 2), "set2": orders, "idle": orders.where(F.col("tid") % 3 < 2)}
    every = reduce(DataFrame.union, [bk.by_layout(o, name).select(F.lit(name).alias("data_set"), "lane") for name, o in sets.items()])
    counted = every.groupBy("data_set", "lane").agg(F.count("*").alias("n"))
    # One row a lane and placement.
    whole = F.sum(F.when(F.col("data_set") == "set1", F.col("n"))).over(Window.partitionBy(F.lit(0)))
    return counted.select("data_set", "lane", (F.col("n") / whole).alias("units"))


def _units(rows, lanes: int = 4) -> list[float]:
    """Units by lane from rows (lane, units); a lane without baskets has none."""
    found = {int(lane): float(units) for lane, units in rows}
    return [found.get(i + 1, 0.0) for i in range(lanes)]


def _lane_data(spark, sf_dir, name: str, lanes: int = 4) -> list[float]:
    return _units([(r["lane"], r["units"]) for r in placed(spark, sf_dir).where(F.col("data_set") == name).collect()], lanes)


def _set_runs(spark, sf_dir) -> list[tuple[str, str, simulate.Outcome]]:
    data = {name: _lane_data(spark, sf_dir, name) for name in ("set1", "set2")}
    return [(name, p, simulate.run(simulate.unit(units, p))) for name, units in data.items() for p in ("none", "cm", "tm", "cm+tm")]


@query("c02_elapsed")
def c02_elapsed(spark, sf_dir):
    """Modelled run time, ratio to no balancing, finish spread and number of plans."""
    rows, base = [], {}
    for name, policy, o in _set_runs(spark, sf_dir):
        base.setdefault(name, o.seconds)
        rows.append((name, policy, o.seconds, round(base[name] / o.seconds, 4), round(o.spread, 4), len(o.plans)))
    return spark.createDataFrame(rows, "data_set string, policy string, seconds double, speed_up double, finish_spread double, plans int")


@query("c18_read_done")
def c18_read_done(spark, sf_dir):
    """When each lane has read its data, and when it ends."""
    rows = [(name, policy, i + 1, o.read_done[i], o.finish[i]) for name, policy, o in _set_runs(spark, sf_dir) for i in range(4)]
    return spark.createDataFrame(rows, "data_set string, policy string, lane int, read_done_s double, finish_s double")


def _trace(spark, sf_dir, every: int = 10):
    rows = []
    for name, policy, o in _set_runs(spark, sf_dir):
        for t, cpu, disk, send, recv, weight, moved in o.trace[::every]:
            rows += [(f"{name} {policy}", t, i + 1, cpu[i], disk[i], send[i], recv[i], weight[i], moved[i]) for i in range(4)]
    return spark.createDataFrame(rows, "run string, t double, lane int, cpu_util double, disk_mb_s double, send_mb_s double, recv_mb_s double, lane_weight double, moved_work double")


@query("c04_trace")
def c04_trace(spark, sf_dir):
    """Processor, disk and network over time, by lane."""
    return _trace(spark, sf_dir).select("run", "t", "lane", *[F.round(c, 6).alias(c) for c in ("cpu_util", "disk_mb_s", "send_mb_s", "recv_mb_s")])


@query("c07_weight_trace")
def c07_weight_trace(spark, sf_dir):
    return _trace(spark, sf_dir).where("run IN ('set1 cm', 'set2 cm')").select("run", "t", "lane", F.round("lane_weight", 6).alias("lane_weight"))


@query("c08_moves_trace")
def c08_moves_trace(spark, sf_dir):
    return _trace(spark, sf_dir).where("run = 'set2 cm+tm' AND lane IN (1, 4)").select("t", "lane", F.round("lane_weight", 6).alias("lane_weight"), F.round("moved_work", 6).alias("moved_work"))


UNITS = (1, 2, 3, 4, 6, 8)


@query("w10_scaleup")
def w10_scaleup(spark, sf_dir):
    """Modelled: constant data per lane, more and more units of four; at every meeting the coordinator exchanges messages with all lanes."""
    unit = _lane_data(spark, sf_dir, "set1")
    rows = [(4 * r, simulate.run(simulate.unit(unit, "cm", r)).seconds) for r in UNITS]
    return spark.createDataFrame(rows, "lanes int, seconds double")


@query("w10_scaleup_counts", f"{mined(BASE, HALF, 2)} SELECT r.r::INTEGER AS lanes, count(*) AS large, sum(support)::BIGINT * r.r // 4 AS support FROM l2, (VALUES {', '.join(f'({4 * r})' for r in UNITS)}) r(r) GROUP BY r.r")
def w10_scaleup_counts(spark, sf_dir):
    """Real runs on 4 to 32 lanes: the unit's data repeated for every four lanes, candidates balanced."""
    out = None
    lines = bk.lines_of(spark, sf_dir, BASE)
    for units in UNITS:
        spread = lines.join(F.broadcast(spark.range(units))).select((F.col("tid") * 100 + F.col("id")).alias("tid"), "item")
        lanes = [(4 * u + i, rate, disk) for u in range(units) for i, rate, disk in adaptive.model.LANES_T1]
        m, _ = adaptive.run(spread, HALF, "units", "cm", lanes, max_k=2, schedule=(0.3, 1.0))
        row = m.large[2].agg(F.lit(4 * units).alias("lanes"), F.count("*").alias("large"), F.sum("support").alias("support"))
        out = row if out is None else out.union(row)
    return out


IDLE_RUNS = {"loaded only": (2, "none"), "idle unused": (6, "none"), "idle used": (6, "cm+tm")}


@query("w11_idle_runs", f"{mined(BASE, HALF, 2)} SELECT v.v AS run, {', '.join(f'i{i}' for i in (1, 2))}, support FROM l2, (VALUES ('loaded only'), ('idle unused'), ('idle used')) v(v)")
def w11_idle_runs(spark, sf_dir):
    """Three real runs: two loaded lanes alone, with four idle ones that hold candidates, and with all of them balanced."""
    out = None
    for name, (n, policy) in IDLE_RUNS.items():
        m, _ = adaptive.run(bk.lines_of(spark, sf_dir, BASE), HALF, "idle", policy, IDLE[:n], max_k=2)
        row = m.labelled().where("k = 2").select(F.lit(name).alias("run"), F.split("label", "[|]")[0].alias("i1"), F.split("label", "[|]")[1].alias("i2"), "support")
        out = row if out is None else out.union(row)
    return out


@query("w12_idle_counts", f"{mined(BASE, HALF, 2)} SELECT v.v::INTEGER AS idle_lanes, count(*) AS large, sum(support)::BIGINT AS support FROM l2, (VALUES (1), (4), (16)) v(v) GROUP BY v.v")
def w12_idle_counts(spark, sf_dir):
    """Real runs of eight loaded lanes with 1, 4 and 16 idle ones in use."""
    out = None
    for idle in (1, 4, 16):
        lanes = [(i, 1.0, 10.0) for i in range(1, 9 + idle)]
        m, _ = adaptive.run(bk.lines_of(spark, sf_dir, BASE), HALF, "idle8", "cm+tm", lanes, max_k=2, schedule=(0.2, 0.5, 1.0))
        row = m.large[2].agg(F.lit(idle).alias("idle_lanes"), F.count("*").alias("large"), F.sum("support").alias("support"))
        out = row if out is None else out.union(row)
    return out


@query("w17_answer", f"{mined(BASE, HALF, 2)} {all_large(2)}")
def w17_answer(spark, sf_dir):
    """A real run on a hundred lanes of three speed classes."""
    lanes = [(i + 1, 1.0 if i < 60 else 1.665 if i < 85 else 2.25, 10.0) for i in range(100)]
    return adaptive.run(bk.lines_of(spark, sf_dir, BASE), HALF, "even", "cm+tm", lanes, max_k=2, schedule=(0.2, 0.5, 1.0))[0].labelled()


@query("w11_idle_times")
def w11_idle_times(spark, sf_dir):
    """Two loaded lanes alone, with four idle lanes that only hold candidates, and with them used."""
    config, data = simulate.Config, _lane_data(spark, sf_dir, "idle", 6)
    runs = {
        "loaded only": config(data[:2], [1.0] * 2), "idle unused": config(data, [1.0] * 6, owners=[0, 1]),
        "idle hold candidates": config(data, [1.0] * 6), "idle used": config(data, [1.0] * 6, "cm+tm"),
    }
    return spark.createDataFrame([(k, simulate.run(c).seconds) for k, c in runs.items()], "run string, seconds double")


@query("w12_idle_sweep")
def w12_idle_sweep(spark, sf_dir):
    rows = [(i, simulate.run(simulate.Config([0.5] * 8 + [0.0] * i, [1.0] * (8 + i), "cm+tm")).seconds) for i in (0, 1, 2, 4, 8, 16)]
    return spark.createDataFrame(rows, "idle_lanes int, seconds double")


def sweep(spark, sf_dir, configs: pd.DataFrame):
    """One simulation per row of ``configs`` over the lanes' baskets, spread over tasks."""

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        r = frame.iloc[0]
        data = _units(zip(frame["lane"], frame["units"], strict=True))
        o = simulate.run(simulate.unit(data, "cm+tm", limit=float(r["limit"]), period=float(r["period"])))
        return pd.DataFrame([(r["data_set"], float(r["limit"]), float(r["period"]), o.seconds, len(o.plans))], columns=["data_set", "skew_limit", "period", "seconds", "plans"])

    frame = spark.createDataFrame(configs).join(F.broadcast(placed(spark, sf_dir)), "data_set")
    return frame.groupBy("data_set", "limit", "period").applyInPandas(one, "data_set string, skew_limit double, period double, seconds double, plans int")


@query("w14_sweep")
def w14_sweep(spark, sf_dir):
    """Skew limit and check period, the two open parameters."""
    return sweep(spark, sf_dir, pd.DataFrame([(d, x, p) for d in ("set1", "set2") for x in (0.05, 0.1, 0.2, 0.4) for p in (5.0, 10.0, 20.0)], columns=["data_set", "limit", "period"]))


@query("w17_mixed100")
def w17_mixed100(spark, sf_dir):
    """A hundred lanes of three speed classes with uneven data."""
    rates = [1.0] * 60 + [1.665] * 25 + [2.25] * 15
    data = [(4, 2, 1, 1)[i % 4] / 8 for i in range(100)]
    rows = [(p, simulate.run(simulate.Config(data, rates, p)).seconds) for p in ("none", "cm", "cm+tm")]
    return spark.createDataFrame(rows, "policy string, seconds double")


@query("m32_rate_change")
def m32_rate_change(spark, sf_dir):
    """A lane loses half its speed on the way; no speeds are ever supplied."""
    unit = _lane_data(spark, sf_dir, "set1")
    rows = [(p, simulate.run(simulate.unit(unit, p, rate_at=((15.0, 3, 0.8),))).seconds) for p in ("none", "cm", "cm+tm")]
    return spark.createDataFrame(rows, "policy string, seconds double")


@query("w13_synthetic")
def w13_synthetic(spark, sf_dir):
    """Baskets of the generator with overlapping, corrupted patterns, as many as the tables have orders; their pass table to the end."""
    from evenmine.operators import mine

    return mine.levelwise(synth.lines(spark, table(spark, sf_dir, "orders", "o_orderkey").count()), SUPPORT).pass_table()
