"""Experiment runs against SQL, and every query that has no SQL against what must hold for it."""

import contextlib
import io

import pytest

import __spark_entry__ as entry
from evenmine.operators import baskets as bk
from evenmine.operators import candidates as cd
from evenmine.operators import mine
from evenmine.operators import weights as wt
from evenmine.plans import adaptive, model
from tests.conftest import SF
from tests.test_oracles import ORACLES, QUERIES, SLOW, rows

CORE = {n for n in QUERIES if not n.startswith(("op", "pipeline"))}


#: Loads of runs that differ from others here in their parameters alone.
LIKE_OTHERS = {"w6_ds1_cm_load", "w7_ds2_none_load", "w8_ds2_cm_load", "w9_ds2_tm_load"}


@pytest.mark.parametrize("name", sorted((SLOW & CORE) - LIKE_OTHERS))
def test_run_matches_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    expected = duck.sql(ORACLES[name])
    assert sorted(df.columns) == sorted(expected.columns)
    assert rows(df.columns, df.collect()) == rows(expected.columns, expected.fetchall())


#: What must hold for the rows of a query without SQL.
HOLDS = {
    "b07_prefixspan": lambda r: sorted(tuple(x) for x in r) == sorted(tuple(x) for x in entry_rows("b07_sequences2")),
    "c02_elapsed": lambda r: all(x["speed_up"] >= 1 for x in r) and {x["data_set"] for x in r} == {"set1", "set2"},
    "c04_trace": lambda r: all(0 <= x["cpu_util"] <= 1 for x in r),
    "c07_weight_trace": lambda r: all(0 <= x["lane_weight"] <= 1 for x in r),
    "c08_moves_trace": lambda r: max(x["moved_work"] for x in r if x["lane"] == 4) > 0 == max(x["moved_work"] for x in r if x["lane"] == 1),
    "c12_measured": lambda r: all(x["finish_s"] > 0 and 0 <= x["finish_spread"] <= 1 for x in r) and len(r) == 5,
    "c18_read_done": lambda r: all(x["read_done_s"] <= x["finish_s"] for x in r),
    "m25_climb": lambda r: all(0 < x["share"] <= 1 and x["finish_s"] <= 1.15 * x["ideal_s"] for x in r),
    "m31_pairwise": lambda r: min(x["skew"] for x in r) < 0.2 * max(x["skew"] for x in r),
    "m32_rate_change": lambda r: {x["policy"]: x["seconds"] for x in r}["cm"] < {x["policy"]: x["seconds"] for x in r}["none"],
    "w10_scaleup": lambda r: [x["seconds"] for x in sorted(r)] == sorted(x["seconds"] for x in r) and max(x["seconds"] for x in r) < 1.15 * min(x["seconds"] for x in r),
    "w11_idle_times": lambda r: {x["run"]: x["seconds"] for x in r}["idle used"] == min(x["seconds"] for x in r),
    "w12_idle_sweep": lambda r: [x["seconds"] for x in sorted(r)] == sorted((x["seconds"] for x in r), reverse=True),
    "w13_synthetic": lambda r: any(x["k"] == 2 and x["candidates"] == next(y["large"] * (y["large"] - 1) // 2 for y in r if y["k"] == 1) for x in r),
    "w14_sweep": lambda r: len(r) == 24 and all(x["seconds"] > 0 for x in r),
    "w17_mixed100": lambda r: {x["policy"]: x["seconds"] for x in r}["cm+tm"] < {x["policy"]: x["seconds"] for x in r}["none"],
}


def entry_rows(name):
    from pyspark.sql import SparkSession

    return QUERIES[name](SparkSession.active(), SF).collect()


@pytest.mark.parametrize("name", sorted(CORE - set(ORACLES)))
def test_query_without_sql_holds(spark, name):
    found = QUERIES[name](spark, SF).collect()
    assert found
    assert HOLDS.get(name, lambda r: True)(found)


def plan_of(df):
    text = io.StringIO()
    with contextlib.redirect_stdout(text):
        df.explain("formatted")
    return text.getvalue()


def test_no_interval_needs_a_window_or_a_nested_loop(spark):
    """Nothing in an interval's plan gathers a lane in one task or pairs all large items."""
    found = mine.levelwise(bk.lines_of(spark, SF, "retail1"), "0.007", 1)
    placed = model.chunked(bk.by_layout(found.baskets, "set1"), model.SCHEDULE)
    weights = wt.pair_slots(found.large[1], found.passes[0][2])
    log, options = adaptive.Log(), adaptive.Options("cm+tm")
    now = adaptive.Counting(spark, 2, [(r["slot"], float(r["weight"])) for r in weights.collect()], [400.0, 200.0, 100.0, 100.0], model.LANES_T1, options, log)
    now.shares = {(0, 3): 0.3}
    for df in (placed, weights, now.job(placed.where("tick = 1"))):
        plan = plan_of(df)
        # The one window there may be lays out a handful of shares.
        assert "NestedLoop" not in plan and "CartesianProduct" not in plan and plan.count("Window") <= 4
    assert "Window" not in plan_of(placed) + plan_of(weights)


def test_slot_weights_without_a_table_of_pairs(spark):
    found = mine.levelwise(bk.lines_of(spark, SF, "retail1"), "0.007", 1)
    large = found.large[1]
    joined = wt.by_slot(wt.estimate(cd.join_step(large, 2), large, 2))
    direct = wt.pair_slots(large, found.passes[0][2])
    assert sorted(map(tuple, direct.select("slot", "candidates", "weight").collect())) == sorted(map(tuple, joined.select("slot", "candidates", "weight").collect()))


@pytest.fixture(scope="module")
def unbalanced(spark):
    lines = bk.lines_of(spark, "/root/testdata/sf0.01", "retail2")
    return lines, adaptive.run(lines, "0.007", "set2", "none", max_k=2)


@pytest.mark.parametrize("policy,more", [("cm+tm", {}), ("tm", {}), ("pairwise", {}), ("cm+tm", {"barrier": False, "learn": True})])
def test_measured_runs_level_the_lanes(unbalanced, policy, more):
    """Second data set: samples alone, no speeds; the slowest lane gains, few plans are made, and answers stay."""
    lines, (plain, alone) = unbalanced
    found, log = adaptive.run(lines, "0.007", "set2", policy, max_k=2, **more)
    assert sorted(map(tuple, found.labelled().collect())) == sorted(map(tuple, plain.labelled().collect()))
    assert max(log.busy()) < 0.95 * max(alone.busy())
    assert 1 <= len(log.plans) <= 4
    for run in (alone, log):
        assert sum(r[3] for r in run.loads) == sum(r[4] for r in run.loads) == found.baskets.count()
        assert sum(r[5] for r in run.loads) == sum(r[6] for r in run.loads)
