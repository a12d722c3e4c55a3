"""What a run moves and repeats: equal itemsets are summed before they travel, and runs over the same lines share their first pass."""

from pyspark.sql import functions as F

from evenmine.operators import baskets as bk
from evenmine.operators import mine
from evenmine.operators import slots as sl
from evenmine.plans import work
from evenmine.sources import synth
from tests.conftest import SF
from tests.test_oracles import QUERIES
from tests.test_runs import plan_of


def test_lines_are_made_distinct_without_being_moved(spark):
    ids = spark.createDataFrame([(i % 20,) for i in range(60)] + [(None,)], "tid bigint")
    lines = synth.retail(ids)
    assert lines.count() == lines.distinct().count() > 20 * 10
    moved = [x for x in plan_of(bk.lines_of(spark, SF, "retail2")).splitlines() if "hashpartitioning" in x]
    assert moved and not any("item" in x for x in moved)


def test_equal_itemsets_of_a_task_are_summed(spark):
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 3)
    try:
        one = spark.range(30).coalesce(1).select((F.col("id") % 2 + 1).cast("int").alias("expand_lane"), F.array(F.lit(1), F.lit(2), (F.col("id") % 3 + 3).cast("int")).alias("items"))
        sent = work.expanded(one, 2, {1: 1.0, 2: 0.5})
        pairs = [r for r in sent.collect() if r["kind"] == 0]
        assert len(pairs) == len({(r["lane"], r["c1"], r["c2"]) for r in pairs}) == 14 and sum(r["n"] for r in pairs) == 90
        got = work.probed(sent.withColumn("lane", F.when(F.col("kind") >= 0, 1)).coalesce(1), 2, {1: 1.0}).collect()
        kept = {(r["c1"], r["c2"]): r["n"] for r in got if r["kind"] == 0}
        assert kept == {(1, 2): 30, **{(i, j): 10 for i in (1, 2) for j in (3, 4, 5)}} and sum(r["kind"] == 0 for r in got) == 7
        assert sum(r["work"] for r in got if r["kind"] == 2) == 90 == sum(r["work"] for r in got if r["kind"] == 1)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_slot_in_columns_is_the_slot_of_the_array(spark):
    t = spark.range(200).select(*[((F.col("id") * (7919 + i)) % 100_003).cast("int").alias(f"c{i}") for i in (1, 2, 3)])
    assert t.where(sl.slot_of(F.array("c1", "c2", "c3")) != sl.slot_of_columns(["c1", "c2", "c3"])).count() == 0


def test_runs_over_the_same_lines_store_them_once(spark, monkeypatch):
    stored, keep = [], mine.keep
    monkeypatch.setattr(mine, "keep", lambda df, name="table": stored.append(name) or keep(df, name))
    assert len(QUERIES["w18_variants"](spark, SF).collect()) == 3
    assert stored.count("lines") == stored.count("baskets") == 1 and stored.count("large2") == 3
