"""Mining on hand-made baskets: thresholds, ties, schemes, independence of placement."""

import random
from itertools import combinations

import pytest

from evenmine.functions.durable import keep
from evenmine.operators import baskets as bk
from evenmine.operators import candidates as cd
from evenmine.operators import count as ct
from evenmine.operators import items as it
from evenmine.operators import mine
from evenmine.operators import slots as sl
from evenmine.operators import weights as wt
from evenmine.plans import adaptive


def lines_frame(spark, baskets):
    return spark.createDataFrame([(t, i) for t, b in enumerate(baskets) for i in b], "tid bigint, item string")


def brute(baskets, bound):
    out = {}
    items = sorted({i for b in baskets for i in b})
    for k in range(1, len(items) + 1):
        found = {c: n for c in combinations(items, k) if (n := sum(set(c) <= set(b) for b in baskets)) >= bound}
        if not found:
            break
        out |= {"|".join(c): n for c, n in found.items()}
    return out


@pytest.fixture(scope="module")
def drawn():
    rng = random.Random(5)
    return [sorted(rng.sample("abcdefgh", rng.randint(1, 6))) for _ in range(60)]


def test_levelwise_against_brute_force(spark, drawn):
    m = mine.levelwise(lines_frame(spark, drawn), "0.2")
    assert {r["label"]: r["support"] for r in m.labelled().collect()} == brute(drawn, 12)


def test_masks_and_extension_agree(spark, drawn):
    lines = keep(lines_frame(spark, drawn))
    m = mine.levelwise(lines, "0.1", 3)
    ids = sorted(r[0][0] for r in m.large[1].select("itemset").collect())
    cands = keep(cd.generate(m.large[2], 3))
    found = [ct.by_mask(m.baskets, 3, cands, ids), ct.by_extension(m.baskets, 3, m.large, cands)]
    one, two = ({tuple(r["itemset"]): r["support"] for r in f.collect()} for f in found)
    assert one == two and one


def test_strict_and_inclusive_bounds():
    assert mine.min_count("0.5", 10) == 5
    assert mine.min_count("0.5", 10, strict=True) == 6
    assert mine.min_count("0.33", 10) == mine.min_count("0.33", 10, strict=True) == 4
    assert mine.min_count("0.000001", 10) == 1
    for bad in ("0", "-0.1", "1.5"):
        with pytest.raises(ValueError):
            mine.min_count(bad, 10)


def test_duplicates_nulls_and_single_items(spark):
    raw = spark.createDataFrame([(1, "a"), (1, "a"), (None, "a"), (1, None), (2, "b")], "tid bigint, item string")
    lines = bk.distinct_lines(raw)
    assert lines.count() == 2
    assert {r["label"] for r in mine.levelwise(lines, "0.5").labelled().collect()} == {"a", "b"}


def test_empty_baskets_with_headers(spark):
    lines = lines_frame(spark, [["a"]])
    out = bk.build(lines, it.dictionary(lines), spark.createDataFrame([(0,), (7,)], "tid bigint"))
    assert {r["tid"]: r["items"] for r in out.collect()} == {0: [1], 7: []}


def test_ranged_dictionary_equals_window(spark, drawn):
    lines = keep(lines_frame(spark, drawn))
    assert it.dictionary(lines).exceptAll(it.dictionary(lines, limit=0)).count() == 0


def test_schemes_agree_for_any_map(spark, drawn):
    lines = keep(lines_frame(spark, drawn))
    m = mine.levelwise(lines, "0.2", 2)
    placed = bk.by_layout(m.baskets, "set1")
    cands = keep(cd.join_step(m.large[1], 2))
    expected = {tuple(r["itemset"]): r["support"] for r in ct.by_expansion(m.baskets, 2).collect()}
    maps = [[(0, 4096, 1)], [(0, 1, 3), (1, 2000, 2), (2000, 4096, 1)]]
    results = [ct.replicated(placed, 2, cands), *[ct.hybrid(placed, 2, cands, 4, g) for g in (1, 2, 4)], ct.by_bitmap(m.baskets, 2, cands)]
    results += [ct.partitioned(placed, 2, cands, x, ship) for x in maps for ship in ("raw", "combined")]
    for r in results:
        assert {tuple(x["itemset"]): x["support"] for x in r.collect()} == expected


@pytest.mark.parametrize("policy", ["none", "cm", "tm", "cm+tm"])
def test_answers_do_not_depend_on_the_policy(spark, drawn, policy):
    lines = keep(lines_frame(spark, drawn))
    m, log = adaptive.run(lines, "0.2", "set2", policy, schedule=(0.2, 0.6, 1.0))
    assert {r["label"]: r["support"] for r in m.labelled().collect()} == brute(drawn, 12)
    for k in {r[0] for r in log.loads}:
        mine_k = [r for r in log.loads if r[0] == k]
        assert sum(r[5] for r in mine_k) == sum(r[6] for r in mine_k) and sum(r[3] for r in mine_k) == sum(r[4] for r in mine_k) == m.baskets.count()


def test_weights_bound_supports_and_slots_cover(spark, drawn):
    m = mine.levelwise(lines_frame(spark, drawn), "0.2", 2)
    cands = cd.generate(m.large[2], 3)
    est = wt.estimate(cands, m.large[2], 3)
    assert wt.audit(est, ct.by_extension(m.baskets, 3, m.large)).count() == 0
    by_slot = wt.by_slot(est)
    lanes = wt.by_lane(by_slot, sl.uniform_map(spark, [1, 2, 3]))
    assert lanes.agg({"weight": "sum"}).first()[0] == by_slot.agg({"weight": "sum"}).first()[0]


def test_pruning_removes_only_hopeless_candidates(spark, drawn):
    m = mine.levelwise(lines_frame(spark, drawn), "0.2", 2)
    joined = cd.join_step(m.large[2], 3)
    gone = joined.join(cd.prune(joined, m.large[2], 3), "itemset", "left_anti")
    counted = ct.by_extension(m.baskets, 3, {})
    assert gone.join(counted, "itemset").where(f"support >= {m.bound}").count() == 0
