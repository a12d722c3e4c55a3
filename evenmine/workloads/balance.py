"""Load balancing step by step: weights, samples, coefficients, remaining times, skew, candidate and basket migration plans."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import keep
from evenmine.operators import baskets as bk
from evenmine.operators import candidates as cd
from evenmine.operators import count as ct
from evenmine.operators import items as it
from evenmine.operators import slots as sl
from evenmine.operators import weights as wt
from evenmine.plans import control, model, solve
from evenmine.workloads.mining import BASE, HALF, mined_of
from evenmine.workloads.registry import candidate_sql, mined, query, slot_sql, tick_sql
from evenmine.workloads.schemes import LAYOUT_SQL, MAP4

SLOT = slot_sql(["x.id", "y.id"])
LAYOUT2_SQL = "CASE WHEN tid % 12 <= 7 THEN 1 WHEN tid % 12 <= 9 THEN 2 WHEN tid % 12 = 10 THEN 3 ELSE 4 END"


def chain(layout: str = "set1") -> str:
    """WITH clause up to the solved weights after the first of eight intervals."""
    place = LAYOUT_SQL if layout == "set1" else LAYOUT2_SQL
    return f"""{mined(BASE, HALF, 1)}, {candidate_sql(2)},
lanes(lane, rate, disk) AS (VALUES (1, 1.0::DOUBLE, 10.0::DOUBLE), (2, 1.0, 10.0), (3, 1.0, 10.0), (4, 1.665, 8.0)),
cw AS (SELECT i1 || '|' || i2 AS label, x.id AS ix, y.id AS iy, w, {SLOT} AS slot FROM c2 JOIN ids x ON x.item = i1 JOIN ids y ON y.item = i2),
sw AS (SELECT slot, slot * 4 // 4096 + 1 AS lane, count(*) AS candidates, sum(w)::BIGINT AS weight FROM cw GROUP BY slot),
lw AS (SELECT lane, sum(candidates)::BIGINT AS candidates, sum(weight)::BIGINT AS cv FROM sw GROUP BY lane),
bl AS (SELECT tid, {place} AS lane, count(*) AS t FROM r GROUP BY tid),
bc AS (SELECT *, {tick_sql()} AS tick FROM bl),
pr AS (SELECT bc.tick, bc.lane AS src, ({SLOT}) AS slot FROM r p JOIN r q ON p.tid = q.tid AND p.item < q.item JOIN ids x ON x.item = p.item JOIN ids y ON y.item = q.item JOIN bc ON bc.tid = p.tid),
se AS (SELECT tick, lane, count(*) AS baskets, sum(t * (t - 1) // 2)::BIGINT AS emitted FROM bc GROUP BY 1, 2),
sp AS (SELECT tick, slot * 4 // 4096 + 1 AS lane, count(*) AS probes FROM pr GROUP BY 1, 2),
s AS (SELECT tick, lane, coalesce(baskets, 0) AS baskets, coalesce(emitted, 0) AS emitted, coalesce(probes, 0) AS probes,
             coalesce(emitted, 0) * 1.0e-4::DOUBLE / rate AS gen_s, coalesce(probes, 0) * 1.6e-4::DOUBLE / rate AS probe_s
      FROM se FULL JOIN sp USING (tick, lane) JOIN lanes USING (lane)),
fr0 AS (SELECT lane, CASE WHEN probe_s > 0 THEN probe_s / (cv * (SELECT sum(baskets) FROM s WHERE tick = 1)) END AS p, CASE WHEN baskets > 0 THEN gen_s / baskets END AS e, cv, disk, baskets AS b1 FROM s JOIN lw USING (lane) JOIN lanes USING (lane) WHERE tick = 1),
f AS (SELECT lane, coalesce(p, e / (SELECT median(e / p) FROM fr0), (SELECT median(p) FROM fr0)) AS c_probe, coalesce(e, p * (SELECT median(e / p) FROM fr0), (SELECT median(e) FROM fr0)) AS c_emit, cv, disk, b1 FROM fr0),
rem AS (SELECT lane, sum(baskets)::BIGINT AS baskets FROM s WHERE tick > 1 GROUP BY lane),
z AS (SELECT f.lane, baskets, c_emit, c_emit * baskets AS emit_s, c_probe * (SELECT sum(baskets) FROM rem) AS a, cv::DOUBLE AS cv FROM f JOIN rem USING (lane)),
rs AS (SELECT *, emit_s + a * cv AS rest_s FROM z),
pre AS (SELECT *, (sum(cv) OVER () + sum(emit_s / a) OVER w) / sum(1 / a) OVER w AS t, (sum(cv) OVER () + sum(emit_s / a) OVER ()) / sum(1 / a) OVER () AS t_all FROM rs
        WINDOW w AS (ORDER BY emit_s, lane ROWS UNBOUNDED PRECEDING)),
lv AS (SELECT *, (SELECT t FROM pre WHERE t > emit_s ORDER BY emit_s DESC, lane DESC LIMIT 1) AS level FROM pre),
tg AS (SELECT lane, greatest(0.0, (level - emit_s) / a) AS target, (SELECT max(emit_s) FROM lv) <= t_all AS feasible FROM lv)"""


@dataclass
class Setting:
    """Pass 2 of the unequal four-lane unit, sampled and fitted after the first interval."""

    names: DataFrame
    cands: DataFrame
    weights: DataFrame
    slot_weight: DataFrame
    lane_weight: DataFrame
    baskets: DataFrame
    samples: DataFrame
    lanes: DataFrame

    def coefficients(self, include_io: bool = False) -> DataFrame:
        first = self.samples.where("tick = 1")
        return model.fit(first, self.lane_weight, self.lanes if include_io else None)

    def rest(self, shares: DataFrame | None = None) -> DataFrame:
        left = self.samples.where("tick > 1").groupBy("lane").agg(F.sum("baskets").alias("baskets"))
        return model.rest(self.coefficients(), left, self.lane_weight, shares)


def setting(spark, sf_dir: str, layout: str = "set1") -> Setting:
    m = mined_of(spark, sf_dir, max_k=1)
    cands = keep(cd.join_step(m.large[1], 2), "candidates")
    w = keep(wt.estimate(cands, m.large[1], 2), "weights")
    by_slot = keep(wt.by_slot(w).withColumn("lane", sl.owner(F.col("slot"), MAP4)), "slots")
    lane_weight = keep(by_slot.groupBy("lane").agg(F.sum("candidates").alias("candidates"), F.sum("weight").alias("cv")), "lanes")
    placed = keep(model.chunked(bk.by_layout(m.baskets, layout)), "chunks")
    lanes = model.lanes_t1(spark)
    return Setting(m.names, cands, w, by_slot, lane_weight, placed, keep(model.samples(placed, MAP4, lanes), "samples"), lanes)


def _weight_sql(k: int) -> str:
    return f"{mined(BASE, HALF, k - 1)}, {candidate_sql(k)} SELECT " + " || '|' || ".join(f"i{i}" for i in range(1, k + 1)) + f" AS label, w AS weight FROM c{k}"


for _k in (2, 3):

    @query(f"m15_weight{_k}", _weight_sql(_k))
    def m15_weight(spark, sf_dir, k=_k):
        m = mined_of(spark, sf_dir, max_k=k - 1)
        cands = cd.generate(m.large[k - 1], k)
        return it.with_labels(wt.estimate(cands, m.large[k - 1], k), m.names).select("label", "weight")


@query("m15_unit", f"{mined(BASE, HALF, 1)}, {candidate_sql(2)} SELECT i1 || '|' || i2 AS label, 1::BIGINT AS weight FROM c2")
def m15_unit(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=1)
    return it.with_labels(wt.unit(cd.join_step(m.large[1], 2)), m.names).select("label", "weight")


@query("m15_bound", f"{mined(BASE, HALF, 2)}, {candidate_sql(2)} SELECT count(*) AS violations FROM c2 JOIN (SELECT i1, i2, count(*) AS n FROM g2 GROUP BY 1, 2) USING (i1, i2) WHERE w < n")
def m15_bound(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=1)
    est = wt.estimate(cd.join_step(m.large[1], 2), m.large[1], 2)
    return wt.audit(est, ct.by_expansion(m.baskets, 2)).agg(F.count("*").alias("violations"))


@query("m15_learned", f"{chain()}, sn AS (SELECT slot, count(*) AS seen FROM pr WHERE tick <= 4 GROUP BY slot), fr AS (SELECT count(*) FILTER (tick <= 4)::DOUBLE / count(*) AS f FROM bc), "
       "j AS (SELECT slot, weight, coalesce(seen, 0) AS seen FROM sw LEFT JOIN sn USING (slot)), k AS (SELECT sum(seen) / (f * sum(weight)) AS scale FROM j, fr GROUP BY f) SELECT slot::INTEGER AS slot, round(seen + (1 - f) * scale * weight, 6) AS predicted FROM j, k, fr")
def m15_learned(spark, sf_dir):
    x = setting(spark, sf_dir)
    seen = ct.expand(x.baskets.where("tick <= 4"), 2).groupBy(sl.slot_of(F.array("c1", "c2")).alias("slot")).agg(F.count("*").alias("seen"))
    n = x.baskets.agg(F.sum((F.col("tick") <= 4).cast("double")).alias("a"), F.count("*").alias("b")).first()
    return wt.learned(x.slot_weight.select("slot", "weight"), seen, n["a"] / n["b"]).select("slot", F.round("predicted", 6).alias("predicted"))


@query("m16_slots", f"{chain()} SELECT label, slot::INTEGER AS slot FROM cw")
def m16_slots(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=1)
    cands = cd.join_step(m.large[1], 2).withColumn("slot", sl.slot_of(F.col("itemset")))
    return it.with_labels(cands, m.names).select("label", "slot")


@query("m16_lane_weight", f"{chain()} SELECT lane::INTEGER AS lane, candidates, cv AS weight FROM lw")
def m16_lane_weight(spark, sf_dir):
    x = setting(spark, sf_dir)
    return wt.by_lane(x.slot_weight.drop("lane"), sl.uniform_map(spark, [1, 2, 3, 4]))


@query("m17_samples", f"{chain()} SELECT tick::INTEGER AS tick, lane::INTEGER AS lane, baskets, emitted, probes, round(gen_s, 6) AS gen_s, round(probe_s, 6) AS probe_s FROM s")
def m17_samples(spark, sf_dir):
    return setting(spark, sf_dir).samples.select("tick", "lane", "baskets", "emitted", "probes", F.round("gen_s", 6).alias("gen_s"), F.round("probe_s", 6).alias("probe_s"))


@query("m18_coeffs", f"{chain()} SELECT lane::INTEGER AS lane, round(c_probe * 1e9, 3) AS c_probe_ns, round(c_emit, 6) AS c_emit FROM f")
def m18_coeffs(spark, sf_dir):
    return setting(spark, sf_dir).coefficients().select("lane", F.round(F.col("c_probe") * 1e9, 3).alias("c_probe_ns"), F.round("c_emit", 6).alias("c_emit"))


@query("m18_with_io", f"{chain()} SELECT lane::INTEGER AS lane, round(c_probe * 1e9, 3) AS c_probe_ns, round(c_emit + 80.0 / (disk * 1e6), 9) AS c_emit FROM f")
def m18_with_io(spark, sf_dir):
    """With the read term that the model usually leaves out."""
    return setting(spark, sf_dir).coefficients(True).select("lane", F.round(F.col("c_probe") * 1e9, 3).alias("c_probe_ns"), F.round("c_emit", 9).alias("c_emit"))


@query("m19_rest", f"{chain()} SELECT lane::INTEGER AS lane, round(emit_s, 6) AS rest_emit_s, round(rest_s, 6) AS rest_s FROM rs")
def m19_rest(spark, sf_dir):
    return setting(spark, sf_dir).rest().select("lane", F.round("rest_emit_s", 6).alias("rest_emit_s"), F.round("rest_s", 6).alias("rest_s"))


@query("m20_skew", f"{chain()} SELECT round((max(rest_s) - min(rest_s)) / avg(rest_s), 6) AS skew, (max(rest_s) - min(rest_s)) / avg(rest_s) > 0.2 AS exceeds FROM rs")
def m20_skew(spark, sf_dir):
    return model.skew(setting(spark, sf_dir).rest()).select(F.round("skew", 6).alias("skew"), "exceeds")


@query("c09_skew", f"{chain()}, q AS (SELECT k.tick AS t, s.lane, sum(gen_s + probe_s) FILTER (s.tick > k.tick) AS rest FROM s, (SELECT DISTINCT tick FROM s WHERE tick < 8) k GROUP BY 1, 2) SELECT t::INTEGER AS tick, round((max(rest) - min(rest)) / avg(rest), 6) AS skew FROM q GROUP BY t")
def c09_skew(spark, sf_dir):
    """Skew of the true remaining times after every interval, without balancing."""
    s = setting(spark, sf_dir).samples
    ticks = s.select(F.col("tick").alias("t")).where("tick < 8").distinct()
    later = s.join(F.broadcast(ticks), F.col("tick") > F.col("t")).groupBy("t", "lane").agg(F.sum(F.col("gen_s") + F.col("probe_s")).alias("rest_s"))
    spread = (F.max("rest_s") - F.min("rest_s")) / F.avg("rest_s")
    return later.groupBy(F.col("t").alias("tick")).agg(F.round(spread, 6).alias("skew"))


@query("m21_solve", f"{chain('set2')} SELECT lane::INTEGER AS lane, round(target, 3) AS target FROM tg")
def m21_solve(spark, sf_dir):
    return solve.solve_weights(setting(spark, sf_dir, "set2").rest()).select("lane", F.round("target", 3).alias("target"))


@query("m21_rescale", f"{chain('set2')}, q AS (SELECT lane, greatest(0.0, (t_all - emit_s) / a) AS raw, cv FROM lv) SELECT lane::INTEGER AS lane, round(raw, 3) AS zero_only, round(raw * sum(cv) OVER () / sum(raw) OVER (), 3) AS zero_rescale FROM q")
def m21_rescale(spark, sf_dir):
    r = setting(spark, sf_dir, "set2").rest()
    only = solve.solve_weights(r, "zero_only").select("lane", F.round("target", 3).alias("zero_only"))
    return only.join(solve.solve_weights(r, "zero_rescale").select("lane", F.round("target", 3).alias("zero_rescale")), "lane")


@query("m21_feasible", f"SELECT 'set1' AS layout, bool_and(feasible) AS feasible FROM ({chain()} SELECT * FROM tg) UNION ALL SELECT 'set2', bool_and(feasible) FROM ({chain('set2')} SELECT * FROM tg)")
def m21_feasible(spark, sf_dir):
    """Whether candidate migration alone can level the lanes."""
    one = [solve.solve_weights(setting(spark, sf_dir, name).rest()).agg(F.lit(name).alias("layout"), F.bool_and("feasible").alias("feasible")) for name in ("set1", "set2")]
    return one[0].union(one[1])


def _moves_sql(units: str, order: str) -> str:
    """Surplus units laid against deficits."""
    return f"""{chain()}, un AS ({units}),
bf AS (SELECT un.*, target, coalesce(sum(weight) OVER (PARTITION BY un.lane ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE AS before FROM un JOIN tg ON un.lane = tg.lane),
spr AS (SELECT *, coalesce(sum(weight) OVER (ORDER BY lane, {order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE AS x FROM bf WHERE before >= target),
lk AS (SELECT tg.lane, target - coalesce(cv, 0) AS gap FROM tg LEFT JOIN lw USING (lane) WHERE target > coalesce(cv, 0)),
rg AS (SELECT lane AS to_lane, sum(gap) OVER (ORDER BY lane) AS hi, sum(gap) OVER (ORDER BY lane) - gap AS lo, sum(gap) OVER () AS fin FROM lk)
SELECT spr.lane::INTEGER AS from_lane, to_lane::INTEGER AS to_lane, count(*) AS moved, sum(weight)::BIGINT AS weight FROM spr JOIN rg ON least(x, fin - 1e-9) >= lo AND least(x, fin - 1e-9) < hi GROUP BY 1, 2"""


def _summed(moves: DataFrame) -> DataFrame:
    return moves.groupBy("from_lane", "to_lane").agg(F.count("*").alias("moved"), F.sum("weight").alias("weight"))


@query("m22_reassign", _moves_sql("SELECT slot, lane, weight FROM sw", "slot"))
def m22_reassign(spark, sf_dir):
    x = setting(spark, sf_dir)
    return _summed(solve.reassign(x.slot_weight.select("slot", "lane", "weight"), solve.solve_weights(x.rest()), ["slot"]))


@query("m22_grain", _moves_sql("SELECT slot, ix, iy, slot * 4 // 4096 + 1 AS lane, w AS weight FROM cw", "slot, ix, iy"))
def m22_grain(spark, sf_dir):
    """The finer grain: itemset by itemset, at the price of a row per candidate."""
    x = setting(spark, sf_dir)
    slot = sl.slot_of(F.col("itemset"))
    units = x.weights.select(slot.alias("slot"), F.col("itemset")[0].alias("ix"), F.col("itemset")[1].alias("iy"), sl.owner(slot, MAP4).alias("lane"), "weight")
    return _summed(solve.reassign(units, solve.solve_weights(x.rest()), ["slot", "ix", "iy"]))


CUT = f"""{chain()}, px AS (SELECT slot, lane, weight, coalesce(sum(weight) OVER (ORDER BY slot ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::DOUBLE AS x FROM sw),
rg AS (SELECT lane AS to_lane, sum(target) OVER (ORDER BY lane) AS hi, sum(target) OVER (ORDER BY lane) - target AS lo, sum(target) OVER () AS fin FROM tg WHERE target > 0)
SELECT lane::INTEGER AS from_lane, to_lane::INTEGER AS to_lane, count(*) AS moved, sum(weight)::BIGINT AS weight FROM px JOIN rg ON least(x, fin - 1e-9) >= lo AND least(x, fin - 1e-9) < hi WHERE lane <> to_lane GROUP BY 1, 2"""


@query("m22_cut", CUT)
def m22_cut(spark, sf_dir):
    x = setting(spark, sf_dir)
    return _summed(solve.cut(x.slot_weight.select("slot", "lane", "weight"), solve.solve_weights(x.rest())))


@query("c17_migration_cost", f"SELECT 'reassign' AS grain, sum(moved)::BIGINT AS slots, sum(weight)::BIGINT AS weight FROM ({_moves_sql('SELECT slot, lane, weight FROM sw', 'slot')}) UNION ALL SELECT 'cut', sum(moved)::BIGINT, sum(weight)::BIGINT FROM ({CUT})")
def c17_migration_cost(spark, sf_dir):
    x = setting(spark, sf_dir)
    units, targets = x.slot_weight.select("slot", "lane", "weight"), solve.solve_weights(x.rest())
    total = lambda name, moves: moves.agg(F.lit(name).alias("grain"), F.count("*").alias("slots"), F.sum("weight").alias("weight"))
    return total("reassign", solve.reassign(units, targets, ["slot"])).union(total("cut", solve.cut(units, targets)))


@query("b12_static_rate", f"{chain()} SELECT lane::INTEGER AS lane, round(rate * (SELECT sum(cv) FROM lw) / (SELECT sum(rate) FROM lanes), 3) AS target FROM lanes")
def b12_static_rate(spark, sf_dir):
    """Placement by speeds known beforehand, the foil of a scheme that needs none: the solve without emit work."""
    x = setting(spark, sf_dir)
    flat = x.lanes.join(x.lane_weight, "lane").select("lane", F.lit(0.0).alias("rest_emit_s"), (1 / F.col("cpu_rate")).alias("per_weight"), "cv")
    return solve.solve_weights(flat).select("lane", F.round("target", 3).alias("target"))


SHARES = [(1, 3, 0.2), (1, 4, 0.35), (2, 4, 0.1)]
SHARES_SQL = "sh(giver, taker, share) AS (VALUES (1, 3, 0.2::DOUBLE), (1, 4, 0.35), (2, 4, 0.1))"


def _shares(spark):
    return spark.createDataFrame(SHARES, "giver int, taker int, share double")


@query("m19_rest_shares", f"{chain('set2')}, {SHARES_SQL}, ex AS (SELECT lane, baskets - coalesce((SELECT sum(share) FROM sh WHERE giver = lane), 0) * baskets + coalesce((SELECT sum(share * q.baskets) FROM sh JOIN rem q ON q.lane = giver WHERE taker = z.lane), 0) AS n FROM z) "
       "SELECT z.lane::INTEGER AS lane, round(c_emit * n, 6) AS rest_emit_s, round(c_emit * n + a * cv, 6) AS rest_s FROM z JOIN ex ON z.lane = ex.lane")
def m19_rest_shares(spark, sf_dir):
    """Remaining times while baskets are delegated: a lane expands what it keeps and what it is sent."""
    return setting(spark, sf_dir, "set2").rest(_shares(spark)).select("lane", F.round("rest_emit_s", 6).alias("rest_emit_s"), F.round("rest_s", 6).alias("rest_s"))


@query("m24_delegated", f"{chain('set2')}, {SHARES_SQL}, a AS (SELECT giver, taker, share * baskets AS x FROM sh JOIN rem ON rem.lane = giver) SELECT taker::INTEGER AS lane, giver::INTEGER AS other, round(x, 6) AS delegated FROM a UNION ALL SELECT giver, taker, round(-x, 6) FROM a")
def m24_delegated(spark, sf_dir):
    return solve.delegated(_shares(spark), setting(spark, sf_dir, "set2").rest()).select("lane", "other", F.round("delegated", 6).alias("delegated"))


TRANSPORT = f"""{chain('set2')}, af AS (SELECT lane, baskets, c_emit, emit_s + a * target AS rest_s FROM lv JOIN tg USING (lane)),
ov AS (SELECT *, (rest_s - (SELECT sum(rest_s / c_emit) / sum(1 / c_emit) FROM af)) / c_emit AS over_b FROM af),
gv AS (SELECT lane AS giver, baskets, sum(least(over_b, baskets)) OVER (ORDER BY lane) AS ghi, sum(least(over_b, baskets)) OVER (ORDER BY lane) - least(over_b, baskets) AS glo FROM ov WHERE over_b > 1e-9),
tk AS (SELECT lane AS taker, sum(-over_b) OVER (ORDER BY lane) AS thi, sum(-over_b) OVER (ORDER BY lane) + over_b AS tlo FROM ov WHERE over_b < -1e-9)
SELECT giver::INTEGER AS giver, taker::INTEGER AS taker, round((least(ghi, thi) - greatest(glo, tlo)) / baskets, 6) AS share FROM gv JOIN tk ON glo < thi AND tlo < ghi"""


def _after_weights(x: Setting) -> DataFrame:
    """Remaining times once the solved weights are in place."""
    r = x.rest()
    t = solve.solve_weights(r)
    return r.join(t, "lane").select("lane", "baskets", "c_emit", (F.col("rest_emit_s") + F.col("per_weight") * F.col("target")).alias("rest_s"))


@query("m25_transport", TRANSPORT)
def m25_transport(spark, sf_dir):
    return solve.transport_shares(_after_weights(setting(spark, sf_dir, "set2"))).select("giver", "taker", F.round("share", 6).alias("share"))


@query("m25_climb")
def m25_climb(spark, sf_dir):
    """Hill climbing beside the exact optimum: the spread that each leaves."""
    rows = _after_weights(setting(spark, sf_dir, "set2")).orderBy("lane").collect()
    rest, cost, have = ([float(r[c]) for r in rows] for c in ("rest_s", "c_emit", "baskets"))
    found = control.climb_shares(rest, cost, have)
    after = list(rest)
    for (i, j), v in found.items():
        after[i] -= cost[i] * have[i] * v
        after[j] += cost[j] * have[i] * v
    ideal = sum(r / c for r, c in zip(rest, cost, strict=True)) / sum(1 / c for c in cost)
    return spark.createDataFrame([(rows[i]["lane"], rows[j]["lane"], round(v, 6), round(max(after), 6), round(ideal, 6)) for (i, j), v in sorted(found.items())], "giver int, taker int, share double, finish_s double, ideal_s double")


_POINT = "((((0 * 1000003 + tid % 1000003 + 12345) % 2147483647) * 1000003 + tid % 999983 + 12345) % 2147483647) / 2147483647::DOUBLE"


@query("m26_route", f"{chain()}, {SHARES_SQL}, rg AS (SELECT *, sum(share) OVER (PARTITION BY giver ORDER BY taker) AS hi, sum(share) OVER (PARTITION BY giver ORDER BY taker) - share AS lo FROM sh), u AS (SELECT tid, lane, {_POINT} AS p FROM bl) "
       "SELECT lane::INTEGER AS lane, coalesce(taker, lane)::INTEGER AS expand_lane, count(*) AS baskets FROM u LEFT JOIN rg ON lane = giver AND p >= lo AND p < hi GROUP BY 1, 2")
def m26_route(spark, sf_dir):
    x = setting(spark, sf_dir)
    return solve.route(x.baskets, _shares(spark)).groupBy("lane", "expand_lane").agg(F.count("*").alias("baskets"))


_DECIDE = "SELECT '{n}' AS layout, round((SELECT (max(rest_s) - min(rest_s)) / avg(rest_s) FROM rs), 6) AS skew, CASE WHEN (SELECT (max(rest_s) - min(rest_s)) / avg(rest_s) FROM rs) <= 0.2 THEN 'level' WHEN bool_and(feasible) THEN 'candidates' ELSE 'candidates and baskets' END AS plan FROM tg"


@query("m27_decide", " UNION ALL ".join(f"SELECT * FROM ({chain(n)} {_DECIDE.format(n=n)})" for n in ("set1", "set2")))
def m27_decide(spark, sf_dir):
    """Candidates first; baskets only for what candidates cannot level."""
    out = []
    for name in ("set1", "set2"):
        rows = sorted(setting(spark, sf_dir, name).rest().select("lane", "baskets", "c_emit", "per_weight", "cv").collect())
        left, emit, per, weight = ([float(r[i]) for r in rows] for i in range(1, 5))
        plan = control.decide("cm+tm", emit, per, left, weight, {})
        named = {"candidates": "candidates", "all candidates and baskets": "candidates and baskets"}
        out.append((name, round(plan.skew, 6), named[plan.reason]) if plan else (name, round(control.skew(control.remaining(emit, per, left, weight, {})), 6), "level"))
    return spark.createDataFrame(out, "layout string, skew double, plan string")


VERSIONS = [(1, 1, 0), (2, 1, 0), (3, 1, 0), (4, 1, 0), (4, 3, 1), (1, 4, 1), (2, 4, 1), (3, 5, 1), (4, 6, 2)]


@query("m30_versioned_map", f"{chain()}, v(vlane, from_chunk, version) AS (VALUES {', '.join(map(str, VERSIONS))}), n AS (SELECT tick, lane, count(*) AS baskets FROM bc GROUP BY tick, lane) SELECT tick::INTEGER AS tick, lane::INTEGER AS lane, max(version)::INTEGER AS version, baskets FROM n JOIN v ON vlane = lane AND from_chunk <= tick GROUP BY tick, lane, baskets")
def m30_versioned_map(spark, sf_dir):
    """Migration without a barrier: every lane takes up a new map at its own next chunk (as-of join)."""
    x = setting(spark, sf_dir)
    v = spark.createDataFrame(VERSIONS, "vlane int, from_chunk int, version int")
    chunks = x.baskets.groupBy("tick", "lane").agg(F.count("*").alias("baskets"))
    met = chunks.join(F.broadcast(v), (F.col("lane") == F.col("vlane")) & (F.col("from_chunk") <= F.col("tick")))
    return met.groupBy("tick", "lane", "baskets").agg(F.max_by("version", "from_chunk").alias("version")).select("tick", "lane", "version", "baskets")


@query("m31_pairwise")
def m31_pairwise(spark, sf_dir):
    """Without a coordinator: spread of the remaining times over the rounds of pairwise levelling."""
    rows = setting(spark, sf_dir).rest().orderBy("lane").collect()
    rate = [r for _, r, _ in model.LANES_T1]
    rounds = control.pairwise([float(r["rest_s"]) for r in rows], rate)
    return spark.createDataFrame([(i, round((max(x) - min(x)) / (sum(x) / len(x)), 6)) for i, x in enumerate(rounds)], "round int, skew double")
