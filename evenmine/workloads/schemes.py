"""Parallel schemes and baselines: all return the same counts; what differs is where candidates live and what moves."""

from __future__ import annotations

from pyspark.sql import functions as F

from evenmine.functions.durable import keep
from evenmine.operators import baskets as bk
from evenmine.operators import candidates as cd
from evenmine.operators import count as ct
from evenmine.operators import items as it
from evenmine.operators import measures, mine, sequences, taxonomy
from evenmine.operators import slots as sl
from evenmine.sources.tables import table
from evenmine.workloads.mining import BASE, HALF, mined_of
from evenmine.workloads.registry import LINES, all_large, label, mined, query, slot_sql

PAIRS = f"{mined(BASE, HALF, 2)} SELECT {label(2)} AS label, support FROM l2"
MAP4 = [(1024 * i, 1024 * (i + 1), i + 1) for i in range(4)]
LAYOUT_SQL = "CASE WHEN tid % 8 <= 3 THEN 1 WHEN tid % 8 <= 5 THEN 2 WHEN tid % 8 = 6 THEN 3 ELSE 4 END"


def _pass_two(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=1)
    return m, bk.by_layout(m.baskets, "set1"), keep(cd.join_step(m.large[1], 2), "candidates")


def _named(m, counted):
    return it.with_labels(mine.keep_large(counted, m.bound), m.names).select("label", "support")


@query("b01_sequential", f"{mined(BASE, HALF, 7)} {all_large(7)}")
def b01_sequential(spark, sf_dir):
    """One worker: in every pass a single task reads all baskets and counts all candidates."""
    lines = bk.lines_of(spark, sf_dir, BASE).coalesce(1)
    alone = lambda baskets, k, cands, large: ct.by_extension(baskets.coalesce(1), k, large, cands)
    first = lambda found: ct.by_expansion(found.baskets.coalesce(1), 2)
    return mine.levelwise(lines, HALF, counter=alone, pass_two=first).labelled()


@query("b02_replicated", PAIRS)
def b02_replicated(spark, sf_dir):
    m, baskets, cands = _pass_two(spark, sf_dir)
    return _named(m, ct.replicated(baskets, 2, cands))


@query("b03_bucket_filter", f"{mined('order_brandtype', '0.002', 2)} SELECT {label(2)} AS label, support FROM l2")
def b03_bucket_filter(spark, sf_dir):
    m = mined_of(spark, sf_dir, "order_brandtype", "0.002", 1)
    pairs = ct.packed(ct.expand(m.baskets, 2), 2)
    cands = cd.bucket_filter(pairs, cd.join_step(m.large[1], 2), m.bound, 1 << 16)
    return _named(m, ct.by_expansion(m.baskets, 2, keep(cands, "candidates")))


@query("b04_partitioned", PAIRS)
def b04_partitioned(spark, sf_dir):
    m, baskets, cands = _pass_two(spark, sf_dir)
    return _named(m, ct.partitioned(baskets, 2, cands, MAP4))


@query("b04_raw_traffic", PAIRS)
def b04_raw_traffic(spark, sf_dir):
    """Every generated itemset travels, for measuring only."""
    m, baskets, cands = _pass_two(spark, sf_dir)
    return _named(m, ct.partitioned(baskets, 2, cands, MAP4, ship="raw"))


ROUTED = (
    f"{mined(BASE, HALF, 1)}, e AS (SELECT x.tid, {LAYOUT_SQL.replace('tid', 'x.tid')} AS lane, ({slot_sql(['a.id', 'b.id'])}) * 4 // 4096 + 1 AS dest "
    "FROM r x JOIN r y ON x.tid = y.tid AND x.item < y.item JOIN ids a ON a.item = x.item JOIN ids b ON b.item = y.item)"
)


@query("b04_local_remote", f"{ROUTED} SELECT lane, count(*) AS emitted, count(*) FILTER (lane = dest) AS local, count(*) FILTER (lane <> dest) AS remote FROM e GROUP BY lane")
def b04_local_remote(spark, sf_dir):
    _, baskets, _ = _pass_two(spark, sf_dir)
    return measures.traffic(ct.routed(baskets, 2, MAP4))


@query("c15_traffic", f"{ROUTED}, s AS (SELECT lane, count(*) AS emitted, count(*) FILTER (lane <> dest) AS sent_remote FROM e GROUP BY 1), p AS (SELECT dest AS lane, count(*) AS probes, count(*) FILTER (lane <> dest) AS probes_remote FROM e GROUP BY 1) SELECT lane::INTEGER AS lane, emitted, sent_remote, probes, probes_remote FROM s JOIN p USING (lane)")
def c15_traffic(spark, sf_dir):
    _, baskets, _ = _pass_two(spark, sf_dir)
    routed = ct.routed(baskets, 2, MAP4)
    out = measures.traffic(routed).select("lane", "emitted", F.col("remote").alias("sent_remote"))
    return out.join(measures.received(routed), "lane")


@query("c15_hits", f"{mined(BASE, '0.7', 1)}, w AS (SELECT tid, item, id FROM b JOIN ids USING (item)), g AS (SELECT ({slot_sql(['p.id', 'q.id'])}) * 4 // 4096 + 1 AS lane, x.i1 IS NOT NULL AND y.i1 IS NOT NULL AS hit FROM w p JOIN w q ON p.tid = q.tid AND p.id < q.id LEFT JOIN l1 x ON x.i1 = p.item LEFT JOIN l1 y ON y.i1 = q.item) "
       "SELECT lane::INTEGER AS lane, count(*) AS probes, count(*) FILTER (hit) AS hits, count(*) FILTER (NOT hit) AS misses FROM g GROUP BY 1")
def c15_hits(spark, sf_dir):
    """What probing finds when baskets are not cut to large items first."""
    lines = keep(bk.lines_of(spark, sf_dir, BASE), "lines")
    m = mine.levelwise(lines, "0.7", 1)
    whole = bk.by_layout(bk.build(lines, m.names), "set1")
    return measures.hits(ct.routed(whole, 2, MAP4), keep(cd.join_step(m.large[1], 2), "candidates"), 2)


@query("c16_memory", f"{mined(BASE, HALF, 1)}, c AS (SELECT ({slot_sql(['x.id', 'y.id'])}) * 4 // 4096 + 1 AS lane FROM l1 a JOIN l1 b ON a.i1 < b.i1 JOIN ids x ON x.item = a.i1 JOIN ids y ON y.item = b.i1) SELECT lane::INTEGER AS lane, count(*) AS candidates, count(*) * 16 AS bytes, count(*) * 16 > 1200 AS overflow FROM c GROUP BY 1")
def c16_memory(spark, sf_dir):
    _, _, cands = _pass_two(spark, sf_dir)
    return measures.memory(cands.withColumn("lane", sl.owner(sl.slot_of(F.col("itemset")), MAP4)), 2, 1200)


for _g in (1, 2, 4):

    @query("b05_hybrid" if _g == 2 else f"b05_hybrid_{_g}", PAIRS)
    def b05_hybrid(spark, sf_dir, groups=_g):
        m, baskets, cands = _pass_two(spark, sf_dir)
        return _named(m, ct.hybrid(baskets, 2, cands, 4, groups))


_EDGES = "SELECT DISTINCT p_brand || p_type AS child, p_brand AS parent FROM part"
_EXTENDED = f"SELECT DISTINCT tid, item FROM (SELECT tid, item FROM ({LINES['order_brandtype']}) UNION ALL SELECT tid, parent FROM ({LINES['order_brandtype']}) JOIN ({_EDGES}) ON item = child)"


@query("b06_generalised", f"{mined('order_brandtype', '0.02', 2, lines=_EXTENDED)} SELECT {label(1)} AS label, support FROM l1 UNION ALL SELECT {label(2)}, support FROM l2 WHERE NOT EXISTS (SELECT 1 FROM ({_EDGES}) WHERE (child = i1 AND parent = i2) OR (child = i2 AND parent = i1))")
def b06_generalised(spark, sf_dir):
    part = table(spark, sf_dir, "part", "p_brand", "p_type").distinct()
    edges = part.select(F.concat("p_brand", "p_type").alias("child"), F.col("p_brand").alias("parent"))
    return taxonomy.levelwise(bk.lines_of(spark, sf_dir, "order_brandtype"), edges, "0.02", 2).select("label", "support")


_SEQUENCES = "WITH e AS (SELECT DISTINCT o_custkey AS tid, o_orderdate::DATE AS d, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey), n AS (SELECT count(DISTINCT tid) AS n FROM e)"
_TWO = f"{_SEQUENCES} SELECT x.item AS first_item, y.item AS then_item, count(DISTINCT x.tid) AS support FROM e x JOIN e y ON x.tid = y.tid AND x.d < y.d GROUP BY 1, 2 HAVING count(DISTINCT x.tid) >= (SELECT (n * 5 + 9) // 10 FROM n)"


def _events(spark, sf_dir):
    """(tid, at, item): what a customer ordered on which day."""
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    part = table(spark, sf_dir, "part", "p_partkey", "p_type")
    lines = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey")
    events = lines.join(part, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return events.select(F.col("o_custkey").alias("tid"), F.to_date("o_orderdate").alias("at"), F.col("p_type").alias("item"))


@query("b07_sequences2", _TWO)
def b07_sequences2(spark, sf_dir):
    return sequences.pairs(_events(spark, sf_dir), "0.5")


@query("b07_sequences", f"{_SEQUENCES}, p AS (SELECT x.tid, x.item AS a, y.item AS b, y.d FROM e x JOIN e y ON x.tid = y.tid AND x.d < y.d) "
       "SELECT 3 AS k, a || '>' || b || '>' || z.item AS label, count(DISTINCT p.tid) AS support FROM p JOIN e z ON z.tid = p.tid AND p.d < z.d GROUP BY 2 HAVING count(DISTINCT p.tid) >= (SELECT (n * 5 + 9) // 10 FROM n) "
       "UNION ALL SELECT 2, a || '>' || b, count(DISTINCT tid) FROM p GROUP BY 2 HAVING count(DISTINCT tid) >= (SELECT (n * 5 + 9) // 10 FROM n) "
       "UNION ALL SELECT 1, item, count(DISTINCT tid) FROM e GROUP BY 2 HAVING count(DISTINCT tid) >= (SELECT (n * 5 + 9) // 10 FROM n)")
def b07_sequences(spark, sf_dir):
    """Level by level: sequences of one, two and three items."""
    return sequences.levelwise(_events(spark, sf_dir), "0.5", 3).select("k", F.array_join("pattern", ">").alias("label"), "support")


@query("b07_prefixspan", _TWO)
def b07_prefixspan(spark, sf_dir):
    """The library's sequential patterns on the same events, for parity."""
    return sequences.library_pairs(_events(spark, sf_dir), 0.5)


@query("b10_fpgrowth", f"{mined(BASE, HALF, 7)} {all_large(7)}")
def b10_fpgrowth(spark, sf_dir):
    """An independent answer: pattern growth from the Spark API."""
    from pyspark.ml.fpm import FPGrowth

    baskets = bk.lines_of(spark, sf_dir, BASE).groupBy("tid").agg(F.collect_set("item").alias("items"))
    found = FPGrowth(itemsCol="items", minSupport=float(HALF)).fit(baskets).freqItemsets
    return found.select(F.size("items").alias("k"), F.array_join(F.array_sort("items"), "|").alias("label"), F.col("freq").alias("support"))


@query("w1_layout", f"WITH b AS ({LINES[BASE]}), t AS (SELECT DISTINCT tid FROM b) SELECT {LAYOUT_SQL} AS lane, count(*) AS baskets FROM t GROUP BY 1")
def w1_layout(spark, sf_dir):
    return bk.by_layout(bk.lines_of(spark, sf_dir, BASE).select("tid").distinct(), "set1").groupBy("lane").agg(F.count("*").alias("baskets"))


@query("w2_layout", f"WITH b AS ({LINES[BASE]}), t AS (SELECT DISTINCT tid FROM b) SELECT CASE WHEN tid % 12 <= 7 THEN 1 WHEN tid % 12 <= 9 THEN 2 WHEN tid % 12 = 10 THEN 3 ELSE 4 END AS lane, count(*) AS baskets FROM t GROUP BY 1")
def w2_layout(spark, sf_dir):
    return bk.by_layout(bk.lines_of(spark, sf_dir, BASE).select("tid").distinct(), "set2").groupBy("lane").agg(F.count("*").alias("baskets"))


@query("w3_lanes", "SELECT * FROM (VALUES (1, 1.0::DOUBLE, 10.0::DOUBLE), (2, 1.0, 10.0), (3, 1.0, 10.0), (4, 1.665, 8.0)) v(lane, cpu_rate, disk_mb_s)")
def w3_lanes(spark, sf_dir):
    from evenmine.plans.model import lanes_t1

    return lanes_t1(spark)
