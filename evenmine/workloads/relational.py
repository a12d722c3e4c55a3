"""Surrounding operators: what a user of the mining methods needs around them, one query each."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from evenmine.functions import udfs
from evenmine.functions.durable import keep, scratch
from evenmine.operators import baskets as bk
from evenmine.operators import items as it
from evenmine.operators import sequences
from evenmine.operators import slots as sl
from evenmine.plans import model
from evenmine.sources import files, synth
from evenmine.sources.tables import table
from evenmine.workloads.balance import VERSIONS
from evenmine.workloads.mining import BASE, HALF, mined_of
from evenmine.workloads.registry import LINES, all_large, label, mined, query, slot_sql
from evenmine.workloads.runs import sweep
from evenmine.workloads.schemes import LAYOUT_SQL

PARTS = "lineitem JOIN part ON l_partkey = p_partkey"


@query("o01_scan_prune", "SELECT l_returnflag, l_quantity FROM lineitem")
def o01(spark, sf_dir):
    return table(spark, sf_dir, "lineitem", "l_returnflag", "l_quantity")


@query("o02_filter_pushdown", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey BETWEEN 100 AND 5000 AND o_orderpriority IN ('1-URGENT', '2-HIGH')")
def o02(spark, sf_dir):
    o = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderpriority")
    return o.where(F.col("o_orderkey").between(100, 5000) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).drop("o_orderpriority")


@query("o03_null_tests", "SELECT o_orderkey, l_orderkey IS NULL AS is_empty, coalesce(l_orderkey, -1) AS line_key FROM orders LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON o_orderkey = l_orderkey")
def o03(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem", "l_orderkey").distinct()
    j = table(spark, sf_dir, "orders", "o_orderkey").join(lines, F.col("o_orderkey").eqNullSafe(F.col("l_orderkey")), "left")
    return j.select("o_orderkey", F.col("l_orderkey").isNull().alias("is_empty"), F.coalesce("l_orderkey", F.lit(-1)).alias("line_key"))


@query("o04_case_layout", f"SELECT tid, ({LAYOUT_SQL})::INTEGER AS lane FROM (SELECT o_orderkey AS tid FROM orders)")
def o04(spark, sf_dir):
    return bk.by_layout(table(spark, sf_dir, "orders", "o_orderkey").select(F.col("o_orderkey").alias("tid")), "set1")


@query("o05_like_rlike", "SELECT 'part' AS src, p_partkey AS id FROM part WHERE p_name LIKE '%re%' UNION ALL SELECT 'doc', doc_id FROM documents WHERE regexp_matches(text, '[0-9]{3}')")
def o05(spark, sf_dir):
    p = table(spark, sf_dir, "part", "p_partkey", "p_name").where(F.col("p_name").like("%re%")).select(F.lit("part").alias("src"), F.col("p_partkey").alias("id"))
    return p.union(table(spark, sf_dir, "documents", "doc_id", "text").where(F.col("text").rlike("[0-9]{3}")).select(F.lit("doc"), "doc_id"))


@query("o06_hash_sample", f"SELECT o_orderkey FROM orders WHERE ({slot_sql(['o_orderkey'], 1000)}) < 100")
def o06(spark, sf_dir):
    """The same tenth of the rows wherever and however often it is drawn."""
    return table(spark, sf_dir, "orders", "o_orderkey").where(F.pmod(sl.portable_hash(F.array("o_orderkey")), F.lit(1000)) < 100)


@query("o07_roundtrip_formats", "SELECT f AS format, n_nationkey, n_name FROM nation, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) v(f)")
def o07(spark, sf_dir):
    return files.round_trip(table(spark, sf_dir, "nation", "n_nationkey", "n_name"), ["csv", "json", "orc", "parquet"])


@query("o08_partitioned_sink", f"SELECT tid, 3::INTEGER AS lane FROM (SELECT o_orderkey AS tid FROM orders) WHERE ({LAYOUT_SQL}) = 3")
def o08(spark, sf_dir):
    placed = bk.by_layout(table(spark, sf_dir, "orders", "o_orderkey").select(F.col("o_orderkey").alias("tid")), "set1")
    return files.partitioned(placed, "lane").where("lane = 3").select("tid", "lane")


@query("o09_bucketed_sink", "SELECT l_orderkey AS tid, count(*) AS n FROM lineitem GROUP BY 1")
def o09(spark, sf_dir):
    """Bucketed by basket id: the grouping needs no exchange."""
    return files.bucketed(table(spark, sf_dir, "lineitem", F.col("l_orderkey").alias("tid"), "l_partkey"), "tid", 8).groupBy("tid").agg(F.count("*").alias("n"))


@query("o10_python_source", "SELECT DISTINCT l_orderkey AS tid, (l_partkey % 50)::INTEGER AS item FROM lineitem")
def o10(spark, sf_dir):
    """Orders' baskets of fifty kinds of parts, stored in the shared folder and read back by a data source written in Python."""
    path = scratch(spark, "baskets")
    lines = table(spark, sf_dir, "lineitem", F.col("l_orderkey").alias("tid"), (F.col("l_partkey") % 50).cast("int").alias("item"))
    lines.distinct().write.parquet(path)
    spark.dataSource.register(synth.BasketSource)
    return spark.read.format("evenmine_baskets").load(path)


@query("o11_broadcast_join", f"SELECT p_brand, count(*) AS n FROM {PARTS} GROUP BY 1")
def o11(spark, sf_dir):
    from evenmine.functions.durable import small

    p = small(table(spark, sf_dir, "part", "p_partkey", "p_brand"))
    return table(spark, sf_dir, "lineitem", "l_partkey").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("o12_shuffled_hash_join", f"{mined('order_type', '0.05', 2)} SELECT {label(2)} AS label, support FROM l2")
def o12(spark, sf_dir):
    from evenmine.operators import candidates as cd
    from evenmine.operators import count as ct

    m = mined_of(spark, sf_dir, "order_type", "0.05", 1)
    pairs = ct.expand(m.baskets, 2).groupBy("c1", "c2").agg(F.count("*").alias("support"))
    met = pairs.join(ct.columns(cd.join_step(m.large[1], 2), 2).hint("shuffle_hash"), ["c1", "c2"])
    return it.with_labels(ct.packed(met, 2, "support").where(F.col("support") >= m.bound), m.names).select("label", "support")


@query("o13_sort_merge_join", f"WITH b AS ({LINES['order_brand']}) SELECT x.item || '|' || y.item AS label, count(*) AS support FROM b x JOIN b y ON x.tid = y.tid AND x.item < y.item GROUP BY 1")
def o13(spark, sf_dir):
    """Pairs by a self-join on the basket id: the way for very long baskets."""
    b = bk.lines_of(spark, sf_dir, "order_brand")
    x, y = b.select("tid", F.col("item").alias("a")), b.select(F.col("tid").alias("t2"), F.col("item").alias("b"))
    met = x.join(y.hint("merge"), (F.col("tid") == F.col("t2")) & (F.col("a") < F.col("b")))
    return met.groupBy(F.concat_ws("|", "a", "b").alias("label")).agg(F.count("*").alias("support"))


@query("o14_theta_join", "WITH x AS (SELECT DISTINCT p_brand AS b FROM part) SELECT l.b AS lo, r.b AS hi FROM x l JOIN x r ON l.b < r.b")
def o14(spark, sf_dir):
    x = table(spark, sf_dir, "part", "p_brand").distinct()
    return x.select(F.col("p_brand").alias("lo")).join(x.select(F.col("p_brand").alias("hi")), F.col("lo") < F.col("hi"))


@query("o15_range_join", "WITH s AS (SELECT o_orderkey % 4096 AS slot FROM orders) SELECT (slot * 4 // 4096 + 1)::INTEGER AS lane, count(*) AS n FROM s GROUP BY 1")
def o15(spark, sf_dir):
    s = table(spark, sf_dir, "orders", "o_orderkey").select((F.col("o_orderkey") % 4096).cast("int").alias("slot"))
    return sl.assign(s, sl.uniform_map(spark, [1, 2, 3, 4])).groupBy("lane").agg(F.count("*").alias("n"))


_RATES = [(1, 0, 1.0), (1, 10, 0.5), (2, 0, 1.0), (2, 20, 2.0)]


@query("o16_asof_join", f"WITH v(lane, from_day, rate) AS (VALUES {', '.join(map(str, _RATES))}), e AS (SELECT event_id, user_id % 2 + 1 AS lane, date_diff('day', DATE '2024-01-01', ts::DATE) AS d FROM events) SELECT event_id, (SELECT max_by(rate, from_day) FROM v WHERE v.lane = e.lane AND from_day <= d)::DOUBLE AS rate FROM e")
def o16(spark, sf_dir):
    """The rate valid at each event: the latest change not after it."""
    v = spark.createDataFrame(_RATES, "lane int, from_day int, rate double")
    e = table(spark, sf_dir, "events", "event_id", "user_id", "ts").select("event_id", (F.col("user_id") % 2 + 1).cast("int").alias("lane"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("d"))
    met = e.join(F.broadcast(v), "lane").where(F.col("from_day") <= F.col("d"))
    return met.groupBy("event_id").agg(F.max_by("rate", "from_day").alias("rate"))


@query("o17_interval_join", "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")
def o17(spark, sf_dir):
    """Interval join by hour bins: an equi-join on (user, bin) instead of every pair of a user's events."""
    e = table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type")
    bin_ = F.floor(F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', CAST(ts AS TIMESTAMP_NTZ))") / 3600)
    c = e.where("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("ct"), F.explode(F.array(bin_, bin_ + 1)).alias("bin"))
    p = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("pt"), bin_.alias("bin"))
    return c.join(p, ["user_id", "bin"]).where(F.expr("pt >= ct AND pt <= ct + INTERVAL 1 HOUR")).select("click", "purchase")


@query("o18_outer_joins", "WITH c AS (SELECT c_custkey FROM customer WHERE c_custkey % 3 <> 0), o AS (SELECT o_custkey, count(*) AS n FROM orders WHERE o_custkey % 2 = 0 GROUP BY 1) SELECT 'left' AS kind, count(*) AS n FROM c LEFT JOIN o ON c_custkey = o_custkey UNION ALL SELECT 'right', count(*) FROM c RIGHT JOIN o ON c_custkey = o_custkey UNION ALL SELECT 'full', count(*) FROM c FULL JOIN o ON c_custkey = o_custkey")
def o18(spark, sf_dir):
    c = table(spark, sf_dir, "customer", "c_custkey").where("c_custkey % 3 <> 0")
    o = table(spark, sf_dir, "orders", "o_custkey").where("o_custkey % 2 = 0").groupBy("o_custkey").agg(F.count("*").alias("n"))
    one = lambda how: c.join(o, F.col("c_custkey") == F.col("o_custkey"), how).agg(F.lit(how).alias("kind"), F.count("*").alias("n"))
    return one("left").union(one("right")).union(one("full"))


@query("o19_semi_join", f"{mined('order_brandtype', '0.002', 2)} SELECT DISTINCT tid FROM h2")
def o19(spark, sf_dir):
    """Baskets that hold some large pair."""
    from evenmine.operators import count as ct

    m = mined_of(spark, sf_dir, "order_brandtype", "0.002", 2)
    return ct.expand(m.baskets, 2, {2: ct.columns(m.of(2), 2)}, keep=("tid",)).select("tid").distinct()


@query("o20_anti_join", f"{mined('cust_brand', '0.5', 2)}, j AS (SELECT a.i1, a.i2, b.i2 AS i3 FROM l2 a JOIN l2 b ON a.i1 = b.i1 AND a.i2 < b.i2) SELECT {label(3)} AS label FROM j WHERE NOT EXISTS (SELECT 1 FROM l2 WHERE l2.i1 = j.i2 AND l2.i2 = j.i3)")
def o20(spark, sf_dir):
    """Candidates with a subset that is not large."""
    from evenmine.operators import candidates as cd

    m = mined_of(spark, sf_dir, max_k=2)
    joined = cd.join_step(m.large[2], 3)
    return it.with_labels(joined.join(cd.prune(joined, m.large[2], 3), "itemset", "left_anti"), m.names).select("label")


@query("o21_cross_join", "SELECT r.r AS replica, count(*) AS n FROM orders, (VALUES (0), (1), (2)) r(r) GROUP BY 1")
def o21(spark, sf_dir):
    return table(spark, sf_dir, "orders", "o_orderkey").crossJoin(F.broadcast(spark.range(3).select(F.col("id").cast("int").alias("replica")))).groupBy("replica").agg(F.count("*").alias("n"))


_RULES = f"{mined('order_type', '0.05', 2)}, q AS (SELECT i1 AS a, i2 AS c, support FROM l2 UNION ALL SELECT i2, i1, support FROM l2)"


def _pairs(spark, sf_dir):
    m = mined_of(spark, sf_dir, "order_type", "0.05", 2)
    two = it.with_labels(m.large[2], m.names).withColumn("p", F.split("label", "[|]"))
    return two.select(F.col("p")[0].alias("a"), F.col("p")[1].alias("c"), "support").union(two.select(F.col("p")[1], F.col("p")[0], "support"))


@query("o22_lateral_join", f"{_RULES} SELECT a, c, support FROM (SELECT *, row_number() OVER (PARTITION BY a ORDER BY support DESC, c) AS r FROM q) WHERE r <= 2")
def o22(spark, sf_dir):
    """The best two consequents of every antecedent."""
    keep(_pairs(spark, sf_dir), "rules").createOrReplaceTempView("evenmine_pairs")
    return spark.sql("SELECT l.a, x.c, x.support FROM (SELECT DISTINCT a FROM evenmine_pairs) l, LATERAL (SELECT c, support FROM evenmine_pairs q WHERE q.a = l.a ORDER BY support DESC, c LIMIT 2) x")


@query("o23_subqueries", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey < 3)")
def o23(spark, sf_dir):
    for name in ("customer", "orders", "nation"):
        table(spark, sf_dir, name).createOrReplaceTempView(f"evenmine_{name}")
    return spark.sql("SELECT c_custkey FROM evenmine_customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM evenmine_customer) AND EXISTS (SELECT 1 FROM evenmine_orders o WHERE o.o_custkey = c.c_custkey) AND c_nationkey IN (SELECT n_nationkey FROM evenmine_nation WHERE n_regionkey < 3)")


@query("o24_hash_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_partkey)::BIGINT AS keys, min(l_suppkey) AS lo, max(l_suppkey) AS hi FROM lineitem GROUP BY 1, 2")
def o24(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_partkey").alias("keys"), F.min("l_suppkey").alias("lo"), F.max("l_suppkey").alias("hi"))


@query("o25_distinct_agg", f"SELECT l_orderkey AS tid, count(DISTINCT p_brand) AS n FROM {PARTS} GROUP BY 1")
def o25(spark, sf_dir):
    p = table(spark, sf_dir, "part", "p_partkey", "p_brand")
    return table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy(F.col("l_orderkey").alias("tid")).agg(F.count_distinct("p_brand").alias("n"))


@query("o26_approx_distinct", "SELECT count(DISTINCT l_partkey) AS exact, TRUE AS near FROM lineitem")
def o26(spark, sf_dir):
    """A sketch within three of its standard errors of the exact number."""
    exact, approx = F.count_distinct("l_partkey"), F.approx_count_distinct("l_partkey", 0.02)
    return table(spark, sf_dir, "lineitem", "l_partkey").agg(exact.alias("exact"), (F.abs(approx - exact) <= 0.06 * exact).alias("near"))


@query("o27_percentiles", f"WITH b AS ({LINES['cust_brand']}), n AS (SELECT count(*) AS n FROM b GROUP BY tid) SELECT quantile_cont(n, 0.5)::DOUBLE AS median, round(quantile_cont(n, 0.9)::DOUBLE, 6) AS p90 FROM n")
def o27(spark, sf_dir):
    n = bk.lines_of(spark, sf_dir, "cust_brand").groupBy("tid").agg(F.count("*").alias("n"))
    return n.agg(F.percentile("n", 0.5).alias("median"), F.round(F.percentile("n", 0.9), 6).alias("p90"))


_GROUPED = "SELECT coalesce(l_returnflag, '*') AS flag, coalesce(l_linestatus, '*') AS status, n FROM (SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {by})"


@query("o28_grouping_sets", _GROUPED.format(by="GROUPING SETS ((l_returnflag), (l_linestatus), ())"))
def o28(spark, sf_dir):
    g = table(spark, sf_dir, "lineitem", "l_returnflag", "l_linestatus").groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))
    return g.select(F.coalesce("l_returnflag", F.lit("*")).alias("flag"), F.coalesce("l_linestatus", F.lit("*")).alias("status"), "n")


@query("o29_rollup", "SELECT coalesce(r_name, '*') AS region, coalesce(n_name, '*') AS nation, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def o29(spark, sf_dir):
    c = table(spark, sf_dir, "customer", "c_nationkey").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.rollup("r_name", "n_name").agg(F.count("*").alias("n")).select(F.coalesce("r_name", F.lit("*")).alias("region"), F.coalesce("n_name", F.lit("*")).alias("nation"), "n")


@query("o30_cube", _GROUPED.format(by="CUBE (l_returnflag, l_linestatus)"))
def o30(spark, sf_dir):
    g = table(spark, sf_dir, "lineitem", "l_returnflag", "l_linestatus").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))
    return g.select(F.coalesce("l_returnflag", F.lit("*")).alias("flag"), F.coalesce("l_linestatus", F.lit("*")).alias("status"), "n")


@query("o31_pivot", f"SELECT prio, count(*) FILTER (lane = 1) AS lane_1, count(*) FILTER (lane = 2) AS lane_2, count(*) FILTER (lane = 3) AS lane_3, count(*) FILTER (lane = 4) AS lane_4 FROM (SELECT prio, {LAYOUT_SQL} AS lane FROM (SELECT o_orderkey AS tid, o_orderpriority AS prio FROM orders)) GROUP BY 1")
def o31(spark, sf_dir):
    o = table(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority").select(F.col("o_orderkey").alias("tid"), F.col("o_orderpriority").alias("prio"))
    p = bk.by_layout(o, "set1").groupBy("prio").pivot("lane", [1, 2, 3, 4]).agg(F.count("tid")).na.fill(0)
    return p.withColumnsRenamed({str(i): f"lane_{i}" for i in range(1, 5)})


@query("o32_min_max_by", f"WITH b AS ({LINES['cust_brand']}), n AS (SELECT {LAYOUT_SQL} AS lane, item, count(*) AS n FROM b GROUP BY 1, 2) SELECT lane::INTEGER AS lane, (SELECT item FROM n k WHERE k.lane = n.lane ORDER BY k.n DESC, item LIMIT 1) AS heaviest, (SELECT item FROM n k WHERE k.lane = n.lane ORDER BY k.n, item LIMIT 1) AS lightest FROM n GROUP BY lane")
def o32(spark, sf_dir):
    n = bk.by_layout(bk.lines_of(spark, sf_dir, "cust_brand"), "set1").groupBy("lane", "item").agg(F.count("*").alias("n"))
    return n.groupBy("lane").agg(F.min_by("item", F.struct(-F.col("n"), "item")).alias("heaviest"), F.min_by("item", F.struct("n", "item")).alias("lightest"))


@query("o33_having", f"WITH b AS ({LINES['cust_brandtype']}) SELECT item, count(*) AS n FROM b GROUP BY 1 HAVING count(*) > 400")
def o33(spark, sf_dir):
    return bk.lines_of(spark, sf_dir, "cust_brandtype").groupBy("item").agg(F.count("*").alias("n")).where("n > 400")


@query("o34_collect_list_sorted", "SELECT o_custkey, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderkey) AS orders FROM orders GROUP BY 1")
def o34(spark, sf_dir):
    return table(spark, sf_dir, "orders", "o_custkey", "o_orderkey").groupBy("o_custkey").agg(F.array_join(F.transform(F.array_sort(F.collect_list("o_orderkey")), lambda x: x.cast("string")), ",").alias("orders"))


@query("o35_cm_sketch", f"SELECT k.key, count(item) AS exact, TRUE AS covers FROM (VALUES ('der'), ('the'), ('and')) k(key) LEFT JOIN ({LINES['doc_word']}) ON item = k.key GROUP BY 1")
def o35(spark, sf_dir):
    """Approximate first pass: a fixed-size sketch never counts too low."""
    lines = bk.lines_of(spark, sf_dir, "doc_word")
    return files.sketched(lines, "item", ["der", "the", "and"]).select("key", "exact", (F.col("approx") >= F.col("exact")).alias("covers"))


@query("o36_row_number", "SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)::INTEGER AS r FROM part")
def o36(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(spark, sf_dir, "part", "p_brand", "p_partkey", "p_retailprice").select("p_brand", "p_partkey", F.row_number().over(w).alias("r"))


@query("o37_ranks", f"{_RULES} SELECT a, c, rank() OVER (PARTITION BY c ORDER BY support // 100 DESC)::INTEGER AS rk, dense_rank() OVER (PARTITION BY c ORDER BY support // 100 DESC)::INTEGER AS dr FROM q")
def o37(spark, sf_dir):
    w = Window.partitionBy("c").orderBy(F.desc(F.floor(F.col("support") / 100)))
    return _pairs(spark, sf_dir).select("a", "c", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"))


@query("o38_ntile", f"WITH b AS (SELECT DISTINCT tid FROM ({LINES['cust_brand']})), l AS (SELECT tid, {LAYOUT_SQL} AS lane FROM b) SELECT tid, lane::INTEGER AS lane, ntile(8) OVER (PARTITION BY lane ORDER BY (tid + 12345) % 2147483647, tid)::INTEGER AS tick FROM l")
def o38(spark, sf_dir):
    h = F.pmod(F.col("tid") + 12345, F.lit(2147483647))
    placed = bk.by_layout(bk.lines_of(spark, sf_dir, "cust_brand").select("tid").distinct(), "set1")
    return placed.withColumn("tick", F.ntile(8).over(Window.partitionBy("lane").orderBy(h, "tid")))


_DAYS = "WITH d AS (SELECT ts::DATE AS day, count(*) AS n FROM events GROUP BY 1)"


def _days(spark, sf_dir):
    return table(spark, sf_dir, "events", "ts").groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))


@query("o39_lag_lead", f"{_DAYS} SELECT day, n, n - lag(n) OVER (ORDER BY day) AS delta, lead(n) OVER (ORDER BY day) AS following FROM d")
def o39(spark, sf_dir):
    w = Window.partitionBy(F.lit(0)).orderBy("day")
    return _days(spark, sf_dir).select("day", "n", (F.col("n") - F.lag("n").over(w)).alias("delta"), F.lead("n").over(w).alias("following"))


@query("o40_running_sum", f"{_DAYS} SELECT day, sum(n) OVER (ORDER BY day ROWS UNBOUNDED PRECEDING)::BIGINT AS total FROM d")
def o40(spark, sf_dir):
    return _days(spark, sf_dir).select("day", F.sum("n").over(Window.partitionBy(F.lit(0)).orderBy("day").rowsBetween(Window.unboundedPreceding, 0)).alias("total"))


@query("o41_range_frame", f"{_DAYS} SELECT day, sum(n) OVER (ORDER BY day RANGE BETWEEN INTERVAL 6 DAYS PRECEDING AND CURRENT ROW)::BIGINT AS week FROM d")
def o41(spark, sf_dir):
    k = F.datediff("day", F.lit("1970-01-01").cast("date"))
    return _days(spark, sf_dir).select("day", F.sum("n").over(Window.partitionBy(F.lit(0)).orderBy(k).rangeBetween(-6, 0)).alias("week"))


@query("o42_first_last", f"{_DAYS}, g AS (SELECT day, CASE WHEN day(day) % 3 = 0 THEN n END AS c FROM d) SELECT day, last_value(c IGNORE NULLS) OVER (ORDER BY day ROWS UNBOUNDED PRECEDING) AS carried FROM g")
def o42(spark, sf_dir):
    """A coefficient that was not observed is carried on from the last time it was."""
    g = _days(spark, sf_dir).withColumn("c", F.when(F.dayofmonth("day") % 3 == 0, F.col("n")))
    return g.select("day", F.last("c", ignorenulls=True).over(Window.partitionBy(F.lit(0)).orderBy("day").rowsBetween(Window.unboundedPreceding, 0)).alias("carried"))


@query("o43_percent_rank", f"WITH b AS ({LINES['cust_brand']}), s AS (SELECT item, count(*) AS n FROM b GROUP BY 1) SELECT item, round(percent_rank() OVER (ORDER BY n), 6) AS pr, round(cume_dist() OVER (ORDER BY n), 6) AS cd FROM s")
def o43(spark, sf_dir):
    w = Window.partitionBy(F.lit(0)).orderBy("n")
    return it.dictionary(bk.lines_of(spark, sf_dir, "cust_brand")).withColumn("n", F.col("support")).select(F.col("item_key").alias("item"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("o44_topk", f"{mined('order_type', '0.05', 3)}, u AS ({all_large(3)}) SELECT k, label, support FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY support DESC, label) AS r FROM u) WHERE r <= 3")
def o44(spark, sf_dir):
    w = Window.partitionBy("k").orderBy(F.desc("support"), "label")
    return mined_of(spark, sf_dir, "order_type", "0.05", 3).labelled().withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


@query("o45_offset", f"{_RULES} SELECT a, c, support FROM q ORDER BY support DESC, a, c LIMIT 5 OFFSET 5")
def o45(spark, sf_dir):
    return _pairs(spark, sf_dir).orderBy(F.desc("support"), "a", "c").offset(5).limit(5)


@query("o46_union_by_name", f"{mined('order_type', '0.05', 2)} SELECT support, i1 AS label FROM l1 UNION ALL SELECT support, {label(2)} FROM l2")
def o46(spark, sf_dir):
    m = mined_of(spark, sf_dir, "order_type", "0.05", 2)
    one, two = (it.with_labels(m.large[k], m.names) for k in (1, 2))
    return one.select("label", "support").unionByName(two.select("support", "label"))


_REGION = "SELECT DISTINCT l_orderkey AS tid, p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey = {r}"


@query("o47_intersect", " INTERSECT ".join(f"SELECT * FROM ({mined('order_type', '0.25', 2, lines=_REGION.format(r=r))} SELECT {label(2)} AS label FROM l2)" for r in (0, 1)))
def o47(spark, sf_dir):
    """Pairs that are large in both of two regions."""
    from evenmine.operators import mine

    c = table(spark, sf_dir, "customer", "c_custkey", "c_nationkey").join(table(spark, sf_dir, "nation", "n_nationkey", "n_regionkey"), F.col("c_nationkey") == F.col("n_nationkey"))
    o = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey").join(c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "n_regionkey")
    lines = bk.lines_of(spark, sf_dir, "order_type").join(o, F.col("tid") == F.col("o_orderkey"))
    found = [mine.levelwise(lines.where(F.col("n_regionkey") == r).select("tid", "item"), "0.25", 2).labelled().where("k = 2").select("label") for r in (0, 1)]
    return found[0].intersect(found[1])


@query("o48_except", f"SELECT * FROM ({mined('order_brand', '0.02', 2)} SELECT {label(2)} AS label FROM l2) EXCEPT ALL SELECT * FROM ({mined('order_brand', '0.021', 2)} SELECT {label(2)} AS label FROM l2)")
def o48(spark, sf_dir):
    """Pairs that only the lower threshold lets through."""
    low, high = (mined_of(spark, sf_dir, "order_brand", s, 2).labelled().where("k = 2").select("label") for s in ("0.02", "0.021"))
    return low.exceptAll(high)


@query("o49_strings", "SELECT p_partkey, upper(trim(p_name)) AS up, substring(p_type, 1, 3) AS head, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, regexp_replace(p_name, '[aeiou]', '_', 'g') AS masked, lpad(p_partkey::VARCHAR, 8, '0') AS padded, translate(p_type, 'AEIOU', '12345') AS swapped, p_brand || '/' || p_type AS joined, length(p_name) AS n FROM part")
def o49(spark, sf_dir):
    return table(spark, sf_dir, "part").select(
        "p_partkey", F.upper(F.trim("p_name")).alias("up"), F.substring("p_type", 1, 3).alias("head"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"),
        F.regexp_replace("p_name", "[aeiou]", "_").alias("masked"), F.lpad(F.col("p_partkey").cast("string"), 8, "0").alias("padded"), F.translate("p_type", "AEIOU", "12345").alias("swapped"),
        F.concat_ws("/", "p_brand", "p_type").alias("joined"), F.char_length("p_name").cast("long").alias("n"),
    )


@query("o50_tokenise", f"WITH b AS ({LINES['doc_word']}) SELECT item AS word, count(*) AS docs FROM b WHERE length(item) >= 8 GROUP BY 1 HAVING count(*) >= 5")
def o50(spark, sf_dir):
    return bk.lines_of(spark, sf_dir, "doc_word").where(F.char_length("item") >= 8).groupBy(F.col("item").alias("word")).agg(F.count("*").alias("docs")).where("docs >= 5")


@query("o51_html_text", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS text_chars FROM pages")
def o51(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.char_length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("text_chars"))


@query("o52_dates", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS days, (o_orderdate::DATE + INTERVAL 2 MONTH)::DATE AS due, (dayofweek(o_orderdate) + 1)::INTEGER AS dow FROM orders")
def o52(spark, sf_dir):
    d = F.to_date("o_orderdate")
    return table(spark, sf_dir, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.trunc(d, "month").alias("month"), F.datediff(d, F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.add_months(d, 2).alias("due"), F.dayofweek(d).alias("dow"))


@query("o53_intervals", "SELECT l_orderkey, l_linenumber, date_diff('day', o_orderdate::DATE, l_shipdate::DATE) AS lag_days, (l_shipdate + INTERVAL 36 HOUR)::DATE AS arrives FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def o53(spark, sf_dir):
    j = table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_shipdate").join(table(spark, sf_dir, "orders", "o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.select("l_orderkey", "l_linenumber", F.datediff(F.to_date("l_shipdate"), F.to_date("o_orderdate")).cast("long").alias("lag_days"), F.to_date(F.col("l_shipdate") + F.expr("INTERVAL 36 HOURS")).alias("arrives"))


@query("o54_math", "SELECT l_returnflag, sum(ceil(l_quantity / 3))::BIGINT AS up, sum(floor(l_quantity / 3))::BIGINT AS down, sum(l_partkey % 7)::BIGINT AS rest, max(greatest(l_partkey, l_suppkey)) AS hi, round(corr(l_quantity, l_extendedprice), 6) AS r, round(max(ln(l_partkey)), 6) AS ln_key, round(max(sqrt(l_partkey)), 6) AS root FROM lineitem GROUP BY 1")
def o54(spark, sf_dir):
    x = table(spark, sf_dir, "lineitem")
    return x.groupBy("l_returnflag").agg(
        F.sum(F.ceil(F.col("l_quantity") / 3)).cast("long").alias("up"), F.sum(F.floor(F.col("l_quantity") / 3)).cast("long").alias("down"), F.sum(F.pmod("l_partkey", F.lit(7))).alias("rest"),
        F.max(F.greatest("l_partkey", "l_suppkey")).alias("hi"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.max(F.log("l_partkey")), 6).alias("ln_key"), F.round(F.max(F.sqrt("l_partkey")), 6).alias("root"),
    )


_TYPES = f"WITH b AS ({LINES['order_type']}), t AS (SELECT tid, list(item ORDER BY item) AS s FROM b GROUP BY 1)"


def _types(spark, sf_dir):
    return bk.lines_of(spark, sf_dir, "order_type").groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("s"))


@query("o55_arrays", f"{_TYPES} SELECT tid, len(s)::INTEGER AS n, len(list_intersect(s, ['ECONOMY', 'PROMO']))::INTEGER AS both, len(list_filter(s, lambda x: x NOT IN ('ECONOMY', 'PROMO')))::INTEGER AS without, array_to_string(s[1:2], '|') AS head, list_position(s, 'PROMO') IS NOT NULL AND list_position(s, 'PROMO') > 0 AS has_promo FROM t")
def o55(spark, sf_dir):
    two = F.array(F.lit("ECONOMY"), F.lit("PROMO"))
    return _types(spark, sf_dir).select("tid", F.size("s").alias("n"), F.size(F.array_intersect("s", two)).alias("both"), F.size(F.array_except("s", two)).alias("without"), F.array_join(F.slice("s", 1, 2), "|").alias("head"), (F.array_position("s", "PROMO") > 0).alias("has_promo"))


@query("o56_higher_order", f"{_TYPES} SELECT tid, array_to_string(list_transform(s, lambda x: lower(x[1:2])), '') AS short, len(list_filter(s, lambda x: length(x) > 5))::INTEGER AS long_ones, list_sum(list_transform(s, lambda x: length(x)))::INTEGER AS chars FROM t")
def o56(spark, sf_dir):
    s = F.col("s")
    return _types(spark, sf_dir).select(
        "tid", F.array_join(F.transform(s, lambda x: F.lower(F.substring(x, 1, 2))), "").alias("short"), F.size(F.filter(s, lambda x: F.char_length(x) > 5)).alias("long_ones"), F.aggregate(s, F.lit(0), lambda a, x: a + F.char_length(x)).alias("chars")
    )


@query("o57_maps", "SELECT (slot // 1024 + 1)::INTEGER AS lane, count(*) AS n FROM (SELECT o_orderkey % 4096 AS slot FROM orders) WHERE slot // 1024 + 1 <> 2 GROUP BY 1")
def o57(spark, sf_dir):
    lanes = F.map_from_entries(F.array(*[F.struct(F.lit(i).alias("k"), F.lit(i + 1).alias("v")) for i in range(4)]))
    kept = F.map_filter(lanes, lambda k, v: v != 2)
    o = table(spark, sf_dir, "orders", "o_orderkey").withColumn("lane", F.try_element_at(kept, F.floor(F.col("o_orderkey") % 4096 / 1024).cast("int")))
    return o.where("lane IS NOT NULL").groupBy("lane").agg(F.count("*").alias("n"))


@query("o58_structs", f"{_RULES} SELECT a AS antecedent, c AS consequent, support FROM q WHERE support > 1000")
def o58(spark, sf_dir):
    nested = _pairs(spark, sf_dir).select(F.struct(F.struct("a", "c").alias("sides"), "support").alias("rule"))
    return nested.where("rule.support > 1000").select(F.col("rule.sides.a").alias("antecedent"), F.col("rule.sides.c").alias("consequent"), "rule.support")


@query("o59_json", "SELECT event_id, (props->>'k')::BIGINT AS k FROM events")
def o59(spark, sf_dir):
    e = table(spark, sf_dir, "events", "event_id", "props")
    return e.select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("o60_arrow_udf", f"{mined('order_type', '0.05', 2)} SELECT {label(2)} AS label, support FROM l2")
def o60(spark, sf_dir):
    from evenmine.operators import candidates as cd
    from evenmine.operators import count as ct

    m = mined_of(spark, sf_dir, "order_type", "0.05", 1)
    return it.with_labels(ct.by_bitmap(m.baskets, 2, cd.join_step(m.large[1], 2)).where(F.col("support") >= m.bound), m.names).select("label", "support")


@query("o61_pandas_agg", f"WITH b AS (SELECT DISTINCT tid FROM ({LINES['cust_brand']})), n AS (SELECT {LAYOUT_SQL} AS lane, count(*)::DOUBLE AS n FROM b GROUP BY 1), o AS (SELECT n, row_number() OVER (ORDER BY n) AS i, count(*) OVER () AS c, sum(n) OVER () AS t FROM n) SELECT round(sum((2 * i - c - 1) * n) / any_value(c * t), 6) AS gini FROM o")
def o61(spark, sf_dir):
    n = bk.by_layout(bk.lines_of(spark, sf_dir, "cust_brand").select("tid").distinct(), "set1").groupBy("lane").agg(F.count("*").cast("double").alias("n"))
    return n.agg(udfs.gini("n").alias("g")).select(F.round("g", 6).alias("gini"))


@query("o62_udtf", f"{mined('order_type', '0.05', 2)} SELECT x.id::INTEGER AS i1, y.id::INTEGER AS i2, count(*) AS n FROM g2 JOIN ids x ON x.item = i1 JOIN ids y ON y.item = i2 GROUP BY 1, 2")
def o62(spark, sf_dir):
    """Itemsets of a basket by a table function, registered for SQL."""
    m = mined_of(spark, sf_dir, "order_type", "0.05", 1)
    spark.udtf.register("pairs_of", udfs.pairs_of())
    m.baskets.createOrReplaceTempView("evenmine_baskets")
    return spark.sql("SELECT p.i1, p.i2, count(*) AS n FROM evenmine_baskets b, LATERAL pairs_of(b.items) p GROUP BY p.i1, p.i2")


@query("o63_apply_in_pandas")
def o63(spark, sf_dir):
    import pandas as pd

    return sweep(spark, sf_dir, pd.DataFrame([("set1", 0.2, 10.0), ("set2", 0.2, 10.0)], columns=["data_set", "limit", "period"]))


@query("o64_map_in_arrow", f"{mined(BASE, HALF, 1)} SELECT {LAYOUT_SQL}::INTEGER AS lane, count(*) AS baskets, sum(t * (t - 1) // 2)::BIGINT AS emitted, TRUE AS timed FROM (SELECT tid, count(*) AS t FROM r GROUP BY tid) GROUP BY 1")
def o64(spark, sf_dir):
    """Expanding each lane's baskets, timed in the tasks themselves."""
    return model.timed(bk.by_layout(mined_of(spark, sf_dir, max_k=1).baskets, "set1")).select("lane", "baskets", "emitted", (F.col("cpu_s") > 0).alias("timed"))


@query("o65_sql_surface", f"WITH b AS ({LINES['cust_brand']}) SELECT item, count(*) AS n FROM b GROUP BY 1 HAVING count(*) >= 1000")
def o65(spark, sf_dir):
    bk.lines_of(spark, sf_dir, "cust_brand").createOrReplaceTempView("evenmine_lines")
    return spark.sql("SELECT item, count(*) AS n FROM evenmine_lines GROUP BY item HAVING count(*) >= :least", args={"least": 1000})


@query("o66_embedding_items", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS n FROM embeddings")
def o66(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings", "vec_id", "embedding").select("vec_id", F.posexplode("embedding").alias("dim", "x"))
    return e.groupBy("vec_id").agg(F.sum((F.col("x") > 0).cast("int")).cast("int").alias("n"))


@query("o67_label_class_rules", f"WITH b AS ({LINES['doc_word']}), x AS (SELECT item, quality FROM b JOIN labels ON tid = doc_id WHERE quality IS NOT NULL), s AS (SELECT item, count(*) AS n, sum(quality)::BIGINT AS good FROM x GROUP BY 1 HAVING count(*) >= 40) SELECT item AS word, n, round(good::DOUBLE / n, 6) AS confidence FROM s")
def o67(spark, sf_dir):
    """Word implies quality: confidence of the class over documents that have a label."""
    marked = bk.lines_of(spark, sf_dir, "doc_word").join(table(spark, sf_dir, "labels", "doc_id", "quality").where("quality IS NOT NULL"), F.col("tid") == F.col("doc_id"))
    s = marked.groupBy(F.col("item").alias("word")).agg(F.count("*").alias("n"), F.sum("quality").alias("good")).where("n >= 40")
    return s.select("word", "n", F.round(F.col("good") / F.col("n"), 6).alias("confidence"))


_WORDS = "SELECT DISTINCT {id} AS id, w FROM (SELECT {id}, unnest(string_split_regex(lower(text), '[^a-zà-ÿ]+')) AS w FROM {t}) WHERE length(w) >= 3"


@query("o68_benchmark_containment", f"WITH p AS ({_WORDS.format(id='item_id', t='benchmark')}), d AS ({_WORDS.format(id='doc_id', t='documents')}), n AS (SELECT id, count(*) AS n FROM p GROUP BY 1) SELECT p.id AS item_id, d.id AS doc_id FROM p JOIN d USING (w) JOIN n ON n.id = p.id GROUP BY 1, 2 HAVING count(*) = any_value(n.n)")
def o68(spark, sf_dir):
    """Passages all of whose words a document holds."""
    words = F.explode(F.split(F.lower("text"), "[^a-zà-ÿ]+"))
    p = table(spark, sf_dir, "benchmark", "item_id", "text").select("item_id", words.alias("item")).where(F.char_length("item") >= 3).distinct()
    size = p.groupBy("item_id").agg(F.count("*").alias("size"))
    met = bk.lines_of(spark, sf_dir, "doc_word").join(p, "item").groupBy("item_id", F.col("tid").alias("doc_id")).agg(F.count("*").alias("n"))
    return met.join(size, "item_id").where("n = size").select("item_id", "doc_id")


@query("o69_conversation_roles", "SELECT role, next_role, count(*) AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next_role FROM conversations) WHERE next_role IS NOT NULL GROUP BY 1, 2")
def o69(spark, sf_dir):
    c = sequences.next_in_order(table(spark, sf_dir, "conversations", "conv_id", "turn", "role"), "conv_id", "turn", "role")
    return c.where("next_value IS NOT NULL").groupBy("role", F.col("next_value").alias("next_role")).agg(F.count("*").alias("n"))


@query("o70_inspect")
def o70(spark, sf_dir):
    """What a plan reads and how often it shuffles: from its explanation, and from its run."""
    return files.inspected(bk.lines_of(spark, sf_dir, "cust_brand"))
