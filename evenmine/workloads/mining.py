"""Mining core: baskets, dictionary, passes, candidates, counting, rules."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmine.functions.durable import keep
from evenmine.operators import baskets as bk
from evenmine.operators import candidates as cd
from evenmine.operators import count as ct
from evenmine.operators import items as it
from evenmine.operators import measures as ms
from evenmine.operators import mine, rules, weights
from evenmine.sources.tables import table
from evenmine.workloads.registry import LINES, all_large, candidate_sql, label, mined, query

BASE, HALF = "cust_brand", "0.5"


def mined_of(spark: SparkSession, sf_dir: str, name: str = BASE, support: str = HALF, max_k: int | None = None, **more) -> mine.Mined:
    return mine.levelwise(bk.lines_of(spark, sf_dir, name), support, max_k, **more)


def encoded(spark: SparkSession, sf_dir: str, name: str = BASE) -> tuple[DataFrame, DataFrame]:
    lines = keep(bk.lines_of(spark, sf_dir, name), "lines")
    names = keep(it.dictionary(lines), "names")
    return bk.build(lines, names), names


@query("m11_all_large", f"{mined(BASE, HALF, 7)} {all_large(7)}")
def flagship(spark, sf_dir):
    """Every large set of customers' brand baskets at half support."""
    return mined_of(spark, sf_dir).labelled()


@query("m01_baskets", f"WITH b AS ({LINES['order_type']}) SELECT tid, string_agg(item, '|' ORDER BY item) AS label, count(*) AS n_items FROM b GROUP BY tid")
def m01_baskets(spark, sf_dir):
    found, names = encoded(spark, sf_dir, "order_type")
    return it.with_labels(found.select("tid", "items"), names, "items").select("tid", "label", F.size("items").cast("long").alias("n_items"))


@query("m01_baskets_empty", f"WITH b AS ({LINES['order_type']}) SELECT o_orderkey AS tid, count(item) AS n_items FROM orders LEFT JOIN b ON o_orderkey = tid GROUP BY 1")
def m01_baskets_empty(spark, sf_dir):
    lines = bk.lines_of(spark, sf_dir, "order_type")
    headers = table(spark, sf_dir, "orders", "o_orderkey").select(F.col("o_orderkey").alias("tid"))
    return bk.build(lines, it.dictionary(lines), headers).select("tid", F.size("items").cast("long").alias("n_items"))


@query("m02_dictionary", f"WITH b AS ({LINES[BASE]}) SELECT (row_number() OVER (ORDER BY item))::INTEGER AS item_id, item AS item_key, count(*) AS support FROM b GROUP BY item")
def m02_dictionary(spark, sf_dir):
    return it.dictionary(bk.lines_of(spark, sf_dir, BASE))


@query("m02_dictionary_ranged", f"WITH b AS ({LINES['doc_word']}) SELECT (row_number() OVER (ORDER BY item))::INTEGER AS item_id, item AS item_key, count(*) AS support FROM b GROUP BY item")
def m02_dictionary_ranged(spark, sf_dir):
    """The way for dictionaries beyond one window: numbered by ranges."""
    return it.dictionary(bk.lines_of(spark, sf_dir, "doc_word"), limit=0)


@query("m03_support", f"{mined('order_type', '0.05', 2)} SELECT i1 || '|' || i2 AS label, support, round(support::DOUBLE / (SELECT n FROM d), 6) AS ratio FROM l2")
def m03_support(spark, sf_dir):
    m = mined_of(spark, sf_dir, "order_type", "0.05", 2)
    found = ms.support(m.baskets, m.large[2].select("itemset"), m.total)
    return it.with_labels(found, m.names).select("label", "support", F.round("ratio", 6).alias("ratio"))


@query("m05_strict", f"{mined('order_type', '0.05', 2, strict=True)} {all_large(2)}")
def m05_strict(spark, sf_dir):
    return mined_of(spark, sf_dir, "order_type", "0.05", 2, strict=True).labelled()


@query("m06_large1", f"{mined('doc_word', '0.25', 1)} SELECT i1 AS label, support FROM l1")
def m06_large1(spark, sf_dir):
    return mined_of(spark, sf_dir, "doc_word", "0.25", 1).labelled().select("label", "support")


@query("m07_cand2", f"{mined(BASE, HALF, 1)}, {candidate_sql(2)} SELECT {label(2)} AS label FROM c2")
def m07_cand2(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=1)
    return it.with_labels(cd.join_step(m.large[1], 2), m.names).select("label")


@query("m07_cand3", f"{mined(BASE, HALF, 2)} SELECT a.i1 || '|' || a.i2 || '|' || b.i2 AS label FROM l2 a JOIN l2 b ON a.i1 = b.i1 AND a.i2 < b.i2")
def m07_cand3(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=2)
    return it.with_labels(cd.join_step(m.large[2], 3), m.names).select("label")


@query("m08_prune", f"{mined(BASE, HALF, 3)}, {candidate_sql(4)}, u AS (SELECT count(*) AS n FROM l3 a JOIN l3 b ON a.i1 = b.i1 AND a.i2 = b.i2 AND a.i3 < b.i3) "
       f"SELECT {label(4)} AS label, (SELECT n FROM u) AS unpruned FROM c4")
def m08_prune(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=3)
    joined = cd.join_step(m.of(3), 4)
    return it.with_labels(cd.prune(joined, m.of(3), 4), m.names).select("label").withColumn("unpruned", F.lit(joined.count()).cast("long"))


for _k in (2, 3, 4):

    @query(f"m09_count{_k}", f"{mined('order_type', '0.05', _k)} SELECT {label(_k)} AS label, count(*) AS support FROM g{_k} GROUP BY 1")
    def m09_count(spark, sf_dir, k=_k):
        m = mined_of(spark, sf_dir, "order_type", "0.05", k - 1)
        gates = {j: ct.columns(t, j) for j, t in m.large.items() if 1 < j < k}
        return it.with_labels(ct.by_expansion(m.baskets, k, gates=gates), m.names).select("label", "support")


for _k in (2, 3):

    @query(f"m10_large{_k}", f"{mined(BASE, HALF, _k)} SELECT {label(_k)} AS label, support FROM l{_k}")
    def m10_large(spark, sf_dir, k=_k):
        m = mined_of(spark, sf_dir, max_k=k)
        return it.with_labels(m.of(k), m.names).select("label", "support")


@query("m09_bitmap", f"{mined('order_type', '0.05', 3)} SELECT {label(3)} AS label, support FROM l3")
def m09_bitmap(spark, sf_dir):
    m = mined_of(spark, sf_dir, "order_type", "0.05", 2)
    counted = ct.by_bitmap(m.baskets, 3, cd.generate(m.large[2], 3))
    return it.with_labels(mine.keep_large(counted, m.bound), m.names).select("label", "support")


@query("m09_extend", f"{mined('doc_word', '0.25', 4)} {all_large(4)}")
def m09_extend(spark, sf_dir):
    """Prefix extension, the way for long baskets."""
    return mined_of(spark, sf_dir, "doc_word", "0.25", 4, counter=lambda b, k, c, large: ct.by_extension(b, k, large, c)).labelled()


@query("m09_mask", f"{mined('doc_word', '0.25', 4)} {all_large(4)}")
def m09_mask(spark, sf_dir):
    """Baskets as words of bits, the way for few large items."""

    def by_mask(b, k, cands, large):
        return ct.by_mask(b, k, cands, sorted(r[0] for r in large[1].select(F.col("itemset")[0]).collect()))

    return mined_of(spark, sf_dir, "doc_word", "0.25", 4, counter=by_mask).labelled()


@query("m12_pass_table", f"{mined(BASE, HALF, 4)}, {candidate_sql(2)}, {candidate_sql(3)}, {candidate_sql(4)}, "
       "c AS (SELECT 1 AS k, (SELECT count(*) FROM ids) AS candidates, (SELECT count(*) FROM l1) AS large UNION ALL SELECT 2, (SELECT count(*) FROM c2), (SELECT count(*) FROM l2) "
       "UNION ALL SELECT 3, (SELECT count(*) FROM c3), (SELECT count(*) FROM l3) UNION ALL SELECT 4, (SELECT count(*) FROM c4), (SELECT count(*) FROM l4)) SELECT k::INTEGER AS k, candidates, large FROM c")
def m12_pass_table(spark, sf_dir):
    """Candidates and large sets of passes 1 to 4; a pass that nothing is left for has none of either."""
    return mined_of(spark, sf_dir, max_k=4).pass_table(4)


def _rules_sql(k: int, conf: float, single: bool) -> str:
    parts = []
    for j in range(2, k + 1):
        for m in range(1, 2**j - 1):
            a = [i for i in range(1, j + 1) if m >> (i - 1) & 1]
            c = [i for i in range(1, j + 1) if i not in a]
            if single and len(c) != 1:
                continue
            on = lambda t, xs: " AND ".join(f"{t}.i{n + 1} = z.i{i}" for n, i in enumerate(xs))
            name = lambda xs: " || '|' || ".join(f"z.i{i}" for i in xs)
            parts.append(f"SELECT {name(a)} AS antecedent, {name(c)} AS consequent, z.support AS s, x.support AS sa, y.support AS sc FROM l{j} z JOIN l{len(a)} x ON {on('x', a)} JOIN l{len(c)} y ON {on('y', c)}")
    return (
        f", q AS ({' UNION ALL '.join(parts)}) SELECT antecedent, consequent, s AS support, round(s::DOUBLE / sa, 6) AS confidence, round(s * n::DOUBLE / (sa * sc), 6) AS lift, "
        f"round(s / n::DOUBLE - (sa / n::DOUBLE) * (sc / n::DOUBLE), 6) AS leverage, round(CASE WHEN s < sa THEN (1 - sc / n::DOUBLE) / (1 - s::DOUBLE / sa) END, 6) AS conviction FROM q, d WHERE s::DOUBLE / sa >= {conf}"
    )


@query("m13_rules", mined("order_type", "0.05", 4) + _rules_sql(4, 0.5, False))
def m13_rules(spark, sf_dir):
    m = mined_of(spark, sf_dir, "order_type", "0.05", 4)
    return rules.derive(m.all_large().select("itemset", "support"), m.names, 0.5, m.total)


@query("m13_rules_single", mined("order_type", "0.05", 4) + _rules_sql(4, 0.5, True))
def m13_rules_single(spark, sf_dir):
    m = mined_of(spark, sf_dir, "order_type", "0.05", 4)
    return rules.derive(m.all_large().select("itemset", "support"), m.names, 0.5, m.total, consequent_size=1)


@query("m14_restrict", f"{mined('doc_word', '0.25', 1)} SELECT tid, count(*) AS n_items FROM r GROUP BY tid")
def m14_restrict(spark, sf_dir):
    m = mined_of(spark, sf_dir, "doc_word", "0.25", 1)
    return m.baskets.where(F.size("items") > 0).select("tid", F.size("items").cast("long").alias("n_items"))


@query("m14_gate", f"{mined(BASE, HALF, 2)} SELECT (SELECT count(*) FROM (SELECT 1 FROM r x JOIN r y ON x.tid = y.tid AND y.item > x.item JOIN r z ON y.tid = z.tid AND z.item > y.item)) AS by_items, "
       "(SELECT count(*) FROM h2 h JOIN r ON h.tid = r.tid AND r.item > h.i2) AS by_subsets")
def m14_gate(spark, sf_dir):
    """Itemsets of size three that are generated when items, or pairs too, must be large."""
    m = mined_of(spark, sf_dir, max_k=2)
    every = ct.expand(m.baskets, 3).agg(F.count("*").alias("by_items"))
    gated = ct.expand(m.baskets, 3, {2: ct.columns(m.large[2], 2)}).agg(F.count("*").alias("by_subsets"))
    return every.join(gated)


@query("c13_estimate_error", f"{mined(BASE, HALF, 3)}, {candidate_sql(3)}, s AS (SELECT i1, i2, i3, count(*) AS n FROM g3 GROUP BY 1, 2, 3) "
       "SELECT count(*) AS cands, sum(w) AS est, sum(coalesce(n, 0)) AS seen, sum(CASE WHEN w < coalesce(n, 0) THEN 1 ELSE 0 END)::BIGINT AS violations, round(avg((w - coalesce(n, 0))::DOUBLE), 6) AS mean_excess FROM c3 LEFT JOIN s USING (i1, i2, i3)")
def c13_estimate_error(spark, sf_dir):
    m = mined_of(spark, sf_dir, max_k=2)
    cands = cd.generate(m.large[2], 3)
    return weights.error(weights.estimate(cands, m.large[2], 3), ct.by_extension(m.baskets, 3, m.large))


@query("c13_rank_correlation", f"{mined(BASE, HALF, 3)}, {candidate_sql(3)}, s AS (SELECT i1, i2, i3, count(*) AS n FROM g3 GROUP BY 1, 2, 3), "
       "v AS (SELECT w, coalesce(n, 0) AS n FROM c3 LEFT JOIN s USING (i1, i2, i3)), x AS (SELECT rank() OVER (ORDER BY w) + (count(*) OVER (PARTITION BY w) - 1) / 2.0 AS a, rank() OVER (ORDER BY n) + (count(*) OVER (PARTITION BY n) - 1) / 2.0 AS b FROM v) "
       "SELECT round(corr(a, b), 6) AS rank_correlation FROM x")
def c13_rank_correlation(spark, sf_dir):
    """How well the estimate orders the candidates."""
    m = mined_of(spark, sf_dir, max_k=2)
    cands = cd.generate(m.large[2], 3)
    return weights.rank_correlation(weights.estimate(cands, m.large[2], 3), ct.by_extension(m.baskets, 3, m.large))


def _error_row(name: str, support: str, k: int) -> str:
    keys = ", ".join(f"i{i}" for i in range(1, k + 1))
    return f"SELECT {k}::INTEGER AS k, count(*) AS cands, sum(w)::BIGINT AS est, sum(coalesce(n, 0))::BIGINT AS seen, sum(CASE WHEN w < coalesce(n, 0) THEN 1 ELSE 0 END)::BIGINT AS violations, round(avg((w - coalesce(n, 0))::DOUBLE), 6) AS mean_excess FROM c{k} LEFT JOIN (SELECT {keys}, count(*) AS n FROM g{k} GROUP BY {keys}) USING ({keys})"


@query("w15_estimate", f"{mined('doc_word', '0.25', 4)}, {candidate_sql(2)}, {candidate_sql(3)}, {candidate_sql(4)} " + " UNION ALL ".join(_error_row("doc_word", "0.25", k) for k in (2, 3, 4)))
def w15_estimate(spark, sf_dir):
    """Error of the estimate at sizes two to four on data whose supports differ widely."""
    m = mined_of(spark, sf_dir, "doc_word", "0.25", 3)
    out = None
    for k in (2, 3, 4):
        est = weights.estimate(cd.generate(m.large[k - 1], k), m.large[k - 1], k)
        row = weights.error(est, ct.by_extension(m.baskets, k, m.large)).select(F.lit(k).alias("k"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("c19_growth", f"{mined(BASE, HALF, 1)} SELECT (SELECT count(*) FROM ids) AS c1, (SELECT count(*) * (count(*) - 1) // 2 FROM l1) AS c2, round((SELECT count(*) * (count(*) - 1) // 2 FROM l1) / (SELECT count(*) FROM ids)::DOUBLE, 6) AS growth")
def c19_growth(spark, sf_dir):
    p = {k: c for k, c, _ in mined_of(spark, sf_dir, max_k=2).passes}
    return spark.createDataFrame([(p[1], p[2], round(p[2] / p[1], 6))], "c1 bigint, c2 bigint, growth double")


@query("w4_pass_identity", " UNION ALL ".join(f"(SELECT '{n}' AS basket_set, candidates, large1, candidates = large1 * (large1 - 1) // 2 AS holds FROM ({mined(n, s, 1)}, {candidate_sql(2)} SELECT (SELECT count(*) FROM c2) AS candidates, (SELECT count(*) FROM l1) AS large1))" for n, s in (("cust_brand", "0.5"), ("order_brandtype", "0.002"), ("order_type", "0.05"))))
def w4_pass_identity(spark, sf_dir):
    """The second pass has as many candidates as pairs of large items."""
    rows = []
    for name, s in (("cust_brand", "0.5"), ("order_brandtype", "0.002"), ("order_type", "0.05")):
        m = mined_of(spark, sf_dir, name, s, 1)
        n, c = m.passes[0][2], cd.join_step(m.large[1], 2).count()
        rows.append((name, c, n, c == n * (n - 1) // 2))
    return spark.createDataFrame(rows, "basket_set string, candidates bigint, large1 bigint, holds boolean")


@query("m11_order_brandtype", f"{mined('order_brandtype', '0.002', 5)} {all_large(5)}")
def m11_order_brandtype(spark, sf_dir):
    return mined_of(spark, sf_dir, "order_brandtype", "0.002").labelled()


@query("m11_cust_brandtype", f"{mined('cust_brandtype', '0.1', 3)} {all_large(3)}")
def m11_cust_brandtype(spark, sf_dir):
    return mined_of(spark, sf_dir, "cust_brandtype", "0.1", 3).labelled()


@query("m11_userday_event", f"{mined('userday_event', '0.05', 5)} {all_large(5)}")
def m11_userday_event(spark, sf_dir):
    return mined_of(spark, sf_dir, "userday_event", "0.05").labelled()


@query("m11_custhalf_part", f"{mined('custhalf_part', '0.007', 2)} {all_large(2)}")
def m11_custhalf_part(spark, sf_dir):
    """Memory stress: some two million pairs of large items, none of them a table."""
    return mined_of(spark, sf_dir, "custhalf_part", "0.007", 2).labelled()
