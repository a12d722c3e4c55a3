"""URL filters: host-suffix and path-prefix expressions matched on short digests.

Each URL is expanded to (host suffix, path prefix) expressions. Only prefix
lengths that some rule has are expanded, so the count per URL is bounded by the
rules, not by the URL. Expressions meet rules in an equi-join on the first eight
hex digits of their SHA-256; full digests confirm, then the longest rule wins.

Defined cases
* null URL or one without ``://``: empty host and path, the default verdict;
* a rule fits its host and subdomains, and paths that start with its path;
* ties in length: a block rule beats an allow rule, then the smaller rule text;
* repeated rules act once; rules with a null host or path match nothing;
* empty rule table: every URL gets the default verdict.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ROW, ascii_lower, tucked

#: The rule set of the registered query: (action, host, path).
RULES = [
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
]
#: Rule tables up to this many rows are sent to every executor; larger ones are joined by shuffle, salted.
BROADCAST_RULES = 200_000
SALTS = 16


def rules_frame(spark: SparkSession, rules=RULES) -> DataFrame:
    return spark.createDataFrame(list(rules), "action string, host string, path string")


def host_of(url: Column) -> Column:
    return ascii_lower(F.regexp_extract(_rest(url), r"(?s)^([^/?#]*)", 1))


def path_of(url: Column) -> Column:
    return F.regexp_extract(_rest(url), r"(?s)^[^/?#]*([^?#]*)", 1)


def _rest(url: Column) -> Column:
    """What follows the first ``://``; empty if there is none."""
    at = F.instr(url, "://")
    return F.when(at > 0, url.substr(at + 3, F.char_length(url))).otherwise(F.lit(""))


def _digest(host: Column, path: Column) -> Column:
    return F.sha2(F.concat(host, F.lit("\n"), path), 256)


def expressions(host: Column, path: Column, depths: list[int], lens: list[int]) -> Column:
    """Full digests of every (host suffix, path prefix) that a rule of these label counts and lengths could equal."""
    labels = F.split(host, "[.]", -1)
    n = F.size(labels)
    suffixes = F.transform(
        F.filter(F.array(*map(F.lit, depths)), lambda d: d <= n), lambda d: F.array_join(F.slice(labels, n - d + 1, d), ".")
    )
    prefixes = F.transform(F.filter(F.array(*map(F.lit, lens)), lambda k: k <= F.char_length(path)), lambda k: F.substring(path, F.lit(1), k))
    return F.flatten(F.transform(suffixes, lambda h: F.transform(prefixes, lambda p: _digest(h, p))))


def judge_urls(pages: DataFrame, rules: DataFrame, url: str = "url", default: str = "allow", broadcast_rows: int = BROADCAST_RULES) -> DataFrame:
    """``pages`` with ``host``, ``path``, ``rule`` and ``verdict`` added (input columns of those names are replaced).

    ``rules`` has ``action`` (allow or block), ``host`` and ``path``. Each distinct
    URL is judged once. Rule tables of more than ``broadcast_rows`` rows are joined
    by shuffle with salted keys, since one short rule can fit a third of all URLs.
    """
    given = [c for c in pages.columns if c not in ("host", "path", "rule", "verdict")]
    known = (
        rules.where(F.col("host").isNotNull() & F.col("path").isNotNull() & F.col("action").isin("allow", "block"))
        .select(ascii_lower(F.col("host")).alias("_rh"), F.col("path").alias("_rp"), F.col("action").alias("_act"))
        .distinct()
    )
    shape = known.agg(
        F.count("*").alias("n"), F.collect_set(F.char_length("_rp")).alias("lens"), F.collect_set(F.size(F.split("_rh", "[.]", -1))).alias("depths")
    ).first()
    judged = tucked(pages, _u=F.coalesce(pages[url].cast("string"), F.lit("")))
    if not shape["n"]:
        won = None
    else:
        table = known.withColumn("_rfull", _digest(F.col("_rh"), F.col("_rp"))).withColumn("_short", F.substring("_rfull", 1, 8))
        found = (
            judged.select("_u")
            .distinct()
            .select("_u", F.explode(expressions(host_of(F.col("_u")), path_of(F.col("_u")), sorted(shape["depths"]), sorted(shape["lens"]))).alias("_full"))
            .withColumn("_short", F.substring("_full", 1, 8))
        )
        if shape["n"] <= broadcast_rows:
            met = found.join(F.broadcast(table), "_short")
        else:
            spread = table.withColumn("_salt", F.explode(F.array(*map(F.lit, range(SALTS)))))
            met = found.withColumn("_salt", F.pmod(F.xxhash64("_u"), F.lit(SALTS)).cast("int")).join(spread, ["_short", "_salt"])
        rule = F.concat("_rh", "_rp")
        won = (
            met.where(F.col("_full") == F.col("_rfull"))
            .groupBy("_u")
            .agg(F.min(F.struct((-F.char_length(rule)).alias("n"), (F.col("_act") != "block").alias("a"), rule.alias("rule"), F.col("_act").alias("act"))).alias("_best"))
        )
    if won is None:
        judged = judged.withColumn("_best", F.lit(None).cast("struct<rule:string,act:string>"))
    else:
        judged = judged.join(won, "_u", "left")
    return judged.select(
        *[F.col(ROW)[c].alias(c) for c in given],
        host_of(F.col("_u")).alias("host"),
        path_of(F.col("_u")).alias("path"),
        F.col("_best.rule").alias("rule"),
        F.coalesce(F.col("_best.act"), F.lit(default)).alias("verdict"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return judge_urls(pages, rules_frame(spark)).select("page_id", "host", "path", "rule", "verdict")


SQL = r"""
WITH u AS (
  SELECT page_id, CASE WHEN strpos(coalesce(url, ''), '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
p AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1, 's') AS path FROM u),
r(action, rh, rp) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
hits AS (
  SELECT page_id, rh || rp AS rule, action,
         row_number() OVER (PARTITION BY page_id ORDER BY length(rh || rp) DESC, action DESC, rh || rp) AS k
  FROM p JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp))
SELECT p.page_id, p.host, p.path, h.rule, coalesce(h.action, 'allow') AS verdict
FROM p LEFT JOIN hits h ON p.page_id = h.page_id AND h.k = 1
"""
