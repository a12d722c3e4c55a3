"""Rules from large sets: every split into antecedent and consequent that is confident enough."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.operators.items import with_labels


def derive(large: DataFrame, names: DataFrame, min_confidence: float, total: int, consequent_size: int | None = None) -> DataFrame:
    """(antecedent, consequent, support, confidence, lift, leverage, conviction) with labels; confidence as counts first, one division last."""
    sets = large.where(F.size("itemset") >= 2)
    size = F.size("itemset")
    bits = F.explode(F.sequence(F.lit(1), (F.pow(F.lit(2), size) - 2).cast("int")))
    split = sets.select("itemset", F.col("support").alias("both"), bits.alias("m"))
    held = lambda keep: F.filter(
        F.col("itemset"), lambda x, i: (F.call_function("shiftright", F.col("m"), i).bitwiseAND(F.lit(1)) == (1 if keep else 0))
    )
    parts = split.select("both", held(True).alias("a"), held(False).alias("c"))
    if consequent_size is not None:
        parts = parts.where(F.size("c") == consequent_size)
    known = large.select("itemset", "support")
    joined = parts.join(known.select(F.col("itemset").alias("a"), F.col("support").alias("sa")), "a").join(known.select(F.col("itemset").alias("c"), F.col("support").alias("sc")), "c")
    conf = F.col("both") / F.col("sa")
    rules = joined.where(conf >= min_confidence).withColumn("confidence", conf)
    n = float(total)
    rules = (
        rules.withColumn("lift", F.col("both") * n / (F.col("sa") * F.col("sc")))
        .withColumn("leverage", F.col("both") / n - (F.col("sa") / n) * (F.col("sc") / n))
        .withColumn("conviction", F.when(F.col("both") < F.col("sa"), (1 - F.col("sc") / n) / (1 - conf)))
    )
    named = with_labels(rules, names, "a", "antecedent")
    named = with_labels(named, names, "c", "consequent")
    r = lambda c: F.round(c, 6).alias(c)
    return named.select("antecedent", "consequent", F.col("both").alias("support"), r("confidence"), r("lift"), r("leverage"), r("conviction"))
