"""Quality rules with robust multivariate outlier rejection.

Per document a few counts are taken in Arrow batches. For every (language, source),
every language and the whole corpus, a minimum-covariance-determinant estimate is
fitted to the transformed counts: start from medians and absolute deviations, then
repeat concentration steps (keep the closest ``SHARE`` of the rows, take their mean
and covariance) until no group's determinant falls any more; last, mean and covariance
are taken once more over all rows within the ``INNER`` quantile of that fit. All steps
are distributed aggregations over every row; only one small row per group is ever
inverted. Nearly half of a group may be outliers. A document whose squared Mahalanobis distance
under the narrowest level with enough rows exceeds a chi-square quantile is rejected.

Defined cases
* null text: no words, so the base rules reject it; null language or source: a group;
* groups under ``MIN_ROWS`` rows use their language's fit, then the corpus fit; with
  fewer rows than that in all, only the base rules act;
* constant statistics and ties: ``FLOORS`` bound every variance from below;
* repeated rows are judged alike; an empty table gives an empty result; input columns
  whose names clash with an output column are replaced.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .common import ROW, SPACE, fresh, slices, staged, text_of

SYMBOLS = "#*$%&|<>"
#: Share of a group's rows that a concentration step keeps, quantile of the rows that the last fit takes, and rows a group needs.
SHARE, INNER, MIN_ROWS = 0.5, 0.975, 200
#: Steps end when no group's log determinant falls by more than this.
STILL = 1e-3
#: Distances are rejected beyond this chi-square quantile.
QUANTILE = 0.9999
#: Least standard deviations of the five transformed statistics, in the order of ``vector``.
FLOORS = (0.12, 0.05, 0.12, 0.12, 0.05)
P = len(FLOORS)
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_text_lines", "n_upper")


def counts(text: str) -> tuple[int, ...]:
    """The counts named in ``COUNTS``, over the whole text."""
    words = text.encode().split()
    n = len(words)
    if not n:
        return (0, 0, sum(map(text.count, SYMBOLS)), 0, 0, 0, 0)
    chars = len(text) - sum(map(text.count, SPACE))
    seen: set[str] = set()
    lines = dup = 0
    for line in text.split("\n"):
        if line.strip(SPACE):
            lines += 1
            dup += line in seen
            seen.add(line)
    repeated = 0
    if n > 3:
        windows = list(zip(words, words[1:], words[2:], strict=False))
        if len(set(windows)) < len(windows):
            often = {w for w, c in Counter(windows).items() if c > 1}
            end = 0
            for i, w in enumerate(windows):
                if w in often:
                    repeated += i + 3 - max(i, end)
                    end = i + 3
    return n, chars, sum(map(text.count, SYMBOLS)), dup, repeated, lines, sum(map(str.isupper, text)) if not text.islower() else 0


def statistics(docs: DataFrame) -> DataFrame:
    """(doc_id, lang, source, counts...) of whole texts."""
    kinds = {f.name: f.dataType.simpleString() for f in docs.schema}
    lang = F.col("lang").cast("string") if "lang" in kinds else F.lit(None).cast("string")
    source = F.col("source").cast("string") if "source" in kinds else F.lit(None).cast("string")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows = [counts(t.as_py()) for t in b.column(3)]
            cols = np.array(rows, np.int64).reshape(len(rows), len(COUNTS))
            yield pa.RecordBatch.from_arrays([*b.columns[:3], *(pa.array(cols[:, i].copy()) for i in range(len(COUNTS)))], names=["doc_id", "lang", "source", *COUNTS])

    schema = f"doc_id {kinds['doc_id']}, lang string, source string, {', '.join(f'{c} bigint' for c in COUNTS)}"
    return docs.select("doc_id", lang.alias("lang"), source.alias("source"), text_of(docs).alias("text")).mapInArrow(run, schema)


def vector() -> list[Column]:
    """The transformed statistics; small texts are drawn towards common values, so that chance does not make them outliers."""
    c = {n: F.col(n).cast("double") for n in COUNTS}
    return [
        F.log((c["word_chars"] + 250) / (c["n_words"] + 50)),
        c["n_symbols"] / (c["n_words"] + 20),
        c["n_dup_lines"] / (c["n_text_lines"] + 3),
        c["n_repeat_words"] / (c["n_words"] + 20),
        c["n_upper"] / (c["word_chars"] + 100),
    ]


def chi2_cdf(x: float, df: int) -> float:
    """Regularised lower incomplete gamma function by its series."""
    a, z = df / 2, x / 2
    if z <= 0:
        return 0.0
    term = total = 1 / a
    k = a
    while term > total * 1e-15:
        k += 1
        term *= z / k
        total += term
    return min(1.0, total * math.exp(-z + a * math.log(z) - math.lgamma(a)))


def chi2_quantile(q: float, df: int) -> float:
    low, high = 0.0, 1e3
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_cdf(mid, df) < q else (low, mid)
    return high


X = [f"x{i}" for i in range(P)]


def _distance() -> Column:
    d = [F.col(x) - F.col("mu")[i] for i, x in enumerate(X)]
    return sum((d[i] * d[j] * F.col("inv")[i * P + j] * (1 if i == j else 2) for i in range(P) for j in range(i, P)), F.lit(0.0))


def consistency(share: float) -> float:
    """What the covariance of the closest ``share`` of normal rows is to be multiplied by."""
    return share / chi2_cdf(chi2_quantile(share, P), P + 2)


def _inverted(share: float):
    """A function from sums of groups to means, inverses and log determinants of their floored, consistency-corrected covariances."""

    def run(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        scale = consistency(share)
        for frame in frames:
            out = []
            for r in frame.to_dict("records"):
                m = r["m"]
                mu = np.array([r[f"s{i}"] for i in range(P)]) / m
                cov = np.empty((P, P))
                for i in range(P):
                    for j in range(i, P):
                        cov[i, j] = cov[j, i] = r[f"s{i}_{j}"] / m - mu[i] * mu[j]
                cov = cov * scale + np.diag(np.square(FLOORS))
                out.append((r["key"], r["n"], mu.tolist(), np.linalg.inv(cov).ravel().tolist(), float(np.linalg.slogdet(cov)[1])))
            yield pd.DataFrame(out, columns=["key", "n", "mu", "inv", "det"])

    return run


FIT = "key string, n bigint, mu array<double>, inv array<double>, det double"


def _refit(near: DataFrame, share: float) -> DataFrame:
    """Mean, inverse covariance and log determinant of the rows of every key. Stored."""
    sums = near.groupBy("key").agg(
        F.max("n").alias("n"),
        F.count("*").alias("m"),
        *[F.sum(x).alias(f"s{i}") for i, x in enumerate(X)],
        *[F.sum(F.col(X[i]) * F.col(X[j])).alias(f"s{i}_{j}") for i in range(P) for j in range(i, P)],
    )
    return staged(sums.mapInPandas(_inverted(share), FIT), "fit")


def fit(stats: DataFrame, share: float = SHARE) -> DataFrame:
    """(key, n, mu, inv, det) per level key: 's' language and source, 'l' language, 'a' all."""
    rows = stats.select(F.explode(F.array(*_keys())).alias("key"), *[v.alias(x) for v, x in zip(vector(), X, strict=True)])
    mid = staged(rows.groupBy("key").agg(F.count("*").alias("n"), F.array(*[F.percentile_approx(x, 0.5, 1000) for x in X]).alias("mu")), "medians")
    mad = rows.join(mid, "key").groupBy("key").agg(*[F.percentile_approx(F.abs(F.col(x) - F.col("mu")[i]), 0.5, 1000).alias(f"d{i}") for i, x in enumerate(X)])
    inv = [1 / (F.pow(F.col(f"d{i}") * 1.4826, 2) + FLOORS[i] ** 2) if i == j else F.lit(0.0) for i in range(P) for j in range(P)]
    model = staged(mid.join(mad, "key").select("key", "n", "mu", F.array(*inv).alias("inv")), "fit")
    best = model.withColumn("det", F.lit(math.inf))
    going = model.select("key")
    while True:
        # Groups whose determinant has come to rest are left out of the step.
        far = rows.join(model.join(going, "key", "left_semi").select("key", "mu", "inv", "n"), "key").withColumn("dist", _distance())
        cut = staged(far.groupBy("key").agg(F.percentile_approx("dist", share, 1000).alias("cut")), "cuts")
        model = _refit(far.join(cut, "key").where(F.col("dist") <= F.col("cut")), share)
        now = model.select("key", F.struct("n", "mu", "inv", "det").alias("new"))
        both = best.select("key", F.struct("n", "mu", "inv", "det").alias("old")).join(now, "key", "left")
        fell = F.coalesce(F.col("new.det") < F.col("old.det") - STILL, F.lit(False))
        both = staged(both.select("key", fell.alias("fell"), F.when(fell, F.col("new")).otherwise(F.col("old")).alias("m")), "best")
        best, going = both.select("key", "m.*"), both.where("fell").select("key")
        if going.isEmpty():
            break
    inner = rows.join(best.select("key", "mu", "inv", "n"), "key").withColumn("dist", _distance())
    return _refit(inner.where(F.col("dist") <= chi2_quantile(INNER, P)), INNER)


def _keys() -> list[Column]:
    lang, source = (F.coalesce(F.concat(F.lit("="), F.col(c)), F.lit("-")) for c in ("lang", "source"))
    return [F.concat(F.lit("s"), F.length(lang), lang, source), F.concat(F.lit("l"), lang), F.lit("a")]


def _chosen(stats: DataFrame, min_rows: int) -> DataFrame:
    """(k0, mu, inv): for every language and source the fit of the narrowest level with enough rows. Stored."""
    model = fit(stats).where(F.col("n") >= min_rows)
    chosen = stats.select(*[c.alias(f"k{i}") for i, c in enumerate(_keys())]).distinct()
    for i in range(3):
        chosen = chosen.join(model.select(F.col("key").alias(f"k{i}"), F.struct("mu", "inv").alias(f"m{i}")), f"k{i}", "left")
    return staged(chosen.select("k0", F.coalesce("m0", "m1", "m2").alias("m")).select("k0", "m.mu", "m.inv"), "chosen")


def _verdict(stats: DataFrame, best: DataFrame, quantile: float) -> DataFrame:
    """``stats`` with ``distance2``, ``base_failed`` and ``kept``."""
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    out = stats.select("*", _keys()[0].alias("k0"), *[v.alias(x) for v, x in zip(vector(), X, strict=True)])
    out = out.join(best, "k0", "left").withColumn("distance2", _distance())
    inside = F.coalesce(F.col("distance2") <= chi2_quantile(quantile, P), F.lit(True))
    return out.withColumn("base_failed", base).withColumn("kept", ~F.col("base_failed") & inside)


def judge(docs: DataFrame, quantile: float = QUANTILE, min_rows: int = MIN_ROWS) -> DataFrame:
    """Per row of ``docs``: doc_id, the counts, ``distance2``, ``base_failed`` and ``kept``."""
    stats = staged(statistics(docs), "stats")
    return _verdict(stats, _chosen(stats, min_rows), quantile).select("doc_id", *COUNTS, "distance2", "base_failed", "kept")


def keep_good(docs: DataFrame, quantile: float = QUANTILE, min_rows: int = MIN_ROWS) -> DataFrame:
    """The rows of ``docs`` that ``judge`` keeps, with their columns.

    Texts stay where they are: the counts are taken again beside each row, which then
    meets only the small table of fits.
    """
    stats = staged(statistics(docs), "stats")
    best = _chosen(stats, min_rows)
    names = docs.columns
    at = names.index("text")
    own = fresh(names, *COUNTS)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows = [counts(t.as_py() or "") for t in b.column(at).cast(pa.string())]
            cols = np.array(rows, np.int64).reshape(len(rows), len(COUNTS))
            yield pa.RecordBatch.from_arrays([*b.columns, *(pa.array(cols[:, i].copy()) for i in range(len(COUNTS)))], names=[*names, *own])

    schema = StructType([*docs.schema.fields, *(StructField(c, LongType()) for c in own)])
    rows = docs.mapInArrow(run, schema)
    lang = F.col("lang") if "lang" in names else F.lit(None)
    source = F.col("source") if "source" in names else F.lit(None)
    # The expressions of ``judge`` name bare columns, so the row itself is tucked away meanwhile.
    row = F.struct(*[rows[f"`{c}`"] for c in names]).alias(ROW)
    wide = rows.select(row, lang.cast("string").alias("lang"), source.cast("string").alias("source"), *[F.col(o).alias(c) for o, c in zip(own, COUNTS, strict=True)])
    return _verdict(wide, best, quantile).where("kept").select(f"{ROW}.*")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang", "source", "text")
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
