from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from evenmine.llm import quality as q


def brute(text):
    text = text or ""
    words = text.encode().split()
    windows = list(zip(words, words[1:], words[2:]))  # noqa: B905
    often = Counter(windows)
    covered = {j for i, w in enumerate(windows) if often[w] > 1 for j in (i, i + 1, i + 2)}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if line.encode().split():
            dup += line in seen
            seen.add(line)
    chars = sum(len(w.decode()) for w in words)
    return len(words), chars, sum(c in "#*$%&|<>" for c in text), dup, len(covered)


def test_counts_against_brute_force(documents, messy):
    for t in ["a a a a", "x y z x y z q", "a b a b a b c", "#*$ %&|<>", "\n\n a \n a \n", " nbsp\xa0word"] + [r["text"] for r in documents.union(messy).collect()]:
        assert q.counts(t or "")[:5] == brute(t)


def test_base_rules_and_messy_rows(messy, empty):
    out = q.judge(messy).collect()
    assert len(out) == messy.count()
    for r in out:
        assert r["base_failed"] == (r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"])
        assert not (r["base_failed"] and r["kept"])
    assert q.judge(empty).count() == 0


def test_clean_stays_and_junk_goes(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    j = q.judge(docs).join(labels, "doc_id").where("NOT base_failed").groupBy("quality").agg(F.avg(F.col("kept").cast("int")).alias("kept"), F.count("*").alias("n"))
    kept = {r["quality"]: r["kept"] for r in j.collect()}
    assert kept[1] > 0.999 and kept[0] < 0.05


def test_filter_keeps_what_the_verdict_keeps(documents):
    kept = {r["doc_id"] for r in q.judge(documents).where("kept").collect()}
    named = documents.withColumn("mu", F.lit(1)).withColumn("k0", F.lit("x")).withColumn("n_words", F.lit(None).cast("string"))
    out = q.keep_good(named)
    assert out.columns == named.columns and {r["doc_id"] for r in out.collect()} == kept


def test_chi_square_functions():
    assert q.chi2_quantile(0.95, 1) == pytest.approx(3.8415, abs=1e-3)
    assert q.chi2_quantile(0.99, 5) == pytest.approx(15.0863, abs=1e-3)
    assert q.chi2_cdf(q.chi2_quantile(0.37, 7), 7) == pytest.approx(0.37, abs=1e-9)


def with_outliers(spark, every, n=1200):
    """Rows of one group of which ``every`` of five are junk of one kind."""
    rng = np.random.default_rng(0)
    rows = []
    for i in range(n):
        words = int(rng.integers(100, 600))
        bad = i % 5 < every
        rows.append((i, "en", "s", words, int(words * rng.normal(5, 0.2)), int(words * 2.5) if bad else 0, 0, int(words * abs(rng.normal(0, 0.02))), 20, 0))
    return spark.createDataFrame(rows, "doc_id long, lang string, source string, " + ", ".join(f"{c} long" for c in q.COUNTS))


@pytest.mark.parametrize("every", [0, 1, 2])
def test_fit_withstands_two_fifths_of_outliers(spark, every):
    stats = with_outliers(spark, every)
    out = q._verdict(stats, q._chosen(stats, 200), q.QUANTILE).collect()
    assert all(r["kept"] == (r["doc_id"] % 5 >= every) for r in out)


def test_fit_against_a_plain_version(spark):
    """The same estimate in numpy, from the same start, and no random start ends in a smaller determinant."""
    rng = np.random.default_rng(4)
    rows = [(i, "en", "s", int(n := rng.integers(60, 900)), int(n * rng.normal(5, 0.4)), int(n * abs(rng.normal(0, 0.2 if i % 4 else 2))), int(rng.integers(0, 9)), int(n * abs(rng.normal(0, 0.1))), 20, int(rng.integers(0, n))) for i in range(400)]
    stats = spark.createDataFrame(rows, "doc_id long, lang string, source string, " + ", ".join(f"{c} long" for c in q.COUNTS))
    x = np.array([tuple(r) for r in stats.select(*q.vector()).collect()])
    floor = np.diag(np.square(q.FLOORS))

    def spread(part, share):
        return np.cov(part.T, bias=True) * q.consistency(share) + floor

    def steps(mu, cov):
        last = np.inf
        while True:
            d = np.einsum("ij,jk,ik->i", x - mu, np.linalg.inv(cov), x - mu)
            part = x[d <= np.sort(d)[int(np.ceil(q.SHARE * len(x))) - 1]]
            new = spread(part, q.SHARE)
            det = np.linalg.slogdet(new)[1]
            if det >= last - q.STILL:
                return last, mu, cov
            last, mu, cov = det, part.mean(axis=0), new

    mid = np.sort(x, axis=0)[len(x) // 2 - 1]
    mad = np.sort(np.abs(x - mid), axis=0)[len(x) // 2 - 1] * 1.4826
    det, mu, cov = steps(mid, np.diag(mad**2) + floor)
    d = np.einsum("ij,jk,ik->i", x - mu, np.linalg.inv(cov), x - mu)
    part = x[d <= q.chi2_quantile(q.INNER, q.P)]
    got = {r["key"][0]: r for r in q.fit(stats).collect()}["a"]
    assert got["mu"] == pytest.approx(part.mean(axis=0).tolist(), abs=0.02)
    assert np.array(got["inv"]).reshape(q.P, q.P) == pytest.approx(np.linalg.inv(spread(part, q.INNER)), rel=0.1, abs=2)
    for _ in range(40):
        pick = x[rng.choice(len(x), q.P + 1, replace=False)]
        assert steps(pick.mean(axis=0), np.cov(pick.T, bias=True) + floor)[0] > det - 0.25


def test_verdict_against_a_plain_version(spark):
    """``kept`` of the smallest tables from the fits, by plain distances in numpy."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    stats = q.statistics(docs).cache()
    fits = {r["key"]: r for r in q.fit(stats).collect()}
    rows = stats.select("*", *[k.alias(f"k{i}") for i, k in enumerate(q._keys())], F.array(*q.vector()).alias("v")).collect()
    size = Counter(r[f"k{i}"] for r in rows for i in range(3))
    expected = {}
    for r in rows:
        key = next((r[f"k{i}"] for i in range(3) if size[r[f"k{i}"]] >= q.MIN_ROWS), None)
        failed = r["n_words"] < 50 or 100 * r["n_repeat_words"] > 50 * r["n_words"]
        d = 0.0
        if key:
            z = np.array(r["v"]) - fits[key]["mu"]
            d = z @ np.array(fits[key]["inv"]).reshape(q.P, q.P) @ z
        expected[r["doc_id"]] = not failed and d <= q.chi2_quantile(q.QUANTILE, q.P)
    assert {r["doc_id"]: r["kept"] for r in q.judge(docs).collect()} == expected
