from collections import defaultdict

from pyspark.sql import functions as F

from evenmine.llm import line_dedup

SPACE = " \t\n\x0b\x0c\r"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute(rows, min_chars=20, min_docs=3):
    held = defaultdict(set)
    for i, t in rows:
        for x in (t or "").split("\n"):
            k = x.strip(SPACE).translate(LOWER)
            if len(k) >= min_chars and i is not None:
                held[k].add(i)
    out = []
    for i, t in rows:
        lines = (t or "").split("\n")
        keep = []
        for x in lines:
            k = x.strip(SPACE).translate(LOWER)
            s = held.get(k, set())
            if not (len(k) >= min_chars and len(s) >= min_docs and i != max(s)):
                keep.append(x)
        out.append((i, len(lines), len(lines) - len(keep), "\n".join(keep)))
    return sorted(out, key=str)


def got(df):
    return sorted(((r["doc_id"], r["n_lines"], r["n_dropped"], r["kept_text"]) for r in line_dedup.dedup_lines(df).collect()), key=str)


def test_against_brute_force(documents):
    rows = [(r["doc_id"], r["text"]) for r in documents.collect()]
    assert got(documents) == brute(rows)


def test_messy_rows(messy):
    assert got(messy) == brute([(r["doc_id"], r["text"]) for r in messy.collect()])


def test_empty_table_and_clashing_columns(spark, empty, messy):
    assert line_dedup.dedup_lines(empty).count() == 0
    named = messy.withColumn("_key", F.lit(1)).withColumn("kept", F.lit("x"))
    assert line_dedup.drop_lines(named).columns == named.columns
    assert line_dedup.drop_lines(named).count() == named.count()
