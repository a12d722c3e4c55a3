import hashlib
import re
import unicodedata

import xxhash
from pyspark.sql import functions as F

from evenmine.llm import fingerprint as fp


def canon(t):
    x = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", t or "").casefold())
    return re.sub(r"[\s\x85\x1c-\x1f]+", " ", x).strip(" ")


def word(t):
    return f"{xxhash.xxh64_intdigest(canon(t), 42):016x}"


def test_against_brute_force(documents):
    rows = sorted(((r["doc_id"], r["text"] or "") for r in documents.collect()), reverse=True)
    got = {r["doc_id"]: r for r in fp.edited_fingerprints(documents).collect()}
    assert len(got) == len(rows)
    for i, (d, t) in enumerate(rows):
        nxt, k = rows[(i + 1) % len(rows)][1], len(t) // 3
        edited = t[: len(t) - k] + nxt[:k]
        r = got[d]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert r["fingerprint"][:16] == word(t) and r["edited_fingerprint"][:16] == word(edited)
        assert r["near_edited"] == float(canon(t) == canon(edited)) and r["near_next"] == float(canon(t) == canon(nxt))


def test_canonical_forms(spark):
    groups = [["Ａbc  É x", "abc é X", " abc é\tx\n", "ABC É x"], ["straße", "STRASSE"], ["ﬁ①", "fi1"], ["", None, " \n"], ["abd"], ["abc"]]
    rows = [(100 * g + i, t) for g, part in enumerate(groups) for i, t in enumerate(part)]
    got = {r["doc_id"]: r["fingerprint"] for r in fp.fingerprints(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len({got[100 * g] for g in range(len(groups))}) == len(groups)
    assert all(got[100 * g + i] == got[100 * g] for g, part in enumerate(groups) for i in range(len(part)))


def test_equal_digests_of_other_bytes_are_told_apart(spark):
    """A forced collision: both rows get one digest, their bytes differ."""
    docs = spark.createDataFrame([(1, "one"), (2, "two"), (3, "One")], "doc_id long, text string")
    table = fp.fingerprint_table(docs).withColumn("fp", F.lit("00"))
    odd = fp.collisions(fp.keyed(docs), fp.members(table)).collect()
    assert [(r["k"], r["suffix"]) for r in odd] == [(2, "-" + hashlib.sha256(b"two").hexdigest())]


def test_messy_rows_and_empty_table(messy, empty):
    out = fp.edited_fingerprints(messy.withColumn("fp", F.lit(1)).withColumn("k", F.lit(2))).collect()
    assert len(out) == messy.select("doc_id", F.coalesce("text", F.lit(""))).distinct().count()
    assert fp.edited_fingerprints(empty).count() == 0


def test_no_python_in_the_plan(documents):
    plan = fp.edited_fingerprints(documents)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)
