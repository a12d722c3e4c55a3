import hashlib
import random
import re
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from evenmine.llm import pii


def brute(text):
    text = text or ""
    spans = [("email", m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    spans += [("ip", m.start(), m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = [int(c) for c in m[0] if c.isdigit()]
        s = sum(x if i % 2 == 0 else (2 * x) // 10 + (2 * x) % 10 for i, x in enumerate(reversed(d)))
        if 14 <= len(d) <= 19 and s % 10 == 0:
            spans.append(("card", m.start(), m.end()))
    spans += [("phone", m.start(), m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= sum(c.isdigit() for c in m[0]) <= 15]
    order = ["email", "ip", "card", "phone"]
    return sorted(spans, key=lambda x: (x[1], order.index(x[0])))


CASES = ["a.b@c.d", "a@b", "@x.y", "1.2.3.4 256.1.1.1 001.02.3.255 1.2.3.4.5", "4111 1111 1111 1111", "4111-1111-1111-1112", "+49 (30) 123-4567 89", "+1", "🙂é x@y.zz 🙂 10.0.0.1",
         "+4111111111111111", "9" * 400 + ".1.1.1", "a@b.c@d.e", None, ""]


def test_direct_spans_against_brute_force(documents, messy):
    for t in CASES + [r["text"] for r in documents.union(messy).collect()]:
        assert [(pii.KINDS[k], s, e) for s, k, e in pii.direct(t or "")] == brute(t)


def test_query_columns(documents):
    text = {r["doc_id"]: r["text"] for r in documents.collect()}
    for r in pii.find(documents).withColumn("sha", F.sha2("base", 256)).collect():
        spans = brute(text[r["doc_id"]])
        named = ",".join(f"{k}:{s}:{e}" for k, s, e in spans)
        assert r["base"] == named and r["sha"] == hashlib.sha256(named.encode()).hexdigest()
        assert [r[f"n_{k}"] for k in ("email", "ip", "card", "phone")] == [sum(x[0] == k for x in spans) for k in ("email", "ip", "card", "phone")]
        assert set(filter(None, named.split(","))) <= set(r["spans"].split(","))


def test_revealing_terms(spark):
    rows = [(i, f"common words here and there number {i}") for i in range(40)]
    rows += [(100 + i, f"common mail anna@example.org signed Zarquon and others {i}") for i in range(3)]
    rows += [(200, "common mail bob@example.org once Solitary here")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    by = {r["doc_id"]: r["spans"] for r in pii.find(docs).collect()}
    at = rows[40][1].index("Zarquon")
    assert f"term:{at}:{at + 7}" in by[100]
    assert not any(f":{rows[40][1].index('common')}:" in x for x in by[100].split(","))
    assert by[200].startswith("email") and "term" not in by[200]  # one document is no evidence
    assert by[0] == ""


def test_both_frequency_paths_agree(spark, messy, monkeypatch):
    expected = sorted((str(r["doc_id"]), r["spans"]) for r in pii.find(messy).collect())
    monkeypatch.setattr(pii, "BROADCAST_TERMS", 0)
    assert sorted((str(r["doc_id"]), r["spans"]) for r in pii.find(messy).collect()) == expected


def test_rewriting_keeps_columns_and_rows(messy, empty):
    named = messy.withColumn("_spans", F.lit(1)).withColumn("th", F.lit(2)).select("n_chars", "text", "th", "doc_id", "lang")
    out = pii.sanitise(named)
    assert out.columns == named.columns and out.count() == named.count()
    texts = [r["text"] for r in out.collect()]
    assert not any("@example" in (t or "") for t in texts) and any("<EMAIL>" in (t or "") for t in texts)
    assert sum(t is None for t in texts) == 2
    assert pii.sanitise(empty).count() == 0 and pii.find(empty).count() == 0


def test_overlapping_spans_become_one():
    assert pii.rewrite("call +1 202 555 0100 now", "phone:5:20,card:6:18") == "call <PHONE> now"
    assert pii.rewrite("Anna 42 word", "hint:0:4,hint:5:7,hint:8:12") == "<NAME> <NUMBER> <WORD>"


def test_terms_far_from_the_entity_are_marked_everywhere(spark):
    filler = " ".join(f"word{i}" for i in range(30))
    rows = [(i, f"{filler} number {i}") for i in range(60)]
    rows += [(100 + i, f"Zarquon {filler} anna@example.org {filler} Zarquon, end zarquon") for i in range(3)]
    rows += [(100, rows[60][1]), (None, rows[60][1])]  # an equal row counts once
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    text = rows[60][1]
    expected = {f"term:{m.start()}:{m.end()}" for m in re.finditer("zarquon", text.lower())}
    assert len(expected) == 3
    for r in pii.find(docs).collect():
        marks = {x for x in r["spans"].split(",") if x.startswith(("term", "hint"))}
        if r["base"]:
            assert expected <= marks and not any(text[int(s) : int(e)].startswith("word") for _, s, e in (m.split(":") for m in marks))
        else:
            assert not marks
    assert not any("arquon" in t for (t,) in pii.sanitise(docs).select("text").collect())


def test_pairs_against_brute_force_over_whole_documents(spark):
    rng = random.Random(5)
    rows = [(i, " ".join([rng.choice(["a@b.cd", "e@f.gh", "+1 202 555 0100", "plain"]), *(f"t{rng.randrange(60):02d}x" for _ in range(12))])) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    shared, beside = pii.holdings(pii.scan(docs))
    got = {(r["ent"], r["term"]): r["kind"] for r in pii.revealing(docs, shared, beside, 0.5, 0.3).collect()}
    held = [({pii.entity(t[s:e], k) for s, k, e in pii.direct(t)}, set(t.split())) for _, t in rows]
    expected = {}
    for ent in set().union(*(e for e, _ in held)):
        for term in (f"t{i:02d}x" for i in range(60)):
            both, df, de = sum(ent in e and term in w for e, w in held), sum(term in w for _, w in held), sum(ent in e for e, _ in held)
            if both >= 2:
                d = np.log(len(rows) * both / (df * de)) / np.log(len(rows) / de)
                if d >= 0.3:
                    expected[ent, term] = "term" if d >= 0.5 else "hint"
    assert expected and got == expected


def test_long_single_words_take_linear_time():
    import time

    n = 1_000_000
    for text in ("1" * n + ".", "a" * n + "@", "a" * n + "@b", "1." * (n // 2), "a@" * (n // 2), "+1" + " " * n, "+" * n, "@" + "a" * n + ".b@c", "1" * n, "a." * (n // 2) + "@x.y"):
        began = time.process_time()
        pii.direct(text)
        assert time.process_time() - began < 1, text[:5]


def test_linear_patterns_equal_the_plain_ones():
    rng = random.Random(11)
    for _ in range(4000):
        text = "".join(rng.choice("a@.1 -+é2@.") for _ in range(rng.randrange(30)))
        assert [(pii.KINDS[k], s, e) for s, k, e in pii.direct(text)] == brute(text), text


def brute_spans(rows):
    """All spans by (doc_id, text), from counts over all pairs of distinct rows."""
    n = Counter(rows)
    texts = {r: r[1] or "" for r in n}
    ents = {r: {pii.entity(t[s:e], pii.KINDS.index(k)) for k, s, e in brute(t)} for r, t in texts.items()}
    words = {r: {pii.term_of(w) for w in re.split(r"[\x20\x09-\x0D]+", t)} - {""} for r, t in texts.items()}
    free = {r: list(pii.words_beside(texts[r], [(s, 0, e) for _, s, e in brute(texts[r])])) for r in n}
    beside = {r: {w for w, _, _ in free[r]} if ents[r] else set() for r in n}
    total, df, de = sum(n.values()), Counter(), Counter()
    for r, c in n.items():
        for w in words[r]:
            df[w] += c
        for e in ents[r]:
            de[e] += c
    both, docs = Counter(), Counter()
    for r, c in n.items():
        for e in ents[r]:
            for w in beside[r]:
                both[e, w] += c
                docs[e, w] += 1
    out = {}
    for r in n:
        spans = [(s, k, e) for k, s, e in brute(texts[r])]
        for w, s, e in free[r]:
            best = 0.0
            for ent in ents[r]:
                if docs[ent, w] >= 2 and total > de[ent]:
                    best = max(best, np.log(total * both[ent, w] / (df[w] * de[ent])) / np.log(total / de[ent]))
            if best >= 0.75:
                spans.append((s, "term" if best >= 0.9 else "hint", e))
        spans.sort(key=lambda x: (x[0], pii.KINDS.index(x[1])))
        out[r] = ",".join(f"{k}:{s}:{e}" for s, k, e in spans)
    return out


def test_all_spans_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rows = [tuple(r) for r in docs.collect()]
    expected = brute_spans(rows)
    got = {r["doc_id"]: r["spans"] for r in pii.find(docs).collect()}
    assert got == {d: expected[d, t] for d, t in rows}
    assert sum("term" in s or "hint" in s for s in got.values()) > 3


def test_doubled_rows_change_nothing(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    once = sorted((r["doc_id"], r["spans"]) for r in pii.find(docs).collect())
    twice = sorted((r["doc_id"], r["spans"]) for r in pii.find(docs.union(docs)).collect())
    assert twice == sorted(once * 2)


def test_frequencies_counted_in_rounds_hand_on_fewer_rows(spark, monkeypatch):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    spread = docs.union(docs.where("doc_id % 3 = 0")).repartition(24, "doc_id").localCheckpoint()
    rows = [tuple(r) for r in spread.collect()]
    expected = brute_spans(rows)
    handed, plain = [], pii.document_frequencies

    def counted(part, terms):
        out = plain(part, terms)
        handed.append((len(terms), part.rdd.getNumPartitions(), part.count()))
        return out

    monkeypatch.setattr(pii, "document_frequencies", counted)
    got = {(r["doc_id"], r["spans"]) for r in pii.find(spread).collect()}
    assert got == {(d, expected[d, t]) for d, t in rows}
    assert sum("term" in s or "hint" in s for _, s in got) > 3
    # Every row is read in one round only, later rounds count fewer terms, and terms times tasks, the rows handed on at most, are fewer.
    assert len(handed) > 1 and sum(n for _, _, n in handed) == len(rows)
    assert handed[-1][0] < handed[0][0] and sum(t * k for t, k, _ in handed) < 0.9 * handed[0][0] * 24


def test_entity_of_every_row_reveals_nothing(spark):
    docs = spark.createDataFrame([(i, f"mail anna@example.org says word{i} again") for i in range(3)], "doc_id long, text string")
    assert all(r["spans"] == "email:5:21" for r in pii.find(docs).collect())
