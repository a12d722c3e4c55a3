import pytest

cp = pytest.importorskip("corpus_pipeline")


def test_stages_and_run(spark, documents):
    docs, counts = documents, []
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, "/root/testdata/sf0.001")
        assert out.columns == documents.columns, name
        docs = out.cache()
        counts.append(docs.count())
    assert counts == sorted(counts, reverse=True) and counts[0] < documents.count() and counts[2] < counts[1]
    packed = cp.STAGES[-1][1](spark, docs, "")
    assert packed.select("doc_id").distinct().count() == counts[-1]
    assert cp.run(spark, "/root/testdata/sf0.001").count() == packed.count()


def test_stages_take_odd_tables(spark, messy, empty):
    for table in (messy, empty):
        docs = table
        for _, stage in cp.STAGES:
            docs = stage(spark, docs, "").cache()
            docs.count()


def near_roots(rows, width=5):
    """Least (doc_id, text) of every group linked by Jaccard similarity 0.8 or more, over an inverted index of plain shingles."""
    from collections import Counter, defaultdict

    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set())
    post = defaultdict(list)
    for i, s in enumerate(sets):
        for x in s:
            post[x].append(i)
    lead = list(range(len(rows)))

    def root(i):
        while lead[i] != i:
            i = lead[i]
        return i

    empty = [i for i, s in enumerate(sets) if not s]
    pairs = [(a, b) for a, b in zip(empty, empty[1:], strict=False)]
    for i, s in enumerate(sets):
        for j, n in Counter(j for x in s for j in post[x] if j < i).items():
            if 5 * n >= 4 * (len(s) + len(sets[j]) - n):
                pairs.append((i, j))
    for a, b in pairs:
        a, b = root(a), root(b)
        lead[max(a, b)] = min(a, b)
    return [root(i) for i in range(len(rows))]


def test_near_groups_of_the_table_are_those_of_brute_force(spark):
    """Recall and precision at the bound, on documents rather than made-up texts."""
    from evenmine.llm import simhash

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").orderBy("doc_id")
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    expected = {rows[i][0]: rows[g][0] for i, g in enumerate(near_roots(rows))}
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_groups(docs).collect()}
    assert sum(a != b for a, b in expected.items()) > 50 and got == expected


def test_every_stage_against_its_brute_force_version(spark, tmp_path):
    import numpy as np
    from tokenizers import Tokenizer

    from evenmine.llm import packing, pii, quality
    from tests.llm import test_line_dedup, test_packing, test_pii, test_quality

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, stages = docs.columns, dict(cp.STAGES)

    def after(name, frame):
        out = stages[name](spark, frame, sf)
        path = f"file://{tmp_path}/{name.replace(' ', '-')}"
        out.write.parquet(path)
        back = spark.read.parquet(path)
        assert back.columns == columns
        return back, sorted((tuple(r) for r in back.collect()), key=str)

    before = sorted((tuple(r) for r in docs.collect()), key=str)
    at = columns.index("text")

    # Quality: counts by brute force, distances in numpy from the fits of this table.
    fits = {r["key"]: r for r in quality.fit(quality.statistics(docs)).collect()}
    stats = quality.statistics(docs)
    rows = stats.select("doc_id", *quality.COUNTS, *[k.alias(f"k{i}") for i, k in enumerate(quality._keys())], quality.F.array(*quality.vector()).alias("v")).collect()
    size = {}
    for r in rows:
        for i in range(3):
            size[r[f"k{i}"]] = size.get(r[f"k{i}"], 0) + 1
    text = {r[0]: r[at] for r in before}
    good = set()
    for r in rows:
        n, chars, symbols, dup, repeat = test_quality.brute(text[r["doc_id"]])
        key = next((r[f"k{i}"] for i in range(3) if size[r[f"k{i}"]] >= quality.MIN_ROWS), None)
        z = np.array(r["v"]) - fits[key]["mu"] if key else np.zeros(quality.P)
        inv = np.array(fits[key]["inv"]).reshape(quality.P, quality.P) if key else np.eye(quality.P)
        if n >= 50 and 100 * repeat <= 50 * n and z @ inv @ z <= quality.chi2_quantile(quality.QUANTILE, quality.P):
            good.add(r["doc_id"])
    docs, now = after("quality rules", docs)
    assert now == [r for r in before if r[0] in good]

    # Line dedup.
    lines = {i: t for i, _, _, t in test_line_dedup.brute([(r[0], r[at]) for r in now])}
    docs, after_lines = after("line dedup", docs)
    assert {r[0]: r[at] or "" for r in after_lines} == lines

    # Near duplicates: the least document of each group.
    expected = near_roots([(r[0], r[at]) for r in sorted(after_lines)])
    keep = {sorted(after_lines)[g][0] for g in expected}
    docs, after_near = after("simhash near-dedup", docs)
    assert after_near == [r for r in after_lines if r[0] in keep]

    # Personal data: all spans by brute force, then rewritten.
    spans = test_pii.brute_spans([(r[0], r[at]) for r in after_near])
    docs, after_pii = after("pii", docs)
    assert {r[0]: r[at] for r in after_pii} == {i: pii.rewrite(t, s) for (i, t), s in spans.items()}
    assert all(r[columns.index("n_chars")] == len(r[at]) for r in after_pii)

    # Packing: every id in exactly one piece.
    packed = stages["packing"](spark, docs, sf).collect()
    test_packing.check(packed, [r[at] for r in after_pii], Tokenizer.from_file(packing.tokenizer_path()))
