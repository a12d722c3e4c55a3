"""Extra columns may have any name, those that operators use themselves included; their values come back untouched."""

import ast
import re
from pathlib import Path

import pytest
from pyspark.sql import functions as F

import evenmine.llm as llm
from evenmine.llm import fingerprint, hmm_lm, line_dedup, packing, pii, quality, simhash, spm_sampling, url_filter, warc

SOURCES = sorted(Path(llm.__file__).parent.glob("*.py"))


def used_names():
    """Every name that stands in a string of the subpackage and could be a column."""
    found = set()
    for path in SOURCES:
        for node in ast.walk(ast.parse(path.read_text())):
            if isinstance(node, ast.Constant) and isinstance(node.value, str) and len(node.value) < 200:
                found.update(re.findall(r"\b[A-Za-z_][A-Za-z0-9_]*\b", node.value))
            elif isinstance(node, ast.keyword) and node.arg:
                found.add(node.arg)
    return found


def widened(df, own):
    taken = {c.lower() for c in own}
    names, seen = [], set(taken)
    for n in sorted(used_names()):
        if n.lower() not in seen and len(n) < 30:
            seen.add(n.lower())
            names.append(n)
    # The value tells the column and the row apart.
    key = F.coalesce(F.col(own[0]).cast("string"), F.lit("-"))
    return df.select(*own, *[F.concat(F.lit(f"{n}/"), key).alias(n) for n in names]), names


def rows(df):
    return sorted(map(str, (tuple(r) for r in df.collect())))


@pytest.fixture(scope="module")
def wide(messy):
    own = messy.columns
    df, names = widened(messy, own)
    assert {"row", "_k", "_drop", "spans", "n_words", "_best", "_h1", "mu"} <= {n.lower() for n in names}
    return df, own


FILTERS = {"line dedup": line_dedup.drop_lines, "quality": lambda d: quality.keep_good(d, min_rows=2), "near-dedup": simhash.keep_one, "pii": pii.sanitise}


@pytest.mark.parametrize("name", FILTERS)
def test_filters_keep_every_column(wide, messy, name):
    df, own = wide
    out = FILTERS[name](df)
    assert out.columns == df.columns
    assert rows(out.select(own)) == rows(FILTERS[name](messy))
    for r in out.collect():
        key = "-" if r["doc_id"] is None else str(r["doc_id"])
        assert all(r[c] == f"{c}/{key}" for c in df.columns if c not in own)


OPERATORS = {
    "line dedup": lambda d: line_dedup.dedup_lines(d).select("doc_id", "text", "kept_text", "n_lines", "n_dropped"),
    "packing": lambda d: packing.pack(d, packing.tokenizer_path()).drop("sequence_id"),
    "sampling": lambda d: spm_sampling.sample(d, spm_sampling.model_path()),
    "hmm": lambda d: hmm_lm.score(d).select("doc_id", "n_tokens", "n_known", "train_tokens"),
    "simhash": lambda d: simhash.link_equal_or_near(d, 3, 3),
    "quality": lambda d: quality.judge(d, min_rows=2),
    "fingerprints": fingerprint.edited_fingerprints,
    "pii": pii.find,
}


@pytest.mark.parametrize("name", OPERATORS)
def test_operators_do_not_see_other_columns(wide, messy, name):
    assert rows(OPERATORS[name](wide[0])) == rows(OPERATORS[name](messy))


def test_line_dedup_replaces_its_own_output_columns_alone(wide):
    df, own = wide
    out = line_dedup.dedup_lines(df)
    assert set(out.columns) == set(df.columns) and out.count() == df.count()
    for r in out.collect():
        key = "-" if r["doc_id"] is None else str(r["doc_id"])
        assert all(r[c] == f"{c}/{key}" for c in df.columns if c not in (*own, "kept_text", "n_lines", "n_dropped"))


def test_url_filter_and_archives(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a.org/x", "h" * 200), (2, "HTTP://B.example.org/es/1?q", "h" * 200), (3, None, None), (None, "x", "")], "page_id long, url string, html string")
    df, _ = widened(pages, pages.columns)
    judge = lambda d: url_filter.judge_urls(d, url_filter.rules_frame(spark))
    out = judge(df)
    assert rows(out.select(*pages.columns, "host", "path", "rule", "verdict")) == rows(judge(pages))
    for r in out.collect():
        key = "-" if r["page_id"] is None else str(r["page_id"])
        assert all(r[c] == f"{c}/{key}" for c in df.columns if c not in (*pages.columns, "host", "path", "rule", "verdict"))
    archive = lambda d, n: warc.read_records(warc.write_archives(d, f"file://{tmp_path}/{n}"), f"file://{tmp_path}/{n}")
    assert rows(archive(df, "a")) == rows(archive(pages, "b"))
