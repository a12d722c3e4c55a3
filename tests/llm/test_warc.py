import gzip
import hashlib

import pytest
from pyarrow import fs as pafs
from pyspark.sql import functions as F

from evenmine.llm import warc
from evenmine.llm.common import scratch


def uri(spark):
    root = scratch(spark, "warc-test")
    return root if "://" in root else f"file://{root}"


@pytest.fixture(scope="module")
def pages(spark):
    body = "<p>" + "x" * 200 + "é</p>"
    rows = [(3, "http://a/", body), (1, "http://b/\r\nX: y", body), (2, None, body), (2, None, body), (None, "http://n/", body), (4, "u", "tiny"), (5, "u", "tiny"), (6, None, None), (7, "u", ""), (8, "u", "z" * 300_000)]
    return spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("payload", F.lit("clash"))


def test_round_trip(spark, pages):
    root = uri(spark)
    index = warc.write_archives(pages, root)
    back = warc.read_records(index, root, with_payload=True).collect()
    assert len(back) == pages.count() == index.count()
    kinds = {(r["page_id"], r["record_type"], r["refers_to"]) for r in back}
    assert (1, "response", None) in kinds and (3, "revisit", 1) in kinds and (2, "revisit", 1) in kinds and (None, "revisit", 1) in kinds
    assert {(4, "response", None), (5, "response", None), (6, "response", None), (7, "response", None)} <= kinds
    for r in back:
        if r["record_type"] == "response":
            assert hashlib.sha256(r["payload"]).hexdigest() == r["payload_digest"] and len(r["payload"]) == r["payload_bytes"]
        else:
            assert not r["payload"] and r["payload_bytes"] > 100


def test_selected_reads_and_file_format(spark, pages):
    root = uri(spark)
    index = warc.write_archives(pages, root)
    one = warc.read_records(index, root, F.col("page_id") == 8, with_payload=True).collect()
    assert len(one) == 1 and len(one[0]["payload"]) == 300_000
    store, base = pafs.FileSystem.from_uri(root)
    total = 0
    for f in store.get_file_info(pafs.FileSelector(base)):
        raw = gzip.decompress(store.open_input_stream(f.path, compression=None).read())
        total += raw.count(b"WARC/1.1\r\nWARC-Type: ")
        assert b"\r\nX: y" not in raw
    assert total == pages.count()


def test_empty_table(spark, pages):
    root = uri(spark)
    assert warc.read_records(warc.write_archives(pages.limit(0), root), root).count() == 0


def test_read_tasks_follow_the_bytes_of_the_archives(spark, tmp_path, monkeypatch):
    import os

    pages = spark.createDataFrame([(i, f"http://x/{i}", os.urandom(500).hex()) for i in range(400)], "page_id long, url string, html string")
    root = f"file://{tmp_path}/w"
    index = warc.write_archives(pages, root)
    monkeypatch.setattr(warc, "TASK_BYTES", 20_000)
    monkeypatch.setattr(warc, "RANGE_BYTES", 4_000)
    out = warc.read_records(index, root)
    total = index.agg({"length": "sum"}).first()[0]
    assert out.rdd.getNumPartitions() == -(-total // 20_000) > 8 and out.count() == 400
