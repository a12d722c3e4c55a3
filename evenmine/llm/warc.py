"""WARC archives with a record index, and reads by coalesced byte ranges.

Writing: each task writes compressed archives, one gzip member a record, and returns
one index row per record: file, offset, length, URL, digest. The index is written to
the shared folder before anything is read. Files carry a name of their own per task
attempt, so what a lost task left behind is never referred to.

Reading: selected index rows are sorted by file and offset, neighbouring records are
joined into one range read, and every payload is held against its digest.

Any store that ``pyarrow.fs`` opens can hold the archives.

Defined cases
* null payload: empty; null URL: no target header; null ``page_id``: kept, never a
  record that others refer to while its group has another;
* equal payloads of at least ``min_bytes``: the smallest ``page_id`` is the response,
  larger ones revisit it; rows that repeat that ``page_id`` too are responses;
* an empty table writes nothing and reads nothing; other columns are not archived.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import scratch, staged, text_of

#: A new archive is begun beyond this size, and one read never spans more.
ARCHIVE_BYTES = 1 << 30
RANGE_BYTES = 8 << 20
#: A read task is given about this many bytes of archives, or more where that would make over ``READ_TASKS`` tasks.
TASK_BYTES, READ_TASKS = 8 << 20, 50_000
#: Ranges whose gap is at most this are read together.
GAP_BYTES = 64 << 10
#: Fixed: the date of all records, for reproducible archives.
DATE = "2000-01-01T00:00:00Z"

INDEX = "page_id bigint, url string, file string, offset bigint, length bigint, payload_digest string, record_type string"
RECORDS = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint"


def _line(value: str) -> str:
    """Header values are one line."""
    return value.replace("%", "%25").replace("\r", "%0D").replace("\n", "%0A") if "\r" in value or "\n" in value else value


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """One record: a response with its HTTP block, or a revisit without a payload."""
    digest = hashlib.sha256(payload).hexdigest()
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {DATE}"]
    if url is not None:
        head.append(f"WARC-Target-URI: {_line(url)}")
    head += [f"WARC-Payload-Digest: sha256:{digest}", f"WARC-Payload-Length: {len(payload)}"]
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n"
    if refers_to is None:
        block += b"Content-Length: %d\r\n\r\n" % len(payload) + payload
    else:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
        block += b"\r\n"
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers by lower-case name, and the payload (empty for a revisit)."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    fields = {k.lower(): v for k, v in fields.items()}
    block = rest[: int(fields["content-length"])]
    return fields, block.partition(b"\r\n\r\n")[2]


def _member(raw: bytes, level: int) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(raw) + z.flush()


def _urn(value: str) -> int | None:
    inner = value.removeprefix("<urn:page:").removesuffix(">")
    return int(inner) if inner else None


def with_revisits(pages: DataFrame, payload: str = "html", min_bytes: int = 100) -> DataFrame:
    """(page_id, url, payload, refers_to). Only ids and digests meet to find copies; each payload moves once."""
    body = text_of(pages, payload)
    rows = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), body.alias("payload"))
    marks = pages.select(F.col("page_id").cast("long").alias("_p"), F.sha2(body, 256).alias("_d"), F.octet_length(body).alias("_n")).where(F.col("_n") >= min_bytes)
    copied = marks.groupBy("_d").agg(F.min("_p").alias("refers_to"), F.count("*").alias("_c")).where(F.col("_c") > 1).drop("_c")
    again = marks.join(copied, "_d").where(~F.col("_p").eqNullSafe(F.col("refers_to")) & F.col("refers_to").isNotNull()).select("_p", "_d", "refers_to").distinct()
    keyed = rows.withColumn("_d0", F.sha2("payload", 256))
    return keyed.join(again, keyed["page_id"].eqNullSafe(again["_p"]) & (keyed["_d0"] == again["_d"]), "left").select("page_id", "url", "payload", "refers_to")


def write_archives(pages: DataFrame, root: str, payload: str = "html", min_bytes: int = 100, level: int = 1) -> DataFrame:
    """Write ``pages`` below ``root``; the index, already stored, is returned."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = pafs.FileSystem.from_uri(root)
        store.create_dir(base, recursive=True)
        out, name, at = None, "", 0
        for batch in batches:
            rows = []
            for page_id, url, body, refers in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()), batch.column(3).to_pylist(), strict=True):
                if out is None or at >= ARCHIVE_BYTES:
                    if out is not None:
                        out.close()
                    name, at = f"{base}/{uuid.uuid4().hex}.warc.gz", 0
                    out = store.open_output_stream(name, compression=None)
                raw = body.as_py()
                member = _member(record(page_id, url, raw, refers), level)
                out.write(member)
                rows.append((page_id, url, name, at, len(member), hashlib.sha256(raw).hexdigest(), "response" if refers is None else "revisit"))
                at += len(member)
            cols = list(zip(*rows, strict=True)) or [()] * 7
            kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["page_id", "url", "file", "offset", "length", "payload_digest", "record_type"])
        if out is not None:
            out.close()

    return staged(with_revisits(pages, payload, min_bytes).mapInArrow(run, INDEX), "warc-index")


def read_records(index: DataFrame, root: str, where: Column | None = None, with_payload: bool = False) -> DataFrame:
    """The records that ``where`` selects from ``index``, read back from the archives by coalesced ranges."""
    chosen = index if where is None else index.where(where)
    # Index rows are small and the archives behind them are not, so the number of tasks follows the latter.
    total = chosen.agg(F.sum("length")).first()[0] or 0
    tasks = min(READ_TASKS, -(-total // TASK_BYTES)) or 1
    dealt = (
        chosen.select("file", "offset", "length", F.floor(F.col("offset") / RANGE_BYTES).alias("_part"))
        .repartition(tasks, "file", "_part")
        .sortWithinPartitions("file", "offset")
    )

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = pafs.FileSystem.from_uri(root)[0]
        for batch in batches:
            found = list(zip(*(c.to_pylist() for c in batch.columns[:3]), strict=True))
            i = 0
            while i < len(found):
                name, start, length = found[i]
                j, end = i + 1, start + length
                while j < len(found) and found[j][0] == name and found[j][1] - end <= GAP_BYTES and found[j][1] + found[j][2] - start <= RANGE_BYTES:
                    end = found[j][1] + found[j][2]
                    j += 1
                with store.open_input_file(name) as f:
                    f.seek(start)
                    data = f.read(end - start)
                rows = []
                for _, at, n in found[i:j]:
                    fields, payload = parse(zlib.decompress(data[at - start : at - start + n], 31))
                    digest, kind = fields["warc-payload-digest"].removeprefix("sha256:"), fields["warc-type"]
                    if kind == "response" and hashlib.sha256(payload).hexdigest() != digest:
                        raise ValueError(f"{name}: payload at {at} differs from its digest")
                    row = (_urn(fields["warc-record-id"]), int(fields["warc-payload-length"]), digest, kind, _urn(fields["warc-refers-to"]) if kind == "revisit" else None)
                    rows.append((*row, payload) if with_payload else row)
                kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()][: len(rows[0])]
                names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"][: len(rows[0])]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                i = j

    return dealt.mapInArrow(run, RECORDS + (", payload binary" if with_payload else ""))


def query(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    root = scratch(spark, "warc")
    root = root if "://" in root else f"file://{root}"
    return read_records(write_archives(pages, root), root)


SQL = r"""
WITH p AS (SELECT page_id, coalesce(html, '') AS b FROM pages),
g AS (SELECT b, min(page_id) AS rep FROM p WHERE strlen(b) >= 100 GROUP BY b)
SELECT p.page_id, strlen(p.b)::BIGINT AS payload_bytes, sha256(p.b) AS payload_digest,
       CASE WHEN g.rep < p.page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN g.rep < p.page_id THEN g.rep END AS refers_to
FROM p LEFT JOIN g ON p.b = g.b
"""
