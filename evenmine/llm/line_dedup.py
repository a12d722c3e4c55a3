"""Line dedup: drop lines that many documents share, keeping them in one document.

Lines are exploded with their position, keyed by two 64-bit hashes of the
normalised line, and counted by distinct document. Only hashes, ids and positions
are shuffled for that; texts move once, to meet the positions they lose.

Defined cases
* null or empty text: one empty line, nothing dropped;
* null ``doc_id``: never counted as a document and never the keeper, so such rows
  lose every line that is over the threshold;
* rows that share a ``doc_id`` count as one document; their positions are kept
  apart by a digest of the text;
* an empty table gives an empty result; other columns pass through untouched, whatever
  their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ROW, SPACE, ascii_lower, staged, text_of, tucked


def line_key(line: Column) -> Column:
    """Strip white space at both ends and lower-case A-Z."""
    return ascii_lower(F.btrim(line, F.lit(SPACE)))


def shared_lines(docs: DataFrame, min_chars: int, min_docs: int) -> tuple[DataFrame, DataFrame]:
    """(all keyed lines, keys over the threshold with the largest ``doc_id`` that holds them)."""
    text = text_of(docs)
    lines = (
        docs.select(
            F.col("doc_id").alias("_doc"), F.xxhash64(text, F.lit(7)).alias("_t"), F.posexplode(F.split(text, "\n", -1)).alias("_pos", "_line")
        )
        .withColumn("_key", line_key(F.col("_line")))
        .where(F.char_length("_key") >= min_chars)
        .select("_doc", "_t", "_pos", F.xxhash64("_key").alias("_h1"), F.xxhash64(F.lit(11), F.col("_key")).alias("_h2"))
    )
    common = (
        lines.groupBy("_h1", "_h2")
        .agg(F.count_distinct("_doc").alias("_n"), F.max("_doc").alias("_keeper"))
        .where(F.col("_n") >= min_docs)
        .select("_h1", "_h2", "_keeper")
    )
    # Stored, so that both sides of the coming join are plain exchanges and a hot line's rows can be split.
    return lines, staged(common, "common-lines")


def _marked(docs: DataFrame, min_chars: int, min_docs: int) -> DataFrame:
    """(row, kept_text, n_lines, n_dropped): each row of ``docs`` as one struct, beside what is left of its text."""
    lines, common = shared_lines(docs, min_chars, min_docs)
    drops = (
        lines.join(common, ["_h1", "_h2"])
        .where(~F.col("_doc").eqNullSafe(F.col("_keeper")))
        .select("_doc", "_t", "_pos")
        .distinct()
        .groupBy("_doc", "_t")
        .agg(F.collect_list("_pos").alias("_drop"))
    )
    text = text_of(docs)
    left = tucked(docs, _id=docs["doc_id"], _t0=F.xxhash64(text, F.lit(7)))
    joined = left.join(drops, left["_id"].eqNullSafe(drops["_doc"]) & (left["_t0"] == drops["_t"]), "left")
    whole = F.coalesce(F.col(f"{ROW}.text").cast("string"), F.lit(""))
    parts = joined.withColumn("_text", whole).withColumn("_lines", F.split("_text", "\n", -1))
    # Hash-based difference of positions: linear even where a long text loses most of its lines.
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), F.col("_drop")), lambda i: F.get(F.col("_lines"), i))
    return parts.select(
        ROW,
        F.when(F.col("_drop").isNull(), F.col("_text")).otherwise(F.array_join(kept, "\n")).alias("kept_text"),
        F.size("_lines").cast("long").alias("n_lines"),
        F.when(F.col("_drop").isNull(), F.lit(0)).otherwise(F.size("_drop")).cast("long").alias("n_dropped"),
    )


OUTPUT = ("kept_text", "n_lines", "n_dropped")


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """``docs`` with ``kept_text``, ``n_lines`` and ``n_dropped`` added; input columns of those names are replaced.

    A line goes when its key has at least ``min_chars`` code points, is held by at
    least ``min_docs`` documents, and this is not the largest ``doc_id`` holding it.
    Copies of that line within the keeper stay.
    """
    own = [c for c in docs.columns if c.lower() not in OUTPUT]
    return _marked(docs, min_chars, min_docs).select(*[F.col(ROW)[c].alias(c) for c in own], *OUTPUT)


def drop_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3) -> DataFrame:
    """``docs`` with shared lines gone from ``text`` and ``n_chars``, if there, brought up to date; untouched texts stay as they are."""
    lost, size = F.col("n_dropped") > 0, F.char_length("kept_text")
    new = {"text": F.col("kept_text"), "n_chars": size.cast(docs.schema["n_chars"].dataType) if "n_chars" in docs.columns else size}
    row = lambda c: F.col(ROW)[c]
    return _marked(docs, min_chars, min_docs).select(*[(F.when(lost, new[c]).otherwise(row(c)) if c in new else row(c)).alias(c) for c in docs.columns])


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return dedup_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text"), 256).alias("kept_sha256"))


SQL = r"""
WITH lines AS (
  SELECT doc_id, pos, line,
         translate(trim(line, E' \t\n\x0b\x0c\r'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
               generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
        FROM documents)),
common AS (
  SELECT k, max(doc_id) AS keeper FROM lines WHERE length(k) >= 20
  GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
marked AS (
  SELECT l.doc_id, l.pos, l.line, (c.k IS NOT NULL AND l.doc_id <> c.keeper) AS gone
  FROM lines l LEFT JOIN common c ON l.k = c.k)
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
