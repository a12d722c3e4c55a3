"""Canonical exact digests, in DataFrame and SQL functions alone.

The canonical form is the text after Unicode normalisation (compatibility
composition), full case folding, normalisation again, and white space folded to
single blanks and trimmed. Normaliser and case folder are those of the Unicode
library that Spark itself ships for collations, called as SQL functions. The digest
is four xxHash words (256 bits). Inside a bucket of equal digests every canonical
text is compared byte by byte with that of the bucket's first row; should one differ,
its fingerprint gets a suffix of its own, so equal fingerprints mean equal texts.

Defined cases
* null text: as empty, with the fingerprint of the empty text;
* rows that repeat a ``doc_id`` with other texts are kept apart; rows that repeat both
  give one row;
* empty table: empty result; other columns are ignored.
An edited text is no row of the corpus, so its digest stands as it is.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import staged, text_of

_NORMALIZER, _CHARACTER = "com.ibm.icu.text.Normalizer", "com.ibm.icu.lang.UCharacter"


def canonical(text: Column) -> Column:
    """Normalised, case-folded, white space folded. Pure ASCII texts need only the last two."""

    def composed(c: Column) -> Column:
        return F.java_method(F.lit(_NORMALIZER), F.lit("compose"), c, F.lit(True))

    folded = composed(F.java_method(F.lit(_CHARACTER), F.lit("foldCase"), composed(text), F.lit(True)))
    plain = F.octet_length(text) == F.char_length(text)
    return F.btrim(F.regexp_replace(F.when(plain, F.lower(text)).otherwise(folded), r"[\s\p{Z}\x{85}\x1C-\x1F]+", " "))


def digest(canon: Column) -> Column:
    """256 bits of xxHash, as 64 hex digits."""
    words = [F.xxhash64(canon), *[F.xxhash64(F.lit(k), canon) for k in (1, 2, 3)]]
    return F.lower(F.concat(*[F.lpad(F.hex(w), 16, "0") for w in words]))


def fingerprint_table(docs: DataFrame) -> DataFrame:
    """(k, doc_id, n_chars, th, fp), stored: ``fp`` is final but for buckets that ``collisions`` finds. No text is shuffled."""
    t = docs.select("doc_id", text_of(docs).alias("text")).withColumn("canon", canonical(F.col("text")))
    k = F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID))
    return staged(t.select(k.alias("k"), "doc_id", F.char_length("text").cast("long").alias("n_chars"), F.xxhash64("text").alias("th"), digest(F.col("canon")).alias("fp")), "fingerprints")


#: Buckets with several rows up to this many (some 100 bytes each) are sent to every executor; beyond, the join shuffles.
BROADCAST_BUCKETS = 200_000
#: Stands for a null id where texts are dealt by id; text hashes keep a real id of this value apart.
NO_ID = -(1 << 63)


def keyed(docs: DataFrame) -> DataFrame:
    """(k, th, text): the one form in which texts are shuffled, by id. Plans that use it several times share one exchange."""
    text = text_of(docs)
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("k"), F.xxhash64(text).alias("th"), text.alias("text"))


def _same(a: str, b: str) -> Column:
    """Equality that is no join key, so that the exchange stays by id alone."""
    return F.col(a).bitwiseXOR(F.col(b)) == 0


def members(table: DataFrame) -> DataFrame:
    """(mk, mt, fp, lead) of rows in buckets with several rows; ``lead`` marks the first one. Stored."""
    first = table.groupBy("fp").agg(F.count("*").alias("_c"), F.min(F.struct("k", "th")).alias("_r")).where(F.col("_c") > 1)
    first = staged(first.select("fp", F.col("_r.k").alias("_rk"), F.col("_r.th").alias("_rt")), "buckets")
    lead = (F.col("k") == F.col("_rk")) & (F.col("th") == F.col("_rt"))
    near = F.broadcast(first) if first.count() <= BROADCAST_BUCKETS else first
    return staged(table.join(near, "fp").select(F.col("k").alias("mk"), F.col("th").alias("mt"), "fp", lead.alias("lead")).distinct(), "members")


def collisions(texts: DataFrame, mine: DataFrame) -> DataFrame:
    """(k, th, suffix) of rows whose canonical text differs from that of the first row of their bucket, byte by byte.

    Only texts of ``members`` move. Both sides of the comparison are plain exchanges,
    so that the rows of one very large bucket can be split over tasks.
    """
    moved = texts.join(mine.hint("shuffle_hash"), (texts["k"] == mine["mk"]) & _same("th", "mt")).withColumn("canon", canonical(F.col("text")))
    moved = moved.select("k", "th", "fp", "canon", "lead")
    heads = moved.where("lead").select("fp", F.col("canon").alias("_head"))
    differs = moved.where("NOT lead").join(heads, "fp").where(F.col("canon") != F.col("_head"))
    return differs.select("k", "th", F.concat(F.lit("-"), F.sha2("canon", 256)).alias("suffix")).distinct()


def _final(table: DataFrame, odd: DataFrame) -> DataFrame:
    """(k, th, doc_id, n_chars, fingerprint) per distinct (doc_id, text)."""
    o = odd.select(F.col("k").alias("_k"), F.col("th").alias("_t"), "suffix")
    joined = table.distinct().join(o, (F.col("k") == F.col("_k")) & (F.col("th") == F.col("_t")), "left")
    return joined.select("k", "th", "doc_id", "n_chars", F.concat("fp", F.coalesce("suffix", F.lit(""))).alias("fingerprint"))


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, th, n_chars, fingerprint) per distinct (doc_id, text); equal exactly where canonical texts are equal."""
    table = fingerprint_table(docs)
    return _final(table, staged(collisions(keyed(docs), members(table)), "collisions")).drop("k")


def followers(rows: DataFrame, parts: int = 256) -> DataFrame:
    """(doc_id, th, user_id, user_chars): the document whose edited text begins its replacement with this one's beginning.

    In ascending order of ids that is the next one; the largest serves the smallest.
    Ids are dealt over ranges cut at quantiles, and only the last row of a range
    looks beyond it, among at most ``parts`` rows.
    """
    ids = rows.where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min(F.struct("th", "n_chars")).alias("_m"))
    ids = ids.select("doc_id", F.col("_m.th").alias("th"), F.col("_m.n_chars").alias("n_chars"))
    cuts = ids.agg(F.percentile_approx("doc_id", [i / parts for i in range(1, parts)], 10_000).alias("q")).first()["q"] or []
    cuts = sorted(set(cuts))
    part = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda q: q < F.col("doc_id"))) if cuts else F.lit(0)
    ranged = ids.withColumn("_part", part)
    inner = ranged.withColumn("_n", F.lead(F.struct("doc_id", "n_chars")).over(Window.partitionBy("_part").orderBy("doc_id")))
    firsts = ranged.groupBy("_part").agg(F.min(F.struct("doc_id", "n_chars")).alias("_f"))
    along = Window.partitionBy(F.lit(0)).orderBy("_part")
    onward = firsts.select("_part", F.coalesce(F.lead("_f").over(along), F.first("_f").over(along)).alias("_g"))
    nxt = F.coalesce(F.col("_n"), F.col("_g"))
    return inner.join(onward, "_part").select("doc_id", "th", nxt["doc_id"].alias("user_id"), nxt["n_chars"].alias("user_chars"))


def edited_fingerprints(docs: DataFrame) -> DataFrame:
    """Per distinct (doc_id, text): its fingerprint, that of its edited text, and their likeness (1 where equal, else 0).

    The edited text has the last third replaced by the beginning of the next
    document in descending order of ids. Rows with a null id have no next document:
    their last third is cut. Of rows that repeat an id, one serves as the next.
    """
    table = fingerprint_table(docs)
    order = staged(followers(table.select("doc_id", "th", "n_chars")), "order")
    texts = keyed(docs)
    o = order.select(F.col("doc_id").cast("long").alias("_d"), F.col("th").alias("_t"), F.col("user_id").cast("long").alias("user"), "user_chars")
    met = texts.join(o.hint("shuffle_hash"), (texts["k"] == o["_d"]) & _same("th", "_t"))
    heads = met.select(F.col("user").alias("_u"), F.col("k").alias("next_k"), F.col("th").alias("next_th"), F.substring(F.col("text"), F.lit(1), F.floor(F.col("user_chars") / 3).cast("int")).alias("head"))
    n = F.char_length("text")
    both = texts.join(heads, texts["k"] == heads["_u"], "left")
    text = F.concat(F.substring(F.col("text"), F.lit(1), n - F.floor(n / 3).cast("int")), F.coalesce("head", F.lit("")))
    made = both.select("k", "th", "next_k", "next_th", text.alias("edited")).withColumn("canon", canonical(F.col("edited")))
    made = made.select("k", "th", "next_k", "next_th", F.sha2("edited", 256).alias("edited_sha256"), digest(F.col("canon")).alias("efp"))
    # One job makes both tables, since both need the texts dealt by id.
    job = staged(made.unionByName(collisions(texts, members(table)), allowMissingColumns=True), "edited")
    prints = staged(_final(table, job.where("suffix IS NOT NULL")), "prints")
    made = job.where("suffix IS NULL").drop("suffix").distinct()
    mine = prints.select(F.col("k").alias("_pk"), F.col("th").alias("_pt"), "doc_id", "n_chars", "fingerprint")
    other = prints.select(F.col("k").alias("_nk"), F.col("th").alias("_nt"), F.col("fingerprint").alias("_nfp"))
    out = made.join(mine, (F.col("k") == F.col("_pk")) & (F.col("th") == F.col("_pt")))
    out = out.join(other, (F.col("next_k") == F.col("_nk")) & (F.col("next_th") == F.col("_nt")), "left")
    same = lambda a, b: F.when(F.coalesce(a == b, F.lit(False)), 1.0).otherwise(0.0)
    return out.select(
        "doc_id", "n_chars", "edited_sha256", "fingerprint", F.col("efp").alias("edited_fingerprint"),
        same(F.col("fingerprint"), F.col("efp")).alias("near_edited"), same(F.col("fingerprint"), F.col("_nfp")).alias("near_next"),
    )


def query(spark, sf_dir: str) -> DataFrame:
    return edited_fingerprints(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
