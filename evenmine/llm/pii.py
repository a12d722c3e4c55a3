"""PII: patterns for direct identifiers, and information-theoretic sanitisation of what discloses them.

Direct identifiers (emails, IP addresses, card and phone numbers) are found by pattern.
Each distinct value is a protected entity. A term of the documents that hold it reveals it
as far as knowing the term removes the entity's information content over the corpus:

    disclosure(t, e) = log(N * df(t, e) / (df(t) * df(e))) / log(N / df(e))

with document frequencies over all rows, ``df(t, e)`` and ``N`` too: how far apart the two
stand does not matter. At ``REMOVE`` or more every occurrence of the term in the documents that
hold the entity is removed, at ``GENERALISE`` or more it is replaced by its kind. Pairs seen
in one document alone are no evidence and stay, so entities of one document need no pairs.
Frequencies are counted in rounds over disjoint parts of the rows: a pair that would not reach
a threshold even if its term stood nowhere else than counted so far is out for certain.
Only ids, terms and positions are shuffled, never texts,
unless the rewritten text is asked for.

Defined cases
* null text: as empty, no spans; overlapping spans of different kinds are all reported
  and rewritten as one region named after the first;
* rows that repeat a ``doc_id`` with other texts are kept apart; equal rows are judged
  alike, weigh in every frequency as often as they stand, and are one document where
  evidence is counted, so that a table in which every row is doubled gives the same
  spans; a null ``doc_id`` counts as a document of its own;
* an empty table gives an empty result; other columns pass through ``sanitise``.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterable, Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from evenmine.functions.durable import small

from .common import ROW, fresh, slices, staged, text_of, tucked

#: Fixed patterns of the direct kinds. They find what the plain patterns of the contract find, in time linear in the
#: text: an email is sought from its sign outwards, an address only where a run of digits begins, runs are never given back.
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
KINDS = ("email", "ip", "card", "phone", "hint", "term")
#: Disclosure from which a term is removed, or generalised; documents a pair must share.
REMOVE, GENERALISE, SUPPORT = 0.9, 0.75, 2
#: Terms up to this many are sent to every task as a filter for the frequency scan; beyond, all terms are counted.
BROADCAST_TERMS = 200_000
#: Eighths of the rows that each round of counting frequencies reads.
ROUNDS = (1, 1, 2, 4)
#: A task's counter is handed on when it holds this many terms.
FLUSH = 300_000

WORD = re.compile(r"[^\x20\x09-\x0D]+")
EDGE = ".,;:!?()[]{}\"'«»"
DIGIT = re.compile(r"[0-9]")


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        total += n if i % 2 == 0 else n * 2 - 9 * (n > 4)
    return total % 10 == 0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """(start, end) of emails: each sign reaches left over what a local part may hold, no further than the match before."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at) if start < at else None
        if m:
            done = m.end()
            yield start, done
        else:
            # Nothing that a later sign reaches lies before this one.
            done = at + 1
        at = text.find("@", done)


def direct(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the four direct kinds, by start, then kind. Failing matches are dropped without retry."""
    found: list[tuple[int, int, int]] = []
    if "@" in text:
        found += [(s, 0, e) for s, e in emails(text)]
    if DIGIT.search(text):
        if "." in text:
            found += [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split("."))]
        for m in CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                found.append((m.start(), 2, m.end()))
        if "+" in text:
            found += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= sum(map(str.isdigit, m[0])) <= 15]
    return sorted(found)


def named(spans: Iterable[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def entity(text: str, kind: int) -> int:
    """A protected value's number: letters and digits of the value, lower-cased."""
    value = text.lower() if kind == 0 else re.sub(r"[^0-9]", "" if kind != 1 else ".", text)
    return xxh64_intdigest(f"{kind}:{value}".encode(), 42) - (1 << 63)


def term_of(word: str) -> str:
    return word.strip(EDGE).lower()


def words_beside(text: str, spans: list[tuple[int, int, int]]) -> Iterator[tuple[str, int, int]]:
    """(term, start, end) of every word of three letters or more that overlaps no span."""
    last = len(spans)
    ends = list(accumulate((e for _, _, e in spans), max))
    at = 0
    for m in WORD.finditer(text):
        a, b = m.span()
        while at < last and ends[at] <= a:
            at += 1
        if at < last and spans[at][0] < b:
            continue
        raw = m[0]
        term = term_of(raw)
        if len(term) >= 3:
            a += len(raw) - len(raw.lstrip(EDGE))
            yield term, a, a + len(raw.strip(EDGE))


FOUND = "th bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base string, ents array<bigint>, words array<struct<term:string,at:array<struct<s:int,e:int>>>>"


def scan(docs: DataFrame) -> DataFrame:
    """Per row: counts of the direct kinds, their spans, the entities, and the other words of rows that have any. Stored."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    place = pa.struct([("s", pa.int32()), ("e", pa.int32())])
    word_type = pa.list_(pa.struct([("term", pa.string()), ("at", pa.list_(place))]))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            n: list[list[int]] = []
            base, ents, words = [], [], []
            for t in b.column(2):
                text = t.as_py()
                spans = direct(text)
                n.append([sum(x[1] == k for x in spans) for k in range(4)] if spans else [0, 0, 0, 0])
                base.append(named(spans))
                ents.append(sorted({entity(text[s:e], k) for s, k, e in spans}))
                places: dict[str, list[dict[str, int]]] = {}
                for term, s, e in words_beside(text, spans) if spans else ():
                    places.setdefault(term, []).append({"s": s, "e": e})
                words.append([{"term": k, "at": v} for k, v in places.items()])
            cols = [pa.array(c, pa.int64()) for c in (zip(*n, strict=True) if n else ((),) * 4)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *cols, pa.array(base, pa.string()), pa.array(ents, pa.list_(pa.int64())), pa.array(words, word_type)], names=["doc_id", "th", "n_email", "n_ip", "n_card", "n_phone", "base", "ents", "words"])

    text = text_of(docs)
    rows = docs.select("doc_id", F.xxhash64(text).alias("th"), text.alias("text"))
    return staged(rows.mapInArrow(run, f"doc_id {kind}, {FOUND}"), "pii")


def document_frequencies(docs: DataFrame, terms: set[str] | None) -> DataFrame:
    """(term, df) over all documents; with ``terms``, of those alone."""
    wanted = docs.sparkSession.sparkContext.broadcast(terms) if terms is not None else None

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[str] = Counter()
        keep = wanted.value if wanted is not None else None

        def out() -> pa.RecordBatch:
            b = pa.RecordBatch.from_arrays([pa.array(seen.keys(), pa.string()), pa.array(seen.values(), pa.int64())], names=["term", "n"])
            seen.clear()
            return b

        for b in slices(batches):
            for t in b.column(0):
                had = {term_of(w) for w in {x.decode() for x in t.as_py().encode().split()}}
                seen.update(had & keep if keep is not None else had)
                if len(seen) > FLUSH:
                    yield out()
        yield out()

    return docs.select(text_of(docs).alias("text")).mapInArrow(run, "term string, n bigint").groupBy("term").agg(F.sum("n").alias("df"))


def holdings(found: DataFrame, support: int = SUPPORT) -> tuple[DataFrame, DataFrame]:
    """(ent, df_e) of entities in ``support`` documents or more, and (doc_id, th, held, copies, term, at) of the words beside them. Stored.

    ``df_e`` counts rows. Ids alone are compared to find the entities; ``at`` holds all places of the term.
    """
    owners = found.where(F.size("ents") > 0).select("doc_id", "th", F.explode("ents").alias("ent")).groupBy("doc_id", "th", "ent").agg(F.count("*").alias("copies"))
    owners = staged(owners, "owners")
    shared = staged(owners.groupBy("ent").agg(F.sum("copies").alias("df_e"), F.count("*").alias("_n")).where(F.col("_n") >= support).drop("_n"), "shared")
    mine = owners.join(small(shared), "ent").groupBy("doc_id", "th").agg(F.collect_list("ent").alias("held"), F.max("copies").alias("copies"))
    mine = small(staged(mine, "held").withColumnsRenamed({"doc_id": "_d", "th": "_t"}))
    rows = found.where(F.size("ents") > 0).select("doc_id", "th", "words")
    rows = rows.join(mine, rows["doc_id"].eqNullSafe(mine["_d"]) & (rows["th"] == mine["_t"]))
    rows = rows.where("copies = 1").union(rows.where("copies > 1").dropDuplicates(["doc_id", "th"]))
    return shared, staged(rows.select("doc_id", "th", "held", "copies", F.explode("words").alias("x")).select("doc_id", "th", "held", "copies", "x.term", "x.at"), "beside")


def revealing(docs: DataFrame, shared: DataFrame, beside: DataFrame, remove: float = REMOVE, generalise: float = GENERALISE, support: int = SUPPORT) -> DataFrame:
    """(ent, term, kind) of pairs whose disclosure reaches a threshold. Stored.

    Disclosure falls as ``df`` grows, so ``df`` counted in some rows alone bounds it from above: each round counts
    only terms of pairs still within reach, in as few tasks as its part of the rows needs. What stays is counted in every row.
    """
    total = float(docs.count())

    def disclosure(df: Column) -> Column:
        return F.coalesce(F.try_divide(F.log(F.try_divide(F.lit(total) * F.col("both"), df * F.col("df_e"))), F.log(F.lit(total) / F.col("df_e"))), F.lit(0.0))

    met = beside.select(F.explode("held").alias("ent"), "copies", "term").groupBy("ent", "term").agg(F.sum("copies").alias("both"), F.count("*").alias("_n"))
    least = beside.groupBy("term").agg(F.sum("copies").alias("least"))
    pairs = met.where(F.col("_n") >= support).drop("_n").join(shared, "ent").join(least, "term").withColumn("df", F.lit(0).cast("long"))
    tasks, parts, done = docs.rdd.getNumPartitions(), sum(ROUNDS), 0
    part = F.pmod(F.xxhash64("doc_id", text_of(docs)), F.lit(parts))
    for share in ROUNDS if tasks > parts else (parts,):
        # The margin is for rounding.
        pairs = staged(pairs.where(disclosure(F.greatest("least", "df")) >= min(remove, generalise) - 1e-9), "pairs")
        known = [r[0] for r in pairs.select("term").distinct().limit(BROADCAST_TERMS + 1).collect()]
        if not known:
            break
        rows = docs if share == parts else docs.where((part >= done) & (part < done + share)).coalesce(-(-tasks * share // parts))
        freq = document_frequencies(rows, set(known) if len(known) <= BROADCAST_TERMS else None)
        pairs = pairs.join(freq.withColumnRenamed("df", "more"), "term", "left").withColumn("df", F.col("df") + F.coalesce("more", F.lit(0))).drop("more")
        done += share
    d = disclosure(F.col("df"))
    kind = F.when(d >= remove, "term").when(d >= generalise, "hint")
    return staged(pairs.select("ent", "term", kind.alias("kind")).where(F.col("kind").isNotNull()), "revealing")


def find(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, th, counts, ``base`` (direct spans) and ``spans`` (direct, hint and term spans), as texts."""
    found = scan(docs)
    shared, beside = holdings(found)
    pairs = revealing(docs, shared, beside)
    near = beside.select(F.col("doc_id").alias("_d"), F.col("th").alias("_t"), "term", "at", F.explode("held").alias("ent"))
    order = F.array_position(F.array(*map(F.lit, KINDS)), F.col("kind")).cast("int")
    # Dealt by document once; both groupings keep to that.
    more = near.join(small(pairs, limit=BROADCAST_TERMS), ["ent", "term"]).repartition("_d", "_t").groupBy("_d", "_t", "term").agg(F.max(order).alias("k"), F.first("at").alias("at"))
    more = more.select("_d", "_t", "k", F.explode("at").alias("x")).select("_d", "_t", "x.s", "k", "x.e").groupBy("_d", "_t").agg(F.collect_list(F.struct("s", "k", "e")).alias("more"))
    joined = found.drop("ents", "words").join(more, found["doc_id"].eqNullSafe(more["_d"]) & (found["th"] == more["_t"]), "left")
    parts = F.transform(F.filter(F.split("base", ","), lambda x: x != ""), lambda x: F.struct(F.split(x, ":")[1].cast("int").alias("s"), F.array_position(F.array(*map(F.lit, KINDS)), F.split(x, ":")[0]).cast("int").alias("k"), F.split(x, ":")[2].cast("int").alias("e")))
    every = F.array_sort(F.concat(parts, F.col("more")))
    text = F.array_join(F.transform(every, lambda x: F.concat_ws(":", F.element_at(F.array(*map(F.lit, KINDS)), x["k"]), x["s"], x["e"])), ",")
    return joined.select("doc_id", "th", "n_email", "n_ip", "n_card", "n_phone", "base", F.when(F.col("more").isNull(), F.col("base")).otherwise(text).alias("spans"))


def rewrite(text: str, spans: str) -> str:
    """Replace every region; overlapping spans become one, named after the first."""
    if not spans:
        return text
    out, at, region = [], 0, None

    def close(r: tuple[str, int, int]) -> str:
        kind, s, e = r
        if kind == "hint":
            word = text[s:e]
            return "<NUMBER>" if DIGIT.search(word) else "<NAME>" if word[:1].isupper() else "<WORD>"
        return "<REMOVED>" if kind == "term" else f"<{kind.upper()}>"

    for x in spans.split(","):
        kind, s, e = x.split(":")
        start, end = int(s), int(e)
        if region and start < region[2]:
            region = (region[0], region[1], max(region[2], end))
            continue
        if region:
            out += [text[at : region[1]], close(region)]
            at = region[2]
        region = (kind, start, end)
    return "".join([*out, text[at : region[1]], close(region), text[region[2] :]])


def sanitise(docs: DataFrame) -> DataFrame:
    """``docs`` with ``text`` rewritten; all other columns and their order are kept. Texts without spans stay as they are, nulls too."""
    marks = find(docs).where(F.col("spans") != "").select(F.col("doc_id").alias("_d"), F.col("th").alias("_t"), "spans").distinct()
    marks = staged(marks, "marks")
    keyed = tucked(docs, _id=docs["doc_id"], _h=F.xxhash64(text_of(docs)))
    joined = keyed.join(marks, keyed["_id"].eqNullSafe(marks["_d"]) & (keyed["_h"] == marks["_t"]), "left")
    names = docs.columns
    at = names.index("text")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            texts = [t if not s else rewrite(t or "", s) for t, s in zip(b.column(at).to_pylist(), b.column(len(names)).to_pylist(), strict=True)]
            cols = list(b.columns[: len(names)])
            cols[at] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays(cols, names=names)

    # Columns are told apart by position here, and the last one's name is none of theirs.
    return joined.select(f"{ROW}.*", F.col("spans").alias(fresh(names, "spans")[0])).mapInArrow(run, docs.schema)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return find(docs).select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base", 256).alias("base_sha256"), "spans")
