"""Packing by lexical retrieval: fill each window with the seed's nearest unused documents.

Every document is tokenised once. Each token id has a weight that falls with the number of
documents holding it, over the whole corpus; a document is placed by a few weighted minima
of its ids (the id that wins a race whose speed is its weight). Documents in the order of
those places are cut into shards, so copies and documents on one subject meet in a shard
however many shards there are, and a hot place is cut like any other stretch.

A shard is a bounded number of bytes, filled by one task after another shard. It gets a
BM25 inverted index of token ids and its windows are filled greedily. The document that a
full window cuts is the next window's seed; its unused neighbours, best first, follow it.
All ids of the seed are scored: postings of rare ids by lists, those of ids that many
documents hold as a dense matrix, in whole numbers, so that sums do not depend on their
order. Documents are cut where a window ends, so no window but a shard's last is short;
that remainder is laid out in windows whose lengths are powers of two, without padding.

Bound: neighbours are sought in the seed's own shard; the order of places decides which
documents those are.

Defined cases
* null or empty text: the closing id alone; repeated rows and ids: packed row by row;
* ties of score: the document that stands earlier in the shard's order of places;
* an empty table packs to nothing; other columns are ignored.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import slices, staged, text_of
from .tokens import encoder

WINDOW = 1024
#: Bytes of token ids a shard holds on average; a task holds one shard at a time. Bytes that a task is dealt, and most tasks.
SHARD_BYTES, TASK_BYTES, TASKS = 3 << 20, 6 << 20, 50_000
#: BM25's constants.
K1, B = 1.2, 0.75
#: An id held by more than this share of a shard's documents is kept in the dense matrix.
DENSE = 1 / 8
#: Documents already packed are left out of an index when the others are less than this share of it.
NARROW = 3 / 4
#: Impacts are whole multiples of this, so sums are exact.
UNIT = 2.0**-20
#: Minima by which a document is placed.
PLACES = 4
#: Fixed: the id that closes every document.
END = 0


def distinct(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The different ids in order, and how often each stands there. A stable sort of two-byte ids compares nothing."""
    s = np.sort(ids, kind="stable")
    at = np.concatenate([[0], np.flatnonzero(s[1:] != s[:-1]) + 1, [len(s)]])
    return s[at[:-1]], np.diff(at)


class Index:
    """BM25 inverted index of one shard: impacts precomputed, postings by id, the commonest ids as columns of a matrix."""

    def __init__(self, docs: list[np.ndarray]):
        self.n = len(docs)
        terms, freqs, owners = [], [], []
        for i, ids in enumerate(docs):
            t, f = distinct(ids)
            terms.append(t)
            freqs.append(f)
            owners.append(np.full(len(t), i, np.int32))
        t, f, o = (np.concatenate(x) for x in (terms, freqs, owners))
        length = np.array([len(d) for d in docs], np.float64)
        norm = K1 * (1 - B + B * length / length.mean())
        by = np.argsort(t, kind="stable")
        t, f, o = t[by], f[by], o[by]
        first = np.concatenate([[0], np.flatnonzero(t[1:] != t[:-1]) + 1])
        df = np.diff(first, append=len(t))
        idf = np.log1p((self.n - df + 0.5) / (df + 0.5))
        self.impact = np.rint(np.repeat(idf, df) * f * (K1 + 1) / (f + norm[o]) / UNIT)
        self.start, self.size, self.docs = first, df, o
        common = np.flatnonzero(df > DENSE * self.n) if self.n > 64 else np.zeros(0, np.int64)
        self.column = np.full(len(df), -1)
        self.column[common] = np.arange(len(common))
        self.matrix = np.zeros((self.n, len(common)))
        for j, c in enumerate(common):
            at = slice(first[c], first[c] + df[c])
            self.matrix[o[at], j] = self.impact[at]
        #: The documents that rows of the matrix stand for.
        self.rows = np.arange(self.n)
        term = np.empty(len(t), np.int64)
        term[by] = np.repeat(np.arange(len(df)), df)
        self.terms = np.split(term, np.cumsum([len(x) for x in terms[:-1]]))

    def narrow(self, free: np.ndarray) -> None:
        """Leave out the documents that are not ``free``: nothing asks for their scores any more."""
        stays = free[self.rows]
        self.rows, self.matrix = self.rows[stays], self.matrix[stays]
        stays = free[self.docs]
        before = np.concatenate([[0], np.cumsum(stays)])
        self.size = before[self.start + self.size] - before[self.start]
        self.start = before[self.start]
        self.docs, self.impact = self.docs[stays], self.impact[stays]

    def scores(self, seed: int) -> np.ndarray:
        """BM25 of every document that is not left out for all ids of ``seed``, in units of ``UNIT``."""
        at = self.terms[seed]
        column = self.column[at]
        rare, common = at[column < 0], column[column >= 0]
        score = np.zeros(self.n)
        if len(rare):
            size = self.size[rare]
            post = np.repeat(self.start[rare] - (np.cumsum(size) - size), size) + np.arange(size.sum())
            score += np.bincount(self.docs[post], self.impact[post], self.n)
        if len(common):
            asked = np.zeros(self.matrix.shape[1])
            asked[common] = 1.0
            score[self.rows] += self.matrix @ asked
        return score

    def neighbours(self, seed: int, free: np.ndarray, k: int) -> list[int]:
        """Up to ``k`` unused documents by falling score; ties by position."""
        score = np.where(free, self.scores(seed), -1.0)
        k = min(k, int(free.sum()))
        if not k:
            return []
        least = max(0.0, np.partition(score, self.n - k)[self.n - k])
        best = np.flatnonzero(score >= least)
        return best[np.lexsort((best, -score[best]))][:k].tolist()


def fill(docs: list[np.ndarray], window: int = WINDOW, ranked: int = 16) -> list[tuple[int, int, int, int, int]]:
    """(document, start, length, sequence, offset) of every piece of one shard, in order of the windows."""
    if not docs:
        return []
    index = Index(docs)
    free = np.ones(len(docs), bool)
    total = sum(map(len, docs))
    whole, rest = divmod(total, window)
    sizes = [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]
    pieces: list[tuple[int, int, int, int, int]] = []
    sequence, used, room = 0, 0, window if whole else sizes[0]
    queue: list[int] = []
    first = 0
    seed = -1
    for done in range(len(docs)):
        if len(docs) - done < NARROW * len(index.rows):
            index.narrow(free)
        queue = [d for d in queue if free[d]]
        if not queue and seed >= 0:
            queue = index.neighbours(seed, free, ranked)
        if queue:
            now = queue.pop(0)
        else:
            while not free[first]:
                first += 1
            now = first
        free[now] = False
        at, size = 0, len(docs[now])
        if seed < 0:
            seed = now
        while at < size:
            n = min(size - at, room - used)
            pieces.append((now, at, n, sequence, used))
            at, used = at + n, used + n
            if used == room:
                sequence, used = sequence + 1, 0
                room = window if sequence < whole else sizes[sequence - whole] if sequence - whole < len(sizes) else window
                # What was cut leads the next window; a document that ended with the window still names its neighbours.
                if seed != now:
                    seed, queue = now, []
    return pieces


def tokenise(docs: DataFrame, tokenizer: str) -> DataFrame:
    """(doc_id, th, salt, ids, held), stored: ids with the closing one, two bytes each where the vocabulary allows, else four.

    Where a task ends, a row of its own says in ``held``, null elsewhere, how many of its documents hold each id.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    code = id_type(tokenizer)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer)
        held = np.zeros(1 << 16, np.int64)
        for b in slices(batches):
            rows, owns = [], []
            for t in b.column(3):
                ids = np.append(encode(t.as_py()), END).astype(code)
                owns.append(distinct(ids)[0])
                rows.append(ids.tobytes())
            more = np.bincount(np.concatenate(owns), minlength=len(held))
            more[: len(held)] += held
            held = more
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(rows, pa.binary()), pa.nulls(len(rows), pa.binary())], names=names)
        if held.any():
            end = [pa.nulls(1, ids_kind), pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.array([held.tobytes()], pa.binary())]
            yield pa.RecordBatch.from_arrays(end, names=names)

    names, ids_kind = ["doc_id", "th", "salt", "ids", "held"], to_arrow_type(docs.schema["doc_id"].dataType)
    text = text_of(docs)
    # The salt tells equal rows apart. It is stored, so a task that runs again deals them alike.
    rows = docs.select("doc_id", F.xxhash64(text).alias("th"), F.xxhash64(F.monotonically_increasing_id()).alias("salt"), text.alias("text"))
    return staged(rows.mapInArrow(run, f"doc_id {kind}, th bigint, salt bigint, ids binary, held binary"), "tokens")


def id_type(tokenizer: str) -> str:
    """Little-endian unsigned ids of the least width that holds the vocabulary."""
    with open(tokenizer, encoding="utf-8") as f:
        spec = json.load(f)
    most = max([*spec["model"]["vocab"].values(), *(t["id"] for t in spec.get("added_tokens", []))])
    return "<u2" if most < 1 << 16 else "<u4"


def rarity(tokens: DataFrame) -> tuple[np.ndarray, int]:
    """A weight by token id, and the number of documents. The weight is BM25's over all documents, 0 for ids that at most one holds."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for b in batches:
            for x in b.column(0):
                part = np.frombuffer(x.as_buffer(), np.int64)
                if len(part) > len(total):
                    total = np.concatenate([total, np.zeros(len(part) - len(total), np.int64)])
                total[: len(part)] += part
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], names=["id", "n"])

    # Rows by token id: bounded by the vocabulary, on the driver as in every task.
    summed = tokens.select("held").where("held IS NOT NULL").mapInArrow(run, "id bigint, n bigint").groupBy("id").agg(F.sum("n").alias("n")).toArrow()
    ids, count = summed["id"].to_numpy(), summed["n"].to_numpy()
    total = int(count.max(initial=0))  # the closing id stands in every document
    weight = np.zeros(int(ids.max(initial=0)) + 1)
    on = count > 1
    weight[ids[on]] = np.log1p((total - count[on] + 0.5) / (count[on] + 0.5))
    return weight, total


def races(weight: np.ndarray, places: int = PLACES) -> np.ndarray:
    """(places, ids): when each id arrives in each race. The first of a document's ids to arrive is drawn in proportion to its squared weight."""
    u = np.random.default_rng(42).random((places, len(weight)))
    with np.errstate(divide="ignore"):
        return -np.log1p(-u) / np.square(weight)


def ranked(arrival: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places, ids): the rank of each id in each race; and the id of each rank, 0 for those that never arrive."""
    order = np.argsort(arrival, axis=1, kind="stable").astype(np.int32)
    rank = np.empty_like(order)
    for r, o in zip(rank, order, strict=True):
        r[o] = np.arange(len(o))
    return rank, np.where(np.isfinite(np.take_along_axis(arrival, order, axis=1)), order, 0)


def place(docs: list[np.ndarray], rank: np.ndarray, winner: np.ndarray) -> np.ndarray:
    """By document, the winners of the races among its ids, one after another, as one number; documents that share the first ones are neighbours."""
    if not docs:
        return np.zeros(0, np.int64)
    ids = np.concatenate(docs)
    begin = np.cumsum([0, *map(len, docs[:-1])])
    bits = max(16, rank.shape[1].bit_length())
    out = np.zeros(len(docs), np.int64)
    # A signed 64-bit number takes as many places as fit.
    room = min(63, bits * len(rank))
    for own, name in zip(rank, winner, strict=True):
        room -= bits
        best = name[np.minimum.reduceat(own[ids], begin)].astype(np.int64)
        out |= best << room if room >= 0 else best >> min(63, -room)
    return out


def dealt(tokens: DataFrame, arrival: np.ndarray, total: int, tasks: int, code: str) -> DataFrame:
    """(part, place, th, doc_id, salt, ids): documents by place, cut into ``tasks`` stretches of about equal bytes.

    The cuts are read off some 64 documents a stretch, as a range partitioning would. Where one
    place fills several stretches, its documents are spread over them by their salt.
    """
    shared = tokens.sparkSession.sparkContext.broadcast(ranked(arrival))
    rows = tokens.where("held IS NULL").select("doc_id", "th", "salt", "ids")
    every = max(1, total // (64 * tasks))

    def some(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            at = place([np.frombuffer(x.as_buffer(), code) for x in b.column(0)], *shared.value)
            yield pa.RecordBatch.from_arrays([pa.array(at), pa.array([len(x.as_buffer()) + 16 for x in b.column(0)], pa.int64())], names=["place", "size"])

    cuts = np.zeros(0, np.int64)
    if tasks > 1:
        seen = rows.where(F.pmod("salt", F.lit(every)) == 0).select("ids").mapInArrow(some, "place bigint, size bigint").toArrow().sort_by("place")
        size = np.cumsum(seen["size"].to_numpy())
        if len(size):
            cuts = seen["place"].to_numpy()[np.searchsorted(size, size[-1] * np.arange(1, tasks) / tasks)]
    known = tokens.sparkSession.sparkContext.broadcast(cuts)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            at = place([np.frombuffer(x.as_buffer(), code) for x in b.column(3)], *shared.value)
            low, high = (np.searchsorted(known.value, at, side=x) for x in ("left", "right"))
            salt = b.column(2).to_numpy().view(np.uint64)
            part = low + (salt % (high - low + 1).astype(np.uint64)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), pa.array(at), b.column(1), b.column(0), b.column(2), b.column(3)], names=["part", "place", "th", "doc_id", "salt", "ids"])

    kind = tokens.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"part int, place bigint, th bigint, doc_id {kind}, salt bigint, ids binary")


def pack(docs: DataFrame, tokenizer: str, window: int = WINDOW, shard_bytes: int = SHARD_BYTES, with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset and, if wanted, ids."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    ids_kind = to_arrow_type(docs.schema["doc_id"].dataType)
    code = id_type(tokenizer)
    tokens = tokenise(docs, tokenizer)
    weight, total = rarity(tokens)
    size = tokens.agg(F.sum(F.octet_length("ids") + 16)).first()[0] or 0
    tasks = min(TASKS, -(-size // min(TASK_BYTES, 2 * shard_bytes))) or 1
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"]

    def close(part: list[tuple], task: int, sequence: int) -> tuple[pa.RecordBatch, int]:
        texts = [np.frombuffer(ids, code) for _, ids in part]
        rows = fill(texts, window)
        d, s, n, q, o = (np.array(c, np.int64) for c in zip(*rows, strict=True))
        ids = [texts[i][a : a + k].astype("<u4") for i, a, k, _, _ in rows]
        sizes = np.array([len(t) for t in texts], np.int64)
        cols = [pa.array([part[i][0] for i in d.tolist()], ids_kind), pa.array(s), pa.array(n), pa.array([zlib.crc32(x) for x in ids], pa.int64()), pa.array(sizes[d])]
        cols += [pa.array(task * (1 << 32) + sequence + q), pa.array(o)]
        if with_ids:
            offsets = pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32))
            cols.append(pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(ids).astype(np.int32))))
        return pa.RecordBatch.from_arrays(cols, names=names[: len(cols)]), sequence + int(q[-1]) + 1

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, sequence, held = TaskContext.get().partitionId(), 0, 0
        part: list[tuple] = []
        for b in batches:
            for name, ids in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                part.append((name, ids))
                held += len(ids) + 16
                if held >= shard_bytes:
                    out, sequence = close(part, task, sequence)
                    part, held = [], 0
                    yield out
        if part:
            yield close(part, task, sequence)[0]

    schema = f"doc_id {kind}, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"
    ordered = dealt(tokens, races(weight), total, tasks, code).repartitionById(tasks, F.col("part"))
    ordered = ordered.sortWithinPartitions("part", "place", "th", "doc_id", "salt").select("doc_id", "ids")
    return ordered.mapInArrow(run, schema + (", ids array<int>" if with_ids else ""))


def tokenizer_path() -> str:
    """Where the public vocabulary file of the registered query lies."""
    from evenmine._tokenizer_assets import path

    return path("byte_bpe_50k.json")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return pack(docs, tokenizer_path(), with_ids=False)
