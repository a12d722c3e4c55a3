"""SimHash near-dedup with bit-sliced comparison.

Fingerprints are computed per document in Arrow batches. Equal ones collapse in a
map-side combine before anything is compared. Distinct ones meet in blocks; in each
block the bit planes are stored vertically (plane p holds bit p of 64 fingerprints a
word), a carry-save counter adds up many distances at once, and a block is abandoned
as soon as every distance is over the radius. A block larger than ``TILE`` is cut into
tiles and each pair of tiles is a task of its own, so one hot block is shared out.
A task returns a spanning set of its links, never all pairs.

Blocks
* ``by_bits``: the pigeonhole principle; complete for the radius. With more
  fingerprints the bits are cut finer and more cuts combined, so keys lengthen.
* ``by_minima``: least shingle hashes under a few seeds; for radii too wide for
  the pigeonhole (two texts of similarity s share each minimum with probability s).

``near_groups`` takes such links as candidates only: within each candidate component
the sets of shingles are compared and pairs of similarity 0.8 or more are linked.

Defined cases
* null text: as empty; no words: fingerprint zero, linked like any other;
* fewer words than a shingle: the whole sequence is the one shingle;
* null or repeated ``doc_id``: rows are kept; nulls never become a component id
  unless the whole component is null; empty table: empty result.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from evenmine.functions.durable import small

from .common import ROW, slices, staged, text_of, tucked
from .components import components

TILE = 4096
#: Shingle sets that one task compares at once, and the similarity (a fraction) that links two.
SET_TILE, SIMILAR = 2048, (4, 5)
#: Rows of small blocks that are compared side by side.
ABREAST = 4096
SEED = 42
#: Odd multipliers that spread one shingle hash over further words and seeds (fixed values).
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB)


def shingle_hashes(text: bytes, width: int) -> np.ndarray:
    """XXH64 (seed 42) of every run of ``width`` lower-cased words."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= width:
        return np.array([xxh64_intdigest(b" ".join(words), SEED)], np.uint64)
    runs = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
    return np.fromiter(map(xxh64_intdigest, runs, repeat(SEED)), np.uint64, len(words) - width + 1)


def majority(hashes: np.ndarray) -> int:
    """Bit p is 1 if it is set in over half of the hashes."""
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 65536):
        part = hashes[at : at + 65536]
        bits = np.unpackbits(part.astype("<u8").view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little")
        counts += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<u8")[0])


def _mixed(h: np.ndarray, k: int) -> np.ndarray:
    x = (h ^ np.uint64(MIX[k % 8] >> 1)) * np.uint64(MIX[(k + 3) % 8] | 1)
    x ^= x >> np.uint64(29)
    x *= np.uint64(MIX[(k + 5) % 8] | 1)
    return x ^ (x >> np.uint64(32))


def fingerprints(docs: DataFrame, width: int = 5, words: int = 1, minima: int = 0, sets: bool = False) -> DataFrame:
    """(doc_id, th, f0..f{words-1} as signed 64-bit, mins): ``words`` times 64 fingerprint bits and ``minima`` block keys.

    With ``sets`` a repeated shingle counts once, else as often as it stands.
    """
    ids = docs.schema["doc_id"].dataType.simpleString() if "doc_id" in docs.columns else "bigint"
    names = [f"f{i}" for i in range(words)]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows: list[list[int]] = []
            mins: list[list[int]] = []
            for text in batch.column(2).cast(pa.binary()):
                h = shingle_hashes(text.as_py() or b"", width)
                if sets:
                    h = np.unique(h)
                parts = [majority(h)] + [majority(_mixed(h, k)) for k in range(1, words)]
                rows.append(parts)
                if minima:
                    low = [int(_mixed(h, 40 + k).min()) for k in range(minima)] if len(h) else [0] * minima
                    mins.append(np.array(low, np.uint64).view(np.int64).tolist())
            cols = np.array(rows, np.uint64).reshape(len(rows), words).view(np.int64)
            arrays = [batch.column(0), batch.column(1)] + [pa.array(cols[:, i].copy()) for i in range(words)]
            arrays.append(pa.array(mins if minima else [[]] * len(rows), pa.list_(pa.int64())))
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "th", *names, "mins"])

    schema = f"doc_id {ids}, th bigint, {', '.join(f'{n} bigint' for n in names)}, mins array<bigint>"
    text = text_of(docs)
    return docs.select("doc_id", F.xxhash64(text).alias("th"), text.alias("text")).mapInArrow(run, schema)


def by_bits(n: int, radius: int, bits: int = 64) -> list[int]:
    """Masks such that two fingerprints within ``radius`` agree under at least one; longer keys for more fingerprints."""
    extra = 1 if n < 1 << 22 else 2 if n < 1 << 33 else 3
    cuts = np.linspace(0, bits, radius + extra + 1).astype(int)
    parts = [((1 << int(b)) - 1) ^ ((1 << int(a)) - 1) for a, b in zip(cuts, cuts[1:], strict=False)]
    return [sum(c) for c in combinations(parts, extra)]


def _planes(prints: np.ndarray) -> np.ndarray:
    """(planes, ceil(m / 64)) words: bit j of plane p is bit p of fingerprint j. ``prints``: (m, words)."""
    m, words = prints.shape
    bits = np.unpackbits(np.ascontiguousarray(prints.astype("<u8")).view(np.uint8).reshape(m, words * 8), axis=1, bitorder="little").T
    pad = -m % 64
    if pad:
        bits = np.concatenate([bits, np.zeros((bits.shape[0], pad), np.uint8)], axis=1)
    return np.ascontiguousarray(np.packbits(bits, axis=1, bitorder="little")).view("<u8")


def within(planes: np.ndarray, queries: np.ndarray, radius: int, live: np.ndarray) -> np.ndarray:
    """Bit masks (q, W): which stored fingerprints lie within ``radius`` of each query.

    A carry-save counter of as many bit planes as ``radius`` needs starts at the
    value that makes radius + 1 differences overflow it, so overflow is the verdict.
    """
    q, words = queries.shape
    depth = max(1, (radius + 1).bit_length())
    start = (1 << depth) - (radius + 1)
    width = planes.shape[1]
    counter = [np.full((q, width), np.uint64(0xFFFFFFFFFFFFFFFF if start >> k & 1 else 0)) for k in range(depth)]
    over = np.zeros((q, width), np.uint64)
    dead = ~live
    for p in range(planes.shape[0]):
        bit = (queries[:, p // 64] >> np.uint64(p % 64)) & np.uint64(1)
        carry = planes[p][None, :] ^ (np.uint64(0) - bit)[:, None]
        for k in range(depth):
            counter[k], carry = counter[k] ^ carry, counter[k] & carry
        over |= carry
        if p % 8 == 7 and not (~(over | dead[None, :])).any():
            break
    return ~over & live[None, :]


def spanning(prints: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """(member, first of its group) for groups of fingerprints linked within ``radius``: breadth first, planes as the index."""
    m = len(prints)
    planes = _planes(prints)
    live = np.packbits(np.arange(planes.shape[1] * 64) < m, bitorder="little").view("<u8").copy()
    found: list[tuple[int, int]] = []
    for seed in range(m):
        if not (int(live[seed // 64]) >> (seed % 64)) & 1:
            continue
        live[seed // 64] &= ~np.uint64(1 << (seed % 64))
        frontier = [seed]
        while frontier:
            now, frontier = frontier[:256], frontier[256:]
            hits = np.bitwise_or.reduce(within(planes, prints[now], radius, live), axis=0)
            if hits.any():
                new = np.flatnonzero(np.unpackbits(hits.view(np.uint8), bitorder="little")).tolist()
                live &= ~hits
                found += [(j, seed) for j in new]
                frontier += new
    return found


def spanning_small(prints: np.ndarray, sizes: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """As ``spanning``, for many blocks of at most 64 fingerprints side by side; rows of a block are neighbours in ``prints``.

    A block is one word per plane. All rows query their own block at once; rows whose
    whole block is over the radius are abandoned every sixteen planes.
    """
    n, words = prints.shape
    first = np.cumsum(sizes) - sizes
    block = np.repeat(np.arange(len(sizes)), sizes)
    place = (np.arange(n) - first[block]).astype(np.uint64)
    bits = np.unpackbits(np.ascontiguousarray(prints.astype("<u8")).view(np.uint8).reshape(n, words * 8), axis=1, bitorder="little")
    planes = np.bitwise_or.reduceat(bits.astype(np.uint64) << place[:, None], first, axis=0)
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    live = (full >> (np.uint64(64) - sizes[block].astype(np.uint64))) & ~(np.uint64(1) << place)
    depth = max(1, (radius + 1).bit_length())
    start = (1 << depth) - (radius + 1)
    rows, own = np.arange(n), block
    counter = [np.full(n, full if start >> k & 1 else 0, np.uint64) for k in range(depth)]
    over = np.zeros(n, np.uint64)
    for p in range(planes.shape[1]):
        carry = planes[own, p] ^ (np.uint64(0) - bits[rows, p].astype(np.uint64))
        for k in range(depth):
            counter[k], carry = counter[k] ^ carry, counter[k] & carry
        over |= carry
        if p % 16 == 15:
            on = (~over & live) != 0
            if not on.any():
                return []
            rows, own, over, live, counter = rows[on], own[on], over[on], live[on], [c[on] for c in counter]
    hits = ~over & live
    lead: dict[int, int] = {}

    def root(x: int) -> int:
        while (up := lead.get(x, x)) != x:
            lead[x] = lead.get(up, up)
            x = up
        return x

    for r, mask, base in zip(rows.tolist(), hits.tolist(), first[own].tolist(), strict=True):
        while mask:
            low = mask & -mask
            a, b = root(r), root(base + low.bit_length() - 1)
            if a != b:
                lead[max(a, b)] = min(a, b)
            mask ^= low
    return [(x, root(x)) for x in lead if root(x) != x]


def links(prints: DataFrame, keys: DataFrame, words: int, radius: int, tile: int = TILE) -> DataFrame:
    """Spanning links (a, b) between fingerprint ids of ``keys`` rows (block, id, f0..) that share a block."""
    names = [f"f{i}" for i in range(words)]
    hot = keys.groupBy("block").count().where(F.col("count") > tile).select("block", F.ceil(F.col("count") / (tile // 2)).cast("int").alias("_g"))
    mine = F.pmod(F.xxhash64(*names), F.col("_g")).cast("int")
    pairs = F.transform(F.sequence(F.lit(0), F.col("_g") - 1), lambda t: F.least(t, mine).cast("long") * (1 << 31) + F.greatest(t, mine))
    dealt = (
        keys.join(hot, "block", "left")
        .withColumn("_p", F.explode(F.when(F.col("_g").isNull(), F.array(F.lit(0).cast("long"))).otherwise(pairs)))
        .select("block", "_p", "id", *names)
        .repartition("block", "_p")
        .sortWithinPartitions("block", "_p", "id")
    )

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: list[np.ndarray] = []
        out: list[tuple[int, int]] = []
        few: list[np.ndarray] = []
        waiting = [0]

        def add(ids: np.ndarray, found: list[tuple[int, int]]) -> None:
            out.extend((int(ids[j]), int(ids[i])) for j, i in found)

        def settle() -> None:
            if few:
                part = np.concatenate(few)
                add(part[:, 2], spanning_small(np.ascontiguousarray(part[:, 3:]).view(np.uint64), np.array(list(map(len, few))), radius))
                few.clear()
                waiting[0] = 0

        def close(part: np.ndarray) -> None:
            """All rows of one block."""
            if 1 < len(part) <= 64:
                few.append(part)
                waiting[0] += len(part)
                if waiting[0] >= ABREAST:
                    settle()
            elif len(part) > 64:
                add(part[:, 2], spanning(np.ascontiguousarray(part[:, 3:]).view(np.uint64), radius))

        def flush() -> pa.RecordBatch:
            settle()
            a = np.array(out, np.int64).reshape(len(out), 2)
            out.clear()
            return pa.RecordBatch.from_arrays([pa.array(a[:, 0].copy()), pa.array(a[:, 1].copy())], names=["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            rows = np.stack([c.to_numpy(zero_copy_only=False).astype(np.int64) for c in batch.columns], axis=1)
            if rest:
                rows = np.concatenate([*rest, rows])
            cut = np.flatnonzero((rows[1:, 0] != rows[:-1, 0]) | (rows[1:, 1] != rows[:-1, 1])) + 1
            edges = [0, *cut.tolist()]
            for s, e in zip(edges, edges[1:], strict=False):
                close(rows[s:e])
            rest = [rows[edges[-1] :]]
            yield flush()
        for part in rest:
            close(part)
        yield flush()

    return dealt.mapInArrow(run, "a bigint, b bigint")


def bit_keys(prints: DataFrame, radius: int, n: int) -> DataFrame:
    """Block rows of single-word fingerprints under the masks of ``by_bits``."""
    masks = by_bits(n, radius)
    signed = [x - (1 << 64) if x >= 1 << 63 else x for x in masks]
    key = F.array(*[F.xxhash64(F.lit(i), F.col("f0").bitwiseAND(F.lit(v))) for i, v in enumerate(signed)])
    return prints.select(F.explode(key).alias("block"), "id", "f0")


def link_equal_or_near(docs: DataFrame, width: int, radius: int) -> DataFrame:
    """(doc_id, f0, component_id) by 64-bit fingerprints; the radius is met exactly."""
    marked = staged(fingerprints(docs, width).drop("mins"), "prints")
    distinct = staged(marked.groupBy("f0").agg(F.min("doc_id").alias("rep")).withColumn("id", F.col("f0")), "distinct")
    found = components(links(distinct, bit_keys(distinct, radius, distinct.count()), 1, radius))
    groups = distinct.join(found, distinct["f0"] == found["node"], "left").select("f0", F.coalesce("root", "f0").alias("root"), "rep")
    groups = staged(groups, "groups")
    least = staged(groups.groupBy("root").agg(F.min("rep").alias("component_id")), "least")
    named = staged(groups.join(least, "root").select("f0", "component_id"), "named")
    return marked.join(named, "f0").select("doc_id", "f0", "component_id")


def similar(sets: list[np.ndarray], similarity: tuple[int, int] = SIMILAR) -> list[tuple[int, int]]:
    """(member, first of its group) for groups of sorted sets linked by Jaccard similarity of ``similarity`` or more, exactly.

    Breadth first over an inverted index of the sets not yet reached, which is cut anew when half of them are gone.
    """
    m, (over, under) = len(sets), similarity
    size = np.array(list(map(len, sets)), np.int64)
    owner = np.repeat(np.arange(m), size)
    term = np.unique(np.concatenate(sets), return_inverse=True)[1] if size.any() else np.zeros(0, np.int64)
    edge = np.concatenate([[0], np.cumsum(size)])
    by = np.argsort(term, kind="stable")
    post, posted = owner[by], term[by]
    bounds = np.searchsorted(posted, np.arange(len(term) + 1))
    live, indexed = np.ones(m, bool), m
    found: list[tuple[int, int]] = []
    for seed in range(m):
        if not live[seed]:
            continue
        live[seed] = False
        frontier = [seed]
        while frontier and live.any():
            now = frontier.pop()
            if 2 * live.sum() < indexed:
                on = live[post]
                post, posted, indexed = post[on], posted[on], int(live.sum())
                bounds = np.searchsorted(posted, np.arange(len(term) + 1))
            own = term[edge[now] : edge[now + 1]]
            count = bounds[own + 1] - bounds[own]
            at = np.repeat(bounds[own] - (np.cumsum(count) - count), count) + np.arange(count.sum())
            both = np.bincount(post[at], minlength=m)
            union = size[now] + size - both
            new = np.flatnonzero(live & (under * both >= over * union)).tolist()
            live[new] = False
            found += [(j, seed) for j in new]
            frontier += new
    return found


def confirmed(sets: DataFrame, similarity: tuple[int, int] = SIMILAR, tile: int = SET_TILE) -> DataFrame:
    """Spanning links (a, b) of the rows (root, id, shingles) of one root whose sets are similar. A large root is shared out as pairs of tiles."""
    hot = sets.groupBy("root").count().where(F.col("count") > tile).select("root", F.ceil(F.col("count") / (tile // 2)).cast("int").alias("_g"))
    mine = F.pmod(F.xxhash64("id"), F.col("_g")).cast("int")
    pairs = F.transform(F.sequence(F.lit(0), F.col("_g") - 1), lambda t: F.least(t, mine).cast("long") * (1 << 31) + F.greatest(t, mine))
    dealt = (
        sets.join(hot, "root", "left")
        .withColumn("_p", F.explode(F.when(F.col("_g").isNull(), F.array(F.lit(0).cast("long"))).otherwise(pairs)))
        .select("root", "_p", "id", "shingles")
        .repartition("root", "_p")
        .sortWithinPartitions("root", "_p", "id")
    )

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group: list[np.ndarray] = []
        ids: list[int] = []
        block = None

        def close() -> pa.RecordBatch:
            links = similar(group, similarity) if len(ids) > 1 else []
            group.clear()
            out = pa.RecordBatch.from_arrays([pa.array([ids[j] for j, _ in links], pa.int64()), pa.array([ids[i] for _, i in links], pa.int64())], names=["a", "b"])
            ids.clear()
            return out

        for b in slices(batches):
            for key, i, s in zip(zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True), b.column(2).to_pylist(), b.column(3), strict=True):
                if key != block:
                    yield close()
                    block = key
                ids.append(i)
                group.append(s.values.to_numpy(zero_copy_only=False).copy())
        yield close()

    return dealt.mapInArrow(run, "a bigint, b bigint")


def shingle_sets(docs: DataFrame, members: DataFrame, width: int) -> DataFrame:
    """(root, id, shingles) of the documents that ``members`` (_d, _t, root, id) name, one row each; shingles sorted. Stored."""
    members = small(members)
    text = text_of(docs)
    keyed = docs.select("doc_id", F.xxhash64(text).alias("th"), text.alias("text"))
    rows = keyed.join(members, keyed["doc_id"].eqNullSafe(members["_d"]) & (keyed["th"] == members["_t"])).select("root", "id", "text")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, 200):
            sets = [np.unique(shingle_hashes(t.as_py(), width)).view(np.int64) for t in b.column(2).cast(pa.binary())]
            offsets = np.concatenate([[0], np.cumsum(list(map(len, sets)))]).astype(np.int32)
            flat = pa.array(np.concatenate(sets) if sets else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.ListArray.from_arrays(pa.array(offsets), flat)], names=["root", "id", "shingles"])

    return staged(rows.mapInArrow(run, "root bigint, id bigint, shingles array<bigint>").dropDuplicates(["id"]), "sets")


def near_groups(docs: DataFrame, width: int = 5, words: int = 8, radius: int = 126, minima: int = 6) -> DataFrame:
    """(doc_id, th, component_id, keep) of groups linked by similarity 0.8 or more of their ``width``-word shingle sets; ``th`` is a hash of the text.

    Wide fingerprints of the sets in blocks of equal minima propose candidates: with 512
    bits, two texts of similarity 0.8 lie some 77 bits apart, with a deviation of 8 (some
    96 for the least sets), and 126 loses next to none. The sets of each candidate
    component are then compared exactly. ``keep`` marks the least (doc_id, th) of a group.
    """
    names = [f"f{i}" for i in range(words)]
    marked = staged(fingerprints(docs, width, words, minima, sets=True), "prints")
    # Texts of equal fingerprints and minima may still differ, so each text is compared by itself.
    distinct = marked.groupBy("th").agg(F.min(F.struct("doc_id", "th")).alias("rep"), F.first(F.struct(*names)).alias("f"), F.first("mins").alias("mins"))
    distinct = staged(distinct.select("th", F.col("th").alias("id"), "rep", "f.*", "mins"), "distinct")
    keyed = distinct.select("id", *names, F.posexplode("mins").alias("_k", "_v")).select(F.xxhash64("_k", "_v").alias("block"), "id", *names)
    near = staged(components(links(distinct, keyed, words, radius)), "candidates")
    members = distinct.join(near, distinct["id"] == near["node"]).select(F.col("rep.doc_id").alias("_d"), F.col("th").alias("_t"), "root", "id")
    found = components(confirmed(shingle_sets(docs, staged(members, "members"), width)))
    groups = distinct.join(found, distinct["id"] == found["node"], "left").select("th", F.coalesce("root", "id").alias("root"), "rep")
    groups = staged(groups, "groups")
    least = staged(groups.groupBy("root").agg(F.min("rep").alias("lead")), "least")
    labelled = staged(groups.join(least, "root").select("th", "lead"), "groups")
    both = marked.select("doc_id", "th").join(labelled, "th")
    return both.select("doc_id", "th", F.col("lead.doc_id").alias("component_id"), (F.struct("doc_id", "th").eqNullSafe(F.col("lead"))).alias("keep"))


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row of each near-duplicate group, the one of least ``doc_id``."""
    staying = near_groups(docs, **options).where("keep").select(F.xxhash64("doc_id", "th").alias("_k"), F.xxhash64("th", "doc_id").alias("_k2")).distinct()
    th = F.xxhash64(text_of(docs))
    keyed = tucked(docs, _k=F.xxhash64(docs["doc_id"], th), _k2=F.xxhash64(th, docs["doc_id"]))
    return keyed.join(staged(staying, "staying"), ["_k", "_k2"], "left_semi").dropDuplicates(["_k", "_k2"]).select(f"{ROW}.*")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return link_equal_or_near(docs, 3, 3).select("doc_id", F.lpad(F.lower(F.hex("f0")), 16, "0").alias("fingerprint"), "component_id")
