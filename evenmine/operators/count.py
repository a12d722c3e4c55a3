"""Support counting: expansion, replicated, partitioned and hybrid placement, bitmaps, prefix extension.

All schemes return equal counts. They differ in who holds candidates and what moves.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import small
from evenmine.operators import slots as sl


def expand(baskets: DataFrame, k: int, gates: dict[int, DataFrame] | None = None, keep: tuple[str, ...] = (), rows_of: dict[int, int] | None = None) -> DataFrame:
    """(keep..., c1..ck): every k-itemset of every basket, ids ascending.

    A row carries the rest of its basket behind its last item, so each further item is
    a narrow generator, no join on the basket id. ``gates[j]`` holds the j-itemsets
    (c1..cj) worth extending; what is not among them is dropped at once. ``rows_of``
    gives the gates' sizes where they are known.
    """
    rows = baskets.select(*keep, F.posexplode("items").alias("_p", "c1"), F.col("items").alias("_all"))
    rows = rows.select(*keep, "c1", F.slice("_all", F.col("_p") + 2, F.size("_all")).alias("_rest"))
    for j in range(2, k + 1):
        had = [f"c{i}" for i in range(1, j)]
        rows = rows.select(*keep, *had, F.posexplode("_rest").alias("_p", f"c{j}"), F.col("_rest").alias("_all"))
        rows = rows.select(*keep, *had, f"c{j}", F.slice("_all", F.col("_p") + 2, F.size("_all")).alias("_rest"))
        if gates and j in gates:
            rows = rows.join(small(gates[j], (rows_of or {}).get(j)), [*had, f"c{j}"], "left_semi")
    return rows.drop("_rest")


def columns(itemsets: DataFrame, k: int, *others: str) -> DataFrame:
    """(c1..ck, others) from (itemset, others)."""
    return itemsets.select(*[F.col("itemset")[i].alias(f"c{i + 1}") for i in range(k)], *others)


def packed(counted: DataFrame, k: int, *others: str) -> DataFrame:
    return counted.select(F.array(*[f"c{i}" for i in range(1, k + 1)]).alias("itemset"), *others)


def by_expansion(baskets: DataFrame, k: int, cands: DataFrame | None = None, gates: dict[int, DataFrame] | None = None, rows_of: dict[int, int] | None = None) -> DataFrame:
    """(itemset, support): partial counts before the only exchange. With ``cands``, theirs alone, zeros dropped."""
    keys = [f"c{i}" for i in range(1, k + 1)]
    rows = expand(baskets, k, gates, rows_of=rows_of)
    if cands is not None:
        rows = rows.join(small(columns(cands, k), (rows_of or {}).get(k)), keys, "left_semi")
    return packed(rows.groupBy(*keys).agg(F.count("*").alias("support")), k, "support")


def by_extension(baskets: DataFrame, k: int, large: dict[int, DataFrame], cands: DataFrame | None = None, rows_of: dict[int, int] | None = None) -> DataFrame:
    """As ``by_expansion``, but only large sets of every smaller size are extended."""
    return by_expansion(baskets, k, cands, {j: columns(t, j) for j, t in large.items() if 2 <= j < k}, rows_of)


#: Items up to which a basket fits one word, and candidates up to which masks are tested.
MASK_ITEMS, MASK_CANDIDATES = 62, 5_000


def by_mask(baskets: DataFrame, k: int, cands: DataFrame, item_ids: list[int]) -> DataFrame:
    """For few items: a basket is one word. Equal baskets are summed first, then every candidate is tested by two operations.

    Costs distinct baskets times candidates in generated code and ships one row a
    candidate and task; ``item_ids`` are all the items that the baskets hold. More than
    ``MASK_CANDIDATES`` candidates are refused: ``by_extension`` is the way for them.
    """
    if len(item_ids) > MASK_ITEMS or cands.limit(MASK_CANDIDATES + 1).count() > MASK_CANDIDATES:
        raise ValueError("too many items or candidates for masks; count by extension")
    place = F.array(*map(F.lit, item_ids))
    mask = lambda c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), (F.array_position(place, x) - 1).cast("int"))))
    words = baskets.select(mask(F.col("items")).alias("word")).groupBy("word").agg(F.count("*").alias("n"))
    tests = F.broadcast(cands.select("itemset", mask(F.col("itemset")).alias("test")))
    # Few words would be gathered in one task, and the tests are the work.
    words = words.repartition(baskets.sparkSession.sparkContext.defaultParallelism)
    met = words.join(tests, F.col("word").bitwiseAND(F.col("test")) == F.col("test"))
    return met.groupBy("itemset").agg(F.sum("n").alias("support"))


def replicated(baskets: DataFrame, k: int, cands: DataFrame) -> DataFrame:
    """Every lane counts all candidates over its own baskets; local counts are summed. ``baskets`` has ``lane``."""
    keys = [f"c{i}" for i in range(1, k + 1)]
    local = expand(baskets, k, keep=("lane",)).join(small(columns(cands, k)), keys).groupBy("lane", *keys).agg(F.count("*").alias("n"))
    return packed(local.groupBy(*keys).agg(F.sum("n").alias("support")), k, "support")


def routed(baskets: DataFrame, k: int, slot_map: list[tuple[int, int, int]], slots: int = sl.SLOTS) -> DataFrame:
    """(lane, dest, slot, c1..ck): each generated itemset with its source and the lane that owns it."""
    rows = expand(baskets, k, keep=("lane",))
    rows = rows.withColumn("slot", sl.slot_of(F.array(*[f"c{i}" for i in range(1, k + 1)]), slots))
    return rows.withColumn("dest", sl.owner(F.col("slot"), slot_map))


def partitioned(baskets: DataFrame, k: int, cands: DataFrame, slot_map: list[tuple[int, int, int]], ship: str = "combined", slots: int = sl.SLOTS) -> DataFrame:
    """Itemsets go to the owner of their slot, which probes its candidates and counts.

    ``raw`` ships every generated itemset, as when traffic is to be measured; ``combined``
    sums equal itemsets of a task first.
    """
    keys = [f"c{i}" for i in range(1, k + 1)]
    lanes = 1 + max(lane for _, _, lane in slot_map)
    rows = routed(baskets, k, slot_map, slots)
    own = columns(cands, k).withColumn("dest", sl.owner(sl.slot_of(F.array(*keys), slots), slot_map))
    if ship == "raw":
        rows = rows.repartition(lanes, "dest")
        hit = rows.join(own.hint("shuffle_hash"), ["dest", *keys])
        return packed(hit.groupBy(*keys).agg(F.count("*").alias("support")), k, "support")
    sent = rows.groupBy("dest", *keys).agg(F.count("*").alias("n"))
    hit = sent.join(own, ["dest", *keys])
    return packed(hit.groupBy(*keys).agg(F.sum("n").alias("support")), k, "support")


def hybrid(baskets: DataFrame, k: int, cands: DataFrame, lanes: int, groups: int, slots: int = sl.SLOTS) -> DataFrame:
    """Candidates are partitioned over ``groups`` and replicated within a group: an itemset goes to one member of the owning group.

    One group is full replication, as many groups as lanes full partitioning.
    """
    keys = [f"c{i}" for i in range(1, k + 1)]
    members = max(1, lanes // groups)
    group = F.pmod(sl.slot_of(F.array(*keys), slots), F.lit(groups))
    rows = expand(baskets, k, keep=("lane",)).withColumn("group", group).withColumn("member", F.pmod(F.col("lane"), F.lit(members)))
    sent = rows.groupBy("group", "member", *keys).agg(F.count("*").alias("n"))
    own = columns(cands, k).withColumn("group", group)
    return packed(sent.join(own, ["group", *keys]).groupBy(*keys).agg(F.sum("n").alias("support")), k, "support")


def by_bitmap(baskets: DataFrame, k: int, cands: DataFrame) -> DataFrame:
    """Vertical counting for dense data: per block of baskets an item's bitmap; candidates are intersections, counted by bits.

    Baskets are numbered within blocks of 32,768 by a hash, collisions kept apart by a
    rank, so no global numbering is needed.
    """
    from pyspark.sql import Window

    from evenmine.functions.udfs import and_count

    blocks = F.pmod(F.xxhash64("tid"), F.lit(64)).cast("int")
    placed = baskets.withColumn("_b", blocks).withColumn("_n", F.row_number().over(Window.partitionBy("_b").orderBy("tid")) - 1)
    placed = placed.withColumn("block", F.col("_b") + 64 * F.floor(F.col("_n") / 32768).cast("int")).withColumn("bit", F.pmod(F.col("_n"), F.lit(32768)).cast("long"))
    maps = placed.select("block", "bit", F.explode("items").alias("item")).groupBy("block", "item").agg(F.bitmap_construct_agg("bit").alias("bits"))
    parts = columns(cands, k)
    for i in range(1, k + 1):
        one = maps.select(F.col("item").alias(f"c{i}"), F.col("bits").alias(f"b{i}"), *(["block"] if i == 1 else [F.col("block").alias("_k")]))
        parts = parts.join(one, f"c{i}") if i == 1 else parts.join(one, (parts[f"c{i}"] == one[f"c{i}"]) & (parts["block"] == one["_k"])).drop(one[f"c{i}"]).drop("_k")
    keys = [f"c{i}" for i in range(1, k + 1)]
    counted = parts.select(*keys, and_count(F.array(*[f"b{i}" for i in range(1, k + 1)])).alias("n"))
    return packed(counted.groupBy(*keys).agg(F.sum("n").alias("support")).where(F.col("support") > 0), k, "support")
