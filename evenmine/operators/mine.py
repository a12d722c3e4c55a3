"""Level-wise mining: passes until no set is large."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from decimal import ROUND_CEILING, Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.functions.durable import keep
from evenmine.operators import baskets as bk
from evenmine.operators import candidates as cd
from evenmine.operators import count as ct
from evenmine.operators import items as it


def min_count(min_support: str | Decimal | float, baskets: int, strict: bool = False) -> int:
    """Least count that reaches the threshold; ``strict`` demands more than the threshold."""
    ms = Decimal(str(min_support))
    if not 0 < ms <= 1:
        raise ValueError("minimum support lies in (0, 1]")
    bound = ms * baskets
    least = int(bound.to_integral_value(ROUND_CEILING))
    return max(1, least + 1 if strict and bound == least else least)


@dataclass
class Mined:
    """Large sets per size, with the dictionary, the cut baskets and the pass table."""

    names: DataFrame
    total: int
    bound: int
    baskets: DataFrame
    large: dict[int, DataFrame] = field(default_factory=dict)
    passes: list[tuple[int, int, int]] = field(default_factory=list)

    def of(self, k: int) -> DataFrame:
        """(itemset, support) of size ``k``; an empty table where none is large."""
        return self.large[k] if k in self.large else self.large[1].limit(0)

    def all_large(self) -> DataFrame:
        """(k, itemset, support) of every size."""
        parts = [t.select(F.lit(k).alias("k"), "itemset", "support") for k, t in self.large.items()]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    def labelled(self) -> DataFrame:
        """(k, label, support)."""
        return it.with_labels(self.all_large(), self.names).select("k", "label", "support")

    def pass_table(self, to: int = 0) -> DataFrame:
        """(k, candidates, large) of the passes made, and zeros for those after them up to ``to``."""
        rest = [(k, 0, 0) for k in range(len(self.passes) + 1, to + 1)]
        return self.names.sparkSession.createDataFrame(self.passes + rest, "k int, candidates bigint, large bigint")


def pass_one(names: DataFrame, bound: int) -> DataFrame:
    return names.where(F.col("support") >= bound).select(F.array("item_id").alias("itemset"), "support")


def keep_large(counted: DataFrame, bound: int) -> DataFrame:
    return counted.where(F.col("support") >= bound)


def choose(found: Mined, k: int, cands: DataFrame, n_cands: int) -> DataFrame:
    """Count by masks where few items are large and few candidates left, else by prefix extension."""
    sizes = {j: n for j, _, n in found.passes}
    if sizes[1] <= ct.MASK_ITEMS and n_cands <= ct.MASK_CANDIDATES:
        ids = sorted(r[0] for r in found.large[1].select(F.col("itemset")[0]).collect())
        return ct.by_mask(found.baskets, k, cands, ids)
    return ct.by_extension(found.baskets, k, found.large, cands, sizes | {k: n_cands})


def first_pass(lines: DataFrame, min_support: str, strict: bool = False, total: int | None = None) -> Mined:
    """Dictionary, large items, and baskets cut to them: what every further pass starts from, stored once."""
    lines = keep(lines, "lines")
    names = keep(it.dictionary(lines), "names")
    total = lines.select("tid").distinct().count() if total is None else total
    bound = min_count(min_support, total, strict)
    large1 = keep(pass_one(names, bound), "large1")
    n_items, n = names.count(), large1.count()
    # Items that are not large find no id, so baskets are cut as they are built; one that loses all its items stays.
    cut = keep(bk.build(lines, names.where(F.col("support") >= bound), how="left"), "baskets")
    return Mined(names, total, bound, cut, {1: large1}, [(1, n_items, n)])


def levelwise(lines: DataFrame, min_support: str, max_k: int | None = None, strict: bool = False, counter=None, total: int | None = None, pass_two=None, later=None, first: Mined | None = None) -> Mined:
    """Mine distinct lines (tid, item). ``counter(baskets, k, cands, large) -> (itemset, support)`` replaces the default from k = 3 on,
    ``pass_two(mined) -> (itemset, support)`` that of the second pass, ``later(mined, k, cands, their number)`` those after it.
    ``first`` is a first pass over the same lines and threshold that is there already.

    Pass 2 needs no candidate table, since every pair of large items is a candidate.
    Each pass stores its large sets; counts, and the ids of up to 5,000 large items, reach the driver.
    """
    out = first or first_pass(lines, min_support, strict, total)
    out = replace(out, large={1: out.large[1]}, passes=out.passes[:1])
    cut, bound, n, k = out.baskets, out.bound, out.passes[0][2], 1
    while n and (max_k is None or k < max_k):
        k += 1
        if n < k:  # a set of size k needs k large subsets
            out.passes.append((k, 0, 0))
            break
        if k == 2:
            cands, n_cands = None, n * (n - 1) // 2
            counted = pass_two(out) if pass_two else ct.by_expansion(cut, 2)
        else:
            cands = keep(cd.generate(out.large[k - 1], k), "candidates")
            n_cands = cands.count()
            if not n_cands:
                out.passes.append((k, 0, 0))
                break
            counted = later(out, k, cands, n_cands) if later else counter(cut, k, cands, out.large) if counter else choose(out, k, cands, n_cands)
        table = keep(keep_large(counted, bound), f"large{k}")
        n = table.count()
        out.passes.append((k, n_cands, n))
        if n:
            out.large[k] = table
    return out
