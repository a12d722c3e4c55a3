"""What a lane does in an interval, and how long it takes: both measured by the clock of the thread that does it.

Expanding: baskets become k-itemsets, equal ones of a batch are summed. Probing: every
itemset that a lane receives is looked up and counted. All work is done once. A slow machine
is stood for by its clock, whose seconds count as many times as the machine is slower than
the unit of rate 1; how often is known to the worker alone. The clock's sums, and no
speeds, are what the planner sees.
"""

from __future__ import annotations

import time
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evenmine.operators import slots as sl

#: Baskets whose equal itemsets are summed before they are sent, and received rows that are summed before they are stored.
BLOCK, ROWS = 1 << 16, 1 << 20
#: Rows and candidates that one matrix of the general form holds.
TILE = 2048


def paces(lanes: list[tuple[int, float, float]]) -> dict[int, float]:
    """How often a second of each lane's clock counts."""
    return {lane: 1 / rate for lane, rate, _ in lanes}


def _ragged(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values and lengths of a list column."""
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.int64), column.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)


def pairs(items: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs of the baskets' ascending items as ``low << 32 | high``, and how often each occurs."""
    start = np.cumsum(lengths) - lengths
    out = []
    for n in np.unique(lengths):
        if n > 1:
            rows = items[start[lengths == n][:, None] + np.arange(n)]
            a, b = np.triu_indices(n, 1)
            out.append((rows[:, a] << 32 | rows[:, b]).ravel())
    return np.unique(np.concatenate(out), return_counts=True) if out else (np.zeros(0, np.int64),) * 2


def held(items: np.ndarray, lengths: np.ndarray, cands: np.ndarray) -> np.ndarray:
    """How many baskets hold each of the candidates (rows of item ids)."""
    ids = np.unique(cands)
    place = np.searchsorted(ids, items).clip(0, len(ids) - 1)
    known = ids[place] == items
    row = np.repeat(np.arange(len(lengths)), lengths)
    out = np.zeros(len(cands), np.int64)
    at = np.searchsorted(ids, cands)
    for lo in range(0, len(lengths), TILE):
        here = known & (row >= lo) & (row < lo + TILE)
        has = np.zeros((len(ids), min(TILE, len(lengths) - lo)), bool)
        has[place[here], row[here] - lo] = True
        for c in range(0, len(cands), TILE):
            out[c : c + TILE] += np.logical_and.reduce([has[j] for j in at[c : c + TILE].T]).sum(axis=1)
    return out


def columns(k: int) -> str:
    return "kind int, lane int, " + ", ".join(f"c{i} int" for i in range(1, k + 1)) + ", n bigint, work bigint, secs double"


def _table(k: int, kind: int, lane: int, sets: np.ndarray, n: np.ndarray, work: int = 0, secs: float = 0.0) -> pa.RecordBatch:
    m = len(n)
    cols = [pa.array(np.full(m, kind, np.int32)), pa.array(np.full(m, lane, np.int32)), *(pa.array(sets[:, i].astype(np.int32)) for i in range(k))]
    cols += [pa.array(n.astype(np.int64)), pa.array(np.full(m, work, np.int64)), pa.array(np.full(m, secs))]
    return pa.RecordBatch.from_arrays(cols, names=["kind", "lane", *[f"c{i}" for i in range(1, k + 1)], "n", "work", "secs"])


def _groups(batch: pa.RecordBatch, column: int) -> Iterator[tuple[int, pa.RecordBatch]]:
    lanes = batch.column(column).to_numpy()
    for lane in np.unique(lanes):
        yield int(lane), batch.filter(pa.array(lanes == lane)) if len(np.unique(lanes)) > 1 else batch


def _blocks(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[int, pa.ListArray]]:
    """(lane, its baskets) of a task, a block at a time."""
    held_: dict[int, list[pa.Array]] = {}
    for batch in batches:
        for lane, part in _groups(batch, 0):
            own = held_.setdefault(lane, [])
            own.append(part.column(1))
            if sum(map(len, own)) >= BLOCK:
                yield lane, pa.concat_arrays(held_.pop(lane))
    for lane, own in held_.items():
        yield lane, pa.concat_arrays(own)


def expanded(baskets: DataFrame, k: int, pace: dict[int, float], cands: np.ndarray | None = None) -> DataFrame:
    """From (expand_lane, items): rows of kind 0 with partial counts of itemsets, and rows of kind 1 with a lane's baskets (n), itemsets (work) and seconds.

    Pairs are generated; of larger sets those that are candidates, whose table is given.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for lane, part in _blocks(batches):
            began = time.thread_time()
            items, lengths = _ragged(part)
            if cands is None:
                keys, n = pairs(items, lengths)
                sets = np.stack([keys >> 32, keys & 0xFFFFFFFF], axis=1)
            else:
                n = held(items, lengths, cands)
                sets, n = cands[n > 0], n[n > 0]
            secs = (time.thread_time() - began) * pace.get(lane, 1.0)
            if len(n):
                yield _table(k, 0, lane, sets, n)
            yield _table(k, 1, lane, np.zeros((1, k), np.int64), np.array([len(part)]), int(n.sum()), secs)

    return baskets.select("expand_lane", "items").mapInArrow(run, columns(k))


def probed(sent: DataFrame, k: int, pace: dict[int, float]) -> DataFrame:
    """Rows dealt to their owners (``lane``): each batch's itemsets are looked up and counted as often as they were generated.

    Kind 0: counts, summed over what a task receives; kind 1: passed on; kind 2: a lane's probes (work) and seconds.
    """

    def summed(lane: int, own: list[tuple[np.ndarray, np.ndarray]], work: int, secs: float) -> Iterator[pa.RecordBatch]:
        began = time.thread_time()
        sets, n = np.concatenate([s for s, _ in own]), np.concatenate([c for _, c in own])
        order = np.argsort(sets[:, 0] << 32 | sets[:, 1]) if k == 2 else np.lexsort(sets.T)
        sets, n = sets[order], n[order]
        first = np.flatnonzero(np.r_[True, (sets[1:] != sets[:-1]).any(axis=1)])
        sets, n = sets[first], np.add.reduceat(n, first)
        secs += (time.thread_time() - began) * pace.get(lane, 1.0)
        yield _table(k, 0, lane, sets, n)
        yield _table(k, 2, lane, np.zeros((1, k), np.int64), np.zeros(1, np.int64), work, secs)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: dict[int, tuple[list, int, float]] = {}
        for batch in batches:
            kinds = batch.column(0).to_numpy()
            if (kinds == 1).any():
                yield batch.filter(pa.array(kinds == 1))
            for lane, part in _groups(batch.filter(pa.array(kinds == 0)), 1):
                began = time.thread_time()
                sets = np.stack([c.to_numpy().astype(np.int64) for c in part.columns[2 : 2 + k]], axis=1)
                n = part.column(2 + k).to_numpy()
                key = np.zeros(len(n), np.int64)
                for i in range(k):
                    key = (key * sl.MULTIPLIER + sets[:, i] + sl.INCREMENT) % sl.MODULUS
                # One step a probe: each generated itemset finds its row and raises the count there.
                order = np.argsort(key, kind="stable")
                row = order[np.searchsorted(key[order], np.repeat(key, n))]
                np.bincount(row, minlength=len(n))
                secs = (time.thread_time() - began) * pace.get(lane, 1.0)
                own, work, before = got.pop(lane, ([], 0, 0.0))
                own.append((sets, n))
                got[lane] = own, work + int(n.sum()), before + secs
                if sum(len(c) for _, c in own) >= ROWS:
                    yield from summed(lane, *got.pop(lane))
        for lane, (own, work, secs) in got.items():
            yield from summed(lane, own, work, secs)

    return sent.mapInArrow(run, columns(k))


def dealt(sent: DataFrame, k: int, dest) -> DataFrame:
    """Itemsets sent to the lane that owns their slot; a lane's slots are spread over tasks."""
    slot = sl.slot_of_columns([f"c{i}" for i in range(1, k + 1)])
    to = F.when(F.col("kind") == 0, dest(F.col("lane"), slot)).otherwise(F.col("lane"))
    return sent.withColumn("lane", to).withColumn("slot", slot).repartition("lane", "slot").drop("slot")
