"""The adaptive run: every counting pass in intervals, planned anew between them.

An interval is one job. Baskets are expanded in their lane, or in the lane that they are
delegated to, and there they are moved; itemsets are sent to the lane that owns their slot
under the map in force, and probed there. What each lane did and how long its threads took
(:mod:`evenmine.plans.work`) is the sample; the planner (:mod:`evenmine.plans.control`)
sees nothing else. Counts are stored under the interval's number, so one that is repeated
overwrites itself. They add up whoever owned a slot meanwhile, so the large sets never
depend on a plan. Sums by lane and by slot are all that reaches the driver.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmine.functions.durable import keep, scratch
from evenmine.operators import baskets as bk
from evenmine.operators import count as ct
from evenmine.operators import mine
from evenmine.operators import slots as sl
from evenmine.operators import weights as wt
from evenmine.plans import control, model, solve, work

#: Candidates of size three and more up to which a pass is balanced: their table is sent to every task.
SENT_CANDIDATES = 200_000


@dataclass
class Log:
    """What happened: a row per interval and lane, and one per plan."""

    loads: list[tuple] = field(default_factory=list)
    plans: list[tuple] = field(default_factory=list)

    def busy(self, k: int = 2) -> list[float]:
        """Measured seconds of each lane in pass ``k``."""
        lanes = sorted({r[2] for r in self.loads})
        return [sum(r[7] + r[8] for r in self.loads if r[0] == k and r[2] == lane) for lane in lanes]

    def elapsed(self, k: int = 2) -> float:
        """Measured seconds of pass ``k`` when lanes wait for each other only at its end."""
        return max(self.busy(k))


@dataclass
class Options:
    """How a run is balanced. ``barrier``: all lanes take up a new map at once; else a lane that is behind goes on for one
    more interval with the old one. ``learn``: weights are corrected by the counts seen so far."""

    policy: str = "cm+tm"
    limit: float = 0.2
    schedule: tuple[float, ...] = model.SCHEDULE
    barrier: bool = True
    learn: bool = False


class Counting:
    """One pass under way: who owns which slots, who expands whose baskets, and what the intervals have shown."""

    def __init__(self, spark: SparkSession, k: int, slot_weight: list[tuple[int, float]], left: list[float], lanes: list[tuple[int, float, float]], options: Options, log: Log, cands: np.ndarray | None = None):
        self.spark, self.k, self.options, self.log, self.cands = spark, k, options, log, cands
        self.n, self.pace = len(lanes), work.paces(lanes)
        self.weight_of = dict(slot_weight)
        self.lane_of = [min(self.n, slot * self.n // sl.SLOTS + 1) for slot in range(sl.SLOTS)]
        self.old: list[int] | None = None
        self.late: list[int] = []
        self.shares: control.Shares = {}
        self.left, self.whole = list(left), sum(left)
        self.root = scratch(spark, f"pass{k}")
        self.seen = np.zeros(sl.SLOTS)

    def _dest(self, source: Column, slot: Column) -> Column:
        """The lane that owns a slot, as the sending lane has it."""
        now = sl.looked_up(self.lane_of, slot)
        if not self.late or self.old is None:
            return now
        return F.when(source.isin(self.late), sl.looked_up(self.old, slot)).otherwise(now)

    def job(self, chunk: DataFrame) -> DataFrame:
        """Rows of an interval's counts and clocks. Delegated baskets alone are moved before they are expanded."""
        if self.shares:
            table = self.spark.createDataFrame([(g + 1, t + 1, float(v)) for (g, t), v in self.shares.items()], "giver int, taker int, share double")
            routed = solve.route(chunk, table)
            own = routed.where("expand_lane = lane")
            moved = routed.where("expand_lane != lane").select("expand_lane", "items", F.pmod(F.xxhash64("tid"), F.lit(64)).alias("_s"))
            rows = own.select("expand_lane", "items").union(moved.repartition("expand_lane", "_s").select("expand_lane", "items"))
        else:
            rows = chunk.select(F.col("lane").alias("expand_lane"), "items")
        sent = work.expanded(rows, self.k, self.pace, self.cands)
        return work.probed(work.dealt(sent, self.k, self._dest), self.k, self.pace)

    def step(self, chunk: DataFrame, tick: int, read: dict[int, int] | None = None) -> None:
        """Count one interval, take its sample, and plan if need be. ``read``: its baskets by lane, where they are known."""
        path = f"{self.root}/tick={tick}"
        self.job(chunk).write.mode("overwrite").parquet(path)
        done = self.spark.read.parquet(path)
        taken = {(r["kind"], r["lane"]): r for r in done.where("kind > 0").groupBy("kind", "lane").agg(F.sum("n").alias("n"), F.sum("work").alias("work"), F.sum("secs").alias("secs")).collect()}
        if read is None:
            read = {r["lane"]: r["n"] for r in chunk.groupBy("lane").agg(F.count("*").alias("n")).collect()}
        value = lambda kind, what: [float(taken[kind, i + 1][what]) if (kind, i + 1) in taken else 0.0 for i in range(self.n)]
        baskets = [float(read.get(i + 1, 0)) for i in range(self.n)]
        self.left = [max(0.0, x - b) for x, b in zip(self.left, baskets, strict=True)]
        weight = self.held()
        total = sum(weight) or 1.0
        gen_s, probe_s, expanded = value(1, "secs"), value(2, "secs"), value(1, "n")
        for i in range(self.n):
            self.log.loads.append((self.k, tick, i + 1, int(baskets[i]), int(expanded[i]), int(value(1, "work")[i]), int(value(2, "work")[i]), gen_s[i], probe_s[i], weight[i] / total))
        self.old, self.late = None, []
        if self.options.policy == "none" or not sum(self.left):
            return
        if self.options.learn:
            self._learn(done)
            weight = self.held()
        probe, emit = control.coefficients(expanded, gen_s, probe_s, weight, sum(baskets))
        per_weight = [p * sum(self.left) for p in probe]
        plan = control.decide(self.options.policy, emit, per_weight, self.left, weight, self.shares, self.options.limit)
        if plan is None:
            return
        before = list(self.lane_of)
        slots = self._reassign(plan.weight, weight)
        self.shares = plan.shares
        if not self.options.barrier:
            mean = sum(plan.before) / self.n
            self.old, self.late = before, [i + 1 for i in range(self.n) if plan.before[i] > mean]
        self.log.plans.append((self.k, tick, plan.skew, plan.reason, slots, sum(plan.shares.values())))

    def held(self) -> list[float]:
        out = [0.0] * self.n
        for slot, w in self.weight_of.items():
            out[self.lane_of[slot] - 1] += w
        return out

    def _reassign(self, goal: list[float], weight: list[float]) -> int:
        """Move no more slots than the new weights ask for; how many moved."""
        if goal == weight:
            return 0
        units = self.spark.createDataFrame([(s, self.lane_of[s], float(w)) for s, w in sorted(self.weight_of.items())], "slot int, lane int, weight double")
        targets = self.spark.createDataFrame([(i + 1, float(g)) for i, g in enumerate(goal)], "lane int, target double")
        moves = solve.reassign(units, targets, ["slot"]).collect()
        for r in moves:
            self.lane_of[r["slot"]] = r["to_lane"]
        return len(moves)

    def _learn(self, done: DataFrame) -> None:
        """Weights of what is still to come, from what each slot has received so far and its estimate."""
        slot = sl.slot_of(F.array(*[f"c{i}" for i in range(1, self.k + 1)]))
        for r in done.where("kind = 0").groupBy(slot.alias("slot")).agg(F.sum("n").alias("n")).collect():
            self.seen[r["slot"]] += r["n"]
        part = 1 - sum(self.left) / self.whole
        scale = self.seen.sum() / max(1e-9, sum(self.weight_of.values()))
        # A slot that has been seen often is trusted more than its estimate.
        self.weight_of = {s: part * float(self.seen[s]) + (1 - part) * scale * w for s, w in self.weight_of.items()}

    def result(self, bound: int) -> DataFrame:
        """(itemset, support) of the large sets: partial counts of old and new owners meet here."""
        keys = [f"c{i}" for i in range(1, self.k + 1)]
        every = self.spark.read.option("basePath", self.root).parquet(f"{self.root}/*")
        counted = every.where("kind = 0").groupBy(*keys).agg(F.sum("n").alias("support")).where(F.col("support") >= bound)
        return ct.packed(counted, self.k, "support")


def count_pass(found: mine.Mined, k: int, slot_weight: list[tuple[int, float]], placed: DataFrame, size: dict, lanes, options: Options, log: Log, cands: np.ndarray | None = None) -> DataFrame:
    """(itemset, support) of pass ``k``, counted interval by interval."""
    left = [float(sum(v for (_, lane), v in size.items() if lane == i + 1)) for i in range(len(lanes))]
    now = Counting(found.names.sparkSession, k, slot_weight, left, lanes, options, log, cands)
    ticks = sorted({t for t, _ in size})
    # Later passes count few candidates, so they are checked once.
    half = len(ticks) // 2 + 1
    for part in [[t] for t in ticks] if k == 2 else [ticks[:half], ticks[half:]]:
        if part:
            read = {i + 1: sum(size.get((t, i + 1), 0) for t in part) for i in range(len(lanes))}
            now.step(placed.where(F.col("tick").isin(part)), part[-1], read)
    return now.result(found.bound)


@dataclass
class Shared:
    """What runs over the same lines, threshold and placement have in common, made by the first of them."""

    first: mine.Mined | None = None
    chunks: dict[tuple, tuple[DataFrame, dict]] = field(default_factory=dict)
    weights: list[tuple[int, float]] | None = None


def run(lines: DataFrame, min_support: str, layout: str, policy: str = "cm+tm", lanes=None, limit: float = 0.2, max_k: int | None = None, shared: Shared | None = None, **more) -> tuple[mine.Mined, Log]:
    """Mine ``lines`` with every pass balanced by ``policy``: none, cm, tm, cm+tm or pairwise. ``more``: other fields of ``Options``.
    Runs of equal lines and threshold may be given one ``shared``: their first pass and placed baskets are made once."""
    log, lanes, options = Log(), lanes or model.LANES_T1, Options(policy, limit, **more)
    shared = shared or Shared()
    if shared.first is None:
        shared.first = mine.first_pass(lines, min_support)

    def chunks(found: mine.Mined) -> tuple[DataFrame, dict]:
        """Baskets by lane and interval, stored so that an interval reads its own files alone."""
        key = (layout, len(lanes), options.schedule)
        if key not in shared.chunks:
            path = scratch(found.names.sparkSession, "chunks")
            near = model.chunked(bk.by_layout(found.baskets, layout, len(lanes)), options.schedule)
            # A task that reads few lanes sums more equal itemsets before it sends them.
            near.repartition("tick", "lane", F.pmod(F.xxhash64("tid"), F.lit(8))).write.partitionBy("tick").parquet(path)
            table = found.names.sparkSession.read.parquet(path)
            shared.chunks[key] = table, {(r["tick"], r["lane"]): r["n"] for r in table.groupBy("tick", "lane").agg(F.count("*").alias("n")).collect()}
        return shared.chunks[key]

    def second(found: mine.Mined) -> DataFrame:
        if shared.weights is None:
            shared.weights = [(r["slot"], float(r["weight"])) for r in wt.pair_slots(found.large[1], found.passes[0][2]).collect()]
        return count_pass(found, 2, shared.weights, *chunks(found), lanes, options, log)

    def later(found: mine.Mined, k: int, cands: DataFrame, n: int) -> DataFrame:
        if n > SENT_CANDIDATES:
            return mine.choose(found, k, cands, n)
        table = np.array([r[0] for r in cands.select("itemset").collect()], np.int64).reshape(-1, k)
        weights = wt.by_slot(keep(wt.estimate(cands, found.large[k - 1], k), "weights"))
        by_slot = [(r["slot"], float(r["weight"])) for r in weights.collect()]
        return count_pass(found, k, by_slot, *chunks(found), lanes, options, log, table)

    found = mine.levelwise(lines, min_support, max_k, pass_two=second, later=later, first=shared.first)
    return found, log


def load_table(spark: SparkSession, log: Log) -> DataFrame:
    return spark.createDataFrame(log.loads, "k int, tick int, lane int, baskets bigint, expanded bigint, emitted bigint, probes bigint, gen_s double, probe_s double, weight_share double")
