"""Choosing shape, interface and strategy from statistics, history and limits.

The cost of a strategy is its scan, its grouping work, and what its first stage
puts out: written, sent and merged.  Output is estimated from a sample: full
strategies put out a record per key, chunks one per key and chunk, bounded
tables one per run of a key in a slot, found by simulating the slots.
"""

from __future__ import annotations

import json
import math
import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from distagg.algebra.spec import BudgetExceeded, NotSplittable, Shape, Spec
from distagg.plans.adaptive import should_merge_by_rack
from distagg.plans.aggregate import StrategyOptions, aggregate_by, first_stage, merged
from distagg.sources.scratch import materialise
from distagg.strategies.kernels import BOUNDED, MONITORED, STRATEGIES

ACCUMULATORS = ("acc_hash_full", "acc_hash_bounded", MONITORED)
HOLDS_ROWS = ("sort_full", "iter_hash_full")
PREFERENCE = ("acc_hash_full", "acc_hash_bounded", "sort_chunked", "iter_hash_bounded", "iter_hash_full", "sort_full")


@dataclass(frozen=True)
class Stats:
    """What is known of an input: whole and for its largest partition."""

    rows: int
    keys: int
    partitions: int
    largest_rows: int
    largest_keys: int
    row_bytes: float = 32.0
    run_share: float = 1.0

    @property
    def rows_per_key(self) -> float:
        return self.rows / max(1, self.keys)


@dataclass(frozen=True)
class Cluster:
    """Limits and speeds; units are rows held and relative costs a row."""

    budget_rows: int | None = None
    racks: int = 1
    rack_uplink: float = 1.0
    network: float = 2.0
    disk: float = 1.0


@dataclass(frozen=True)
class Choice:
    """A plan and why it was taken."""

    shape: Shape
    strategy: str | None
    tree: bool
    reason: str
    costs: dict[str, float] = field(default_factory=dict)


SHARE = 64


def gather(df: DataFrame, keys: list[str], *, slots: int = 1024) -> Stats:
    """Counts of rows, keys and runs over all rows, in one pass over the input.

    Each task tells its rows, its distinct keys, the runs of a key in a slot, and
    those of its key hashes that lie in one of ``SHARE`` ranges, from which the
    keys of all tasks are counted.
    """
    hashed = df.select(F.xxhash64(*keys).alias("h"))

    def told(batches):
        rows = runs = 0
        distinct, last = np.empty(0, np.uint64), np.zeros(slots, np.uint64)
        used = np.zeros(slots, bool)
        for b in batches:
            h = b.column("h").to_numpy(zero_copy_only=False).view(np.uint64)
            rows += len(h)
            distinct = np.unique(np.concatenate([distinct, h]))
            slot = (h % np.uint64(slots)).astype(np.int64)
            order = np.argsort(slot, kind="stable")
            slot, key = slot[order], h[order]
            new = np.append(True, slot[1:] != slot[:-1])[: len(slot)]
            same = np.append(False, key[1:] == key[:-1])[: len(slot)]
            first = new & used[slot] & (last[slot] == key)
            runs += int((~np.where(new, first, same)).sum())
            last[slot], used[slot] = key, True  # the last row of a slot is written last
        some = distinct[distinct % np.uint64(SHARE) == 0].view(np.int64).tolist()
        yield pa.RecordBatch.from_arrays([pa.array([rows]), pa.array([len(distinct)]), pa.array([runs]), pa.array([some], pa.list_(pa.int64()))], ["n", "d", "runs", "some"])

    each = materialise(hashed.mapInArrow(told, "n long, d long, runs long, some array<long>"), "stats")
    row = each.agg(F.sum("n").alias("n"), F.max("n").alias("mn"), F.max("d").alias("md"), F.sum("runs").alias("r"), F.count(F.lit(1)).alias("p")).first()
    shared = each.select(F.explode("some").alias("h")).distinct().count()
    keys_found = max(shared * SHARE, row["md"] or 0)
    return Stats(row["n"] or 0, keys_found, row["p"] or 1, row["mn"] or 0, row["md"] or 0, run_share=(row["r"] or 0) / max(1, row["n"] or 0))


def first_stage_rows(strategy: str, s: Stats, chunk: int = 4096) -> float:
    """Records that the first stage is expected to put out over all tasks."""
    full = min(s.rows, s.largest_keys * s.partitions)
    if strategy == "sort_chunked":
        chunks = max(1.0, s.rows / chunk)
        per_chunk = s.keys * (1 - math.exp(-min(chunk, s.rows) / max(1, s.keys)))
        return max(full, min(s.rows, chunks * per_chunk))
    if strategy in BOUNDED:
        return max(full, s.rows * s.run_share)
    return full


def cost(strategy: str, s: Stats, c: Cluster, spec: Spec) -> float:
    """Relative cost of a strategy; infinite if it would break the budget."""
    holds = s.largest_rows if strategy in HOLDS_ROWS else s.largest_keys if strategy == "acc_hash_full" else 0
    if c.budget_rows is not None and holds > c.budget_rows:
        return math.inf
    work = s.rows * (math.log2(max(2, min(4096, s.rows) if strategy == "sort_chunked" else s.largest_rows)) / 8 if strategy.startswith("sort") else 1.0)
    if strategy in ACCUMULATORS and spec.step is None:
        work *= 3  # a state and a merge for every row
    if strategy not in ACCUMULATORS:
        work *= 1.4  # row lists
    return s.rows + work + first_stage_rows(strategy, s) * (c.disk + c.network + 1)


def should_insert_tree(s: Stats, c: Cluster, strategy: str) -> bool:
    """Worth it where rack links are thin and much is left for merging."""
    left = first_stage_rows(strategy, s) / max(1, s.keys)
    return c.racks > 1 and left > 1.5 and (c.rack_uplink < 0.5 or s.partitions > 64 * c.racks)


def choose_shape(spec: Spec) -> Shape:
    """The plan shape that the declared properties allow."""
    return spec.shape


def choose_interface(spec: Spec, strategy: str) -> Spec:
    """The style that a strategy reads, native if the aggregation has it."""
    return spec.as_accumulator() if strategy in ACCUMULATORS else spec.as_iterator()


def choose_strategy(s: Stats | None, spec: Spec, c: Cluster = Cluster()) -> Choice:
    """The cheapest strategy that the budget admits, or the standing preference."""
    shape = choose_shape(spec)
    if shape is Shape.ONE_PHASE:
        return Choice(shape, None, False, "no partial state: all rows of a key meet")
    if s is None:
        return Choice(shape, PREFERENCE[0], False, "no statistics: the best single pick")
    costs = {name: cost(name, s, c, spec) for name in STRATEGIES}
    best = min(PREFERENCE, key=lambda n: costs[n])
    if math.isinf(costs[best]):
        raise BudgetExceeded("no strategy stays within the budget")
    tree = shape is Shape.TREE and should_insert_tree(s, c, best)
    return Choice(shape, best, tree, f"least of {len(costs)} costs", costs)


class History:
    """Seconds of earlier runs by plan signature, kept as JSON lines in a folder
    that Spark can write."""

    def __init__(self, spark, path: str):
        self.spark, self.path = spark, path

    def record(self, signature: str, strategy: str, tree: bool, seconds: float) -> None:
        row = [(signature, strategy, tree, float(seconds))]
        self.spark.createDataFrame(row, "signature string, strategy string, tree boolean, seconds double").coalesce(1).write.mode("append").json(self.path)

    def advise(self, signature: str) -> tuple[str, bool] | None:
        """The plan with the best mean so far."""
        runs = self.spark.read.schema("signature string, strategy string, tree boolean, seconds double").json(self.path).where(F.col("signature") == signature)
        best = runs.groupBy("strategy", "tree").agg(F.avg("seconds").alias("s")).orderBy("s", "strategy").first()
        return None if best is None else (best["strategy"], best["tree"])


def signature(spec: Spec, df: DataFrame, keys: list[str]) -> str:
    """What makes two runs comparable before they run: aggregation, keys, and the size the optimiser sees."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return json.dumps({"agg": spec.name, "keys": keys, "bytes": round(math.log2(max(1, size)))}, sort_keys=True)


def with_fallback(df: DataFrame, keys: list[str], spec: Spec, args: list[str], strategies: list[str], run: Callable[[DataFrame], object], opts: StrategyOptions | None = None):
    """Run the first strategy that keeps its budget: (strategy, result).

    The refusal of a worker ends the job with its message; the next strategy
    starts over from the same input.
    """
    refused = []
    for s in strategies:
        try:
            return s, run(aggregate_by(df, keys, spec, args, strategy=s, opts=opts))
        except NotSplittable:
            raise
        except Exception as e:
            if BudgetExceeded.__name__ not in str(e) and not isinstance(e, BudgetExceeded):
                raise
            refused.append(s)
    raise BudgetExceeded(f"all refused: {', '.join(refused)}")


def adaptive_run(
    df: DataFrame, keys: list[str], spec: Spec, args: list[str], c: Cluster = Cluster(), opts: StrategyOptions | None = None, history: History | None = None
) -> tuple[DataFrame, Choice]:
    """An aggregation that is watched while it runs; the input is read once.

    What did best in comparable earlier runs is taken first.  Without any, tasks
    begin with the full accumulator table and go over to the bounded one when
    they see little reduction or reach the budget (``monitored``).  At the
    boundary behind the first stage the partial states are counted, and a merge
    by rack is put in if many are left for a key.
    """
    shape = choose_shape(spec)
    if shape is Shape.ONE_PHASE:
        raise NotSplittable(spec.name)
    o = opts or StrategyOptions()
    if c.budget_rows is not None and o.kernel.budget_rows is None:
        o = replace(o, kernel=replace(o.kernel, budget_rows=c.budget_rows))
    name = signature(spec, df, keys)
    known = history.advise(name) if history is not None else None
    strategy = known[0] if known else MONITORED
    began = time.perf_counter()
    seen = Observation()
    rows = df.observe(seen, F.count(F.lit(1)).alias("rows"))
    parts = materialise(first_stage(rows, keys, args, choose_interface(spec, strategy), strategy, o), "agg-partials")
    read, left = seen.get["rows"], parts.count()
    tree = known[1] if known else shape is Shape.TREE and left > 0 and should_merge_by_rack(parts, keys)
    result = merged(parts, df, keys, spec, strategy, tree, o)
    if history is not None:
        history.record(name, strategy, tree, time.perf_counter() - began)
    reason = "the best of earlier runs" if known else f"{read} rows became {left} states"
    return result, Choice(shape, strategy, tree, reason)


def plan_partitions(total_bytes: int, target: int = 256 << 20) -> int:
    """Tasks of about ``target`` bytes; tiny ones cost more to start than to run."""
    return max(1, -(-total_bytes // target))
