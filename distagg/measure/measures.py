"""Cost and accuracy measures: reduction, time, storage, plans, exactness."""

from __future__ import annotations

import re
import statistics
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


def exchanges(df: DataFrame) -> int:
    """Shuffles in the physical plan; reused ones count once."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    plan = plan.split("+- == Initial Plan ==")[0]
    return len(re.findall(r"(?<!Reused)(?<!Broadcast)Exchange ", plan))


def assert_exchanges(df: DataFrame, most: int) -> None:
    """Fail where a plan shuffles more often than its partitioning allows it to."""
    found = exchanges(df)
    if found > most:
        raise AssertionError(f"{found} exchanges, at most {most} expected")


def operators(df: DataFrame) -> list[str]:
    """Names of the physical operators, from the top."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return re.findall(r"^[\s:+\-*()\d]*([A-Z]\w+)", plan, re.M)


def counted(df: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """The frame with a row count that is taken while it runs."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


@dataclass(frozen=True)
class Reduction:
    """Rows into and out of each stage."""

    sizes: tuple[int, ...]

    @property
    def ratios(self) -> tuple[float, ...]:
        return tuple(a / max(1, b) for a, b in zip(self.sizes, self.sizes[1:]))

    @property
    def total(self) -> float:
        return self.sizes[0] / max(1, self.sizes[-1])


def timed(run: Callable[[], object], repeats: int = 3, warm: int = 1) -> tuple[float, float]:
    """Mean seconds and the largest deviation from it as a share."""
    for _ in range(warm):
        run()
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        run()
        took.append(time.perf_counter() - began)
    mean = statistics.fmean(took)
    return mean, max(abs(t - mean) for t in took) / mean


def ratios(seconds: dict[str, float], against: dict[str, str]) -> dict[str, float]:
    """How many times the baseline's time each run takes."""
    return {name: round(seconds[name] / seconds[base], 2) for name, base in against.items() if name in seconds and base in seconds}


def iteration_scaling(one: float, several: float, iterations: int) -> float:
    """Time of several iterations over as many times that of one; below 1 pays."""
    return several / (iterations * one)


def exact(a: DataFrame, b: DataFrame) -> bool:
    """Equal as bags of rows."""
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def noop(df: DataFrame) -> None:
    """Run a frame without keeping its rows."""
    df.write.format("noop").mode("overwrite").save()


def job_stages(spark, run: Callable[[], object], group: str = "measured") -> list[dict]:
    """What ``run`` costs in all, then by stage: tasks, run time, shuffled bytes.

    Figures are those of the session's own status store.  A map stage reads no
    shuffle; ``map_share`` is their part of the run time of all stages.
    """
    sc = spark.sparkContext
    group = f"{group}-{uuid.uuid4().hex[:8]}"
    sc.setJobGroup(group, group)
    began = time.perf_counter()
    try:
        run()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    took = time.perf_counter() - began
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    tracker, store, out, seen = sc.statusTracker(), sc._jsc.sc().statusStore(), [], set()
    for job in sorted(tracker.getJobIdsForGroup(group)):
        info = tracker.getJobInfo(job)
        for stage in sorted(info.stageIds) if info else []:
            if stage in seen or tracker.getStageInfo(stage) is None:  # skipped, or no longer kept
                continue
            seen.add(stage)
            s = store.lastStageAttempt(stage)
            if s.numCompleteTasks():
                out.append({"stage": stage, "tasks": s.numCompleteTasks(), "ms": s.executorRunTime(), "read": s.shuffleReadBytes(), "written": s.shuffleWriteBytes(), "name": s.name()})
    total = sum(s["ms"] for s in out)
    whole = {"seconds": took, "tasks": sum(s["tasks"] for s in out), "shuffle_bytes": sum(s["written"] for s in out), "map_share": sum(s["ms"] for s in out if not s["read"]) / max(1, total)}
    return [whole, *out]
