"""Measures: time, speedup, scaling, phases, set equality, exchanges of a plan."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


class PhaseTimer:
    """Seconds by phase; a phase ends with an action that its caller forces."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def phase(self, name: str) -> Iterator[None]:
        t0 = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - t0

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(list(self.seconds.items()) or [("none", 0.0)], "phase string, seconds double")


def force(df: DataFrame) -> None:
    """Run a plan and drop its rows."""
    df.write.format("noop").mode("overwrite").save()


def timed(fn: Callable[[], object]) -> tuple[object, float]:
    t0 = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - t0


def speedup(base_seconds: float, own_seconds: float) -> float:
    """How many times faster the second is."""
    return base_seconds / own_seconds


def strong_scaling(runs: dict[int, float]) -> list[tuple[int, float, float, float]]:
    """(workers, seconds, self-speedup, efficiency) of one fixed workload."""
    least = min(runs)
    return [(p, s, runs[least] / s, runs[least] * least / (s * p)) for p, s in sorted(runs.items())]


def weak_scaling(runs: dict[int, float]) -> list[tuple[int, float, float]]:
    """(workers, seconds, efficiency) of work that grows with the workers."""
    least = min(runs)
    return [(p, s, runs[least] / s) for p, s in sorted(runs.items())]


def set_equal(a: DataFrame, b: DataFrame) -> bool:
    """Whether both hold the same rows, repetitions aside."""
    return a.subtract(b).isEmpty() and b.subtract(a).isEmpty()


def shuffle_bytes(spark: SparkSession) -> int:
    """Bytes that all executors have written for shuffles so far; take the difference of two calls."""
    found = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(found.apply(i).totalShuffleWrite() for i in range(found.size()))


def count_exchanges(df: DataFrame) -> int:
    """Exchanges that the executed plan would run, cached subtrees left out."""
    n, skip = 0, None
    for line in df._jdf.queryExecution().executedPlan().toString().splitlines():
        depth = len(line) - len(line.lstrip(" :+-*()0123456789"))
        if skip is not None and depth > skip:
            continue
        skip = None
        name = line.lstrip(" :+-*()0123456789")
        if name.startswith("InMemoryTableScan"):
            skip = depth
        elif name.startswith("Exchange"):
            n += 1
    return n
