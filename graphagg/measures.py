"""Measures of cost: passes over the data, bytes and rows moved, aggregate evaluations, growth."""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

OPERATORS = {"scans": r"(?:FileScan|BatchScan|Scan ExistingRDD|Scan parquet)", "cached_scans": "InMemoryTableScan", "exchanges": "(?:Broadcast)?Exchange", "aggregates": r"(?:Hash|ObjectHash|Sort)Aggregate"}


def passes(df: DataFrame) -> dict[str, int]:
    """M9: how often a plan reads a source, reads a cached frame, exchanges rows and aggregates, before it is run."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    heads = Counter(m[1] for line in plan.splitlines() if (m := re.match(r"[\s:+|*()\d-]*([A-Za-z]+(?: [a-z]+)?)", line)))
    return {name: sum(n for head, n in heads.items() if re.match(f"{what}\\b", head)) for name, what in OPERATORS.items()}


@dataclass(frozen=True)
class Moved:
    """Bytes over all executors: shuffled, and read from files."""

    shuffle_write: int
    shuffle_read: int
    input: int

    def __sub__(self, other: "Moved") -> "Moved":
        return Moved(self.shuffle_write - other.shuffle_write, self.shuffle_read - other.shuffle_read, self.input - other.input)


def moved_so_far(spark: SparkSession) -> Moved:
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    every = sc.statusStore().executorList(False)
    every = [every.apply(i) for i in range(every.size())]
    return Moved(*(sum(int(getattr(e, k)()) for e in every) for k in ("totalShuffleWrite", "totalShuffleRead", "totalInputBytes")))


def bytes_moved(spark: SparkSession, run: Callable[[], object]) -> Moved:
    """What running something moves."""
    before = moved_so_far(spark)
    run()
    return moved_so_far(spark) - before


def aggregate_evaluations(wanted: dict[tuple[str, ...], int], groups: dict[tuple[str, ...], int] | None = None) -> tuple[int, int]:
    """M7: (evaluated by accumulators of their own, evaluated if every set has every aggregate) from aggregates per set, for
    one group of each set or as many as groups tells."""
    groups = groups or dict.fromkeys(wanted, 1)
    return sum(n * groups[key] for key, n in wanted.items()), sum(groups[key] for key in wanted) * sum(wanted.values())


def growth(costs: Iterable[tuple[int, float]]) -> float:
    """M3: by how many doublings a cost grows per step of n (least squares on log2): 0 is flat, 1 doubles."""
    points = [(n, math.log2(c)) for n, c in costs if c > 0]
    x, y = (sum(p[i] for p in points) / len(points) for i in (0, 1))
    spread = sum((n - x) ** 2 for n, _ in points)
    return sum((n - x) * (c - y) for n, c in points) / spread if spread else 0.0
