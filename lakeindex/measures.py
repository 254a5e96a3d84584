"""What experiments measure: times, gains, skipped rows, moved bytes."""

from __future__ import annotations

import statistics
import time
from collections import Counter
from collections.abc import Callable
from typing import Any

from pyspark.sql import DataFrame

from lakeindex.plans.explain import shape


def timed(do: Callable[[], Any], runs: int = 5, drop: int = 1) -> float:
    """Mean seconds of some runs after the first ones."""
    times = []
    for _ in range(runs):
        start = time.perf_counter()
        do()
        times.append(time.perf_counter() - start)
    return statistics.mean(times[drop:])


def gain(base: float, new: float) -> float:
    """Percent of time saved."""
    return 100 * (1 - new / base)


def workload_gain(pairs: list[tuple[float, float]]) -> dict[str, float]:
    """The mean of the gains, and the gain of the sums."""
    return {"mean_of_gains": statistics.mean(gain(a, b) for a, b in pairs), "gain_of_totals": gain(sum(a for a, _ in pairs), sum(b for _, b in pairs))}


def speedup(base: float, new: float) -> float:
    return base / new


def metric(df: DataFrame, node: str, name: str) -> int:
    """The sum of a metric over all operators of one class in a query's final plan; runs the query."""
    plan = df._jdf.queryExecution().executedPlan()
    df._jdf.queryExecution().toRdd().count()
    total, todo = 0, [plan]
    while todo:
        p = todo.pop()
        kind = p.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            todo.append(p.executedPlan())
            continue
        if kind.endswith("QueryStageExec"):
            todo.append(p.plan())
            continue
        if kind == node:
            total += p.metrics().apply(name).value()
        children = p.children()
        todo += [children.apply(i) for i in range(children.size())]
    return int(total)


def scan_rows(df: DataFrame) -> int:
    """Rows that come out of a query's file scans; runs the query."""
    return metric(df, "FileSourceScanExec", "numOutputRows")


def scan_files(df: DataFrame) -> int:
    """Files that a query's scans open; runs the query."""
    return metric(df, "FileSourceScanExec", "numFiles")


def shuffle_bytes(df: DataFrame) -> int:
    """Bytes that a query's exchanges write; runs the query."""
    return metric(df, "ShuffleExchangeExec", "shuffleBytesWritten")


def skipped(df: DataFrame, table_rows: int) -> float:
    """The share of a table's rows that a query did not have to read."""
    return 1 - scan_rows(df) / table_rows


def exchanges(df: DataFrame) -> int:
    return shape(df)["exchanges"]


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Whether two results are equal as multisets of rows."""
    return Counter(map(tuple, a.collect())) == Counter(map(tuple, b.collect()))
