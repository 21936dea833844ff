"""Measuring: named stages, repeated trials, speedups and slopes."""

from __future__ import annotations

import math
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


class StageClock:
    """Wall times by stage; stages may nest, and the export is a tree that read_literal takes."""

    def __init__(self):
        self.reset()

    def reset(self) -> None:
        self.open: list[tuple[str, float]] = []
        self.seconds: dict[tuple[str, ...], list[float]] = {}

    def start(self, name: str) -> None:
        self.open.append((name, time.perf_counter()))

    def stop(self) -> float:
        path = tuple(n for n, _ in self.open)
        _, began = self.open.pop()
        took = time.perf_counter() - began
        self.seconds.setdefault(path, []).append(took)
        return took

    def trials(self, name: str, run: Callable[[], object], n: int = 5) -> tuple[float, float]:
        """Mean and standard deviation of n runs."""
        took = []
        for _ in range(n):
            self.start(name)
            run()
            took.append(self.stop())
        return statistics.mean(took), statistics.stdev(took) if n > 1 else 0.0

    def export(self, spark: SparkSession) -> DataFrame:
        rows = [("/".join(p), len(s), sum(s), min(s), max(s)) for p, s in sorted(self.seconds.items())]
        return spark.createDataFrame(rows, "path string, runs int, total double, least double, most double")

    def tree(self) -> list[dict]:
        roots: list[dict] = []
        made: dict[tuple, dict] = {}
        for path, took in sorted(self.seconds.items()):
            made[path] = {"name": path[-1], "metrics": {"time": sum(took)}, "children": []}
            (made[path[:-1]]["children"] if path[:-1] in made else roots).append(made[path])
        return roots


def speedup(before: float, after: float) -> float:
    return before / after


def loglog_slope(sizes: list[float], seconds: list[float]) -> float:
    """The power with which the time grows."""
    x, y = [math.log(s) for s in sizes], [math.log(s) for s in seconds]
    mx, my = statistics.mean(x), statistics.mean(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y, strict=True)) / sum((a - mx) ** 2 for a in x)


def footprint(df: DataFrame) -> dict[str, int]:
    """What a plan takes: the bytes that its result is estimated at, the bytes of its scans, and how often rows are copied: shuffles, broadcasts, and passes through Python."""
    execution = df._jdf.queryExecution()
    plan = execution.executedPlan().toString()
    leaves = execution.optimizedPlan().collectLeaves()
    scans = sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))
    copies = {"shuffles": plan.count("Exchange hashpartitioning") + plan.count("Exchange rangepartitioning"), "broadcasts": plan.count("BroadcastExchange"), "python": plan.count("InArrow") + plan.count("InPandas") + plan.count("EvalPython")}
    return {"result_bytes": int(str(execution.optimizedPlan().stats().sizeInBytes())), "scan_bytes": scans, **copies}
