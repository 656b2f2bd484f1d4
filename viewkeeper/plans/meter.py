"""Timers and work counters."""

from __future__ import annotations

import re
import time
from collections import defaultdict
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame

from ..operators.bag import bag_distance


class Meter:
    """Seconds by phase. A phase must hold the action that does its work, not only the plan."""

    def __init__(self):
        self.seconds: dict[str, float] = defaultdict(float)

    @contextmanager
    def phase(self, name: str) -> Iterator[None]:
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] += time.perf_counter() - began

    @property
    def total(self) -> float:
        """All phases but the gathering of statistics."""
        return sum(s for n, s in self.seconds.items() if n != "analyze")


def run(df: DataFrame) -> None:
    """Compute every row and column and keep none."""
    df.write.format("noop").mode("overwrite").save()


def plan_of(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    """Shuffles in the physical plan."""
    return len(re.findall(r"\bExchange (?!SinglePartition\b.*\bBroadcast)", plan_of(df)))


def python_nodes(df: DataFrame) -> list[str]:
    return re.findall(r"\b\w*(?:InPandas|InArrow|EvalPython)\b", plan_of(df))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", plan_of(df))


def equal_bags(a: DataFrame, b: DataFrame) -> bool:
    """No row more often on one side."""
    return bag_distance(a, b).isEmpty()
