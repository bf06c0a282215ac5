"""Phase times, job counts and counters of a run."""

from __future__ import annotations

import time
from collections import defaultdict
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

PHASES = ("index_update", "local_fetch", "validate", "enrich", "expand", "prune")


@dataclass
class Metrics:
    run_id: str = "run"
    seconds: dict[str, float] = field(default_factory=lambda: defaultdict(float))
    counters: dict[str, int] = field(default_factory=lambda: defaultdict(int))

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] += time.perf_counter() - began

    def add(self, name: str, n: int = 1) -> None:
        self.counters[name] += n

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(self.run_id, "phase", k, float(v)) for k, v in self.seconds.items()] + [(self.run_id, "counter", k, float(v)) for k, v in self.counters.items()]
        return spark.createDataFrame(sorted(rows), "run_id string, kind string, name string, value double")


def plan_facts(df: DataFrame) -> dict[str, int]:
    """How often the executed plan has each operator of interest."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {name: text.count(name) for name in ("Exchange SinglePartition", "Exchange rangepartitioning", "Exchange hashpartitioning", "BroadcastExchange", "CartesianProduct", "BroadcastNestedLoopJoin", "PartitionFilters: [isnotnull", "Python")}
