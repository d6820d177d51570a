"""Cost measures: time, jobs, exchanges, scans, shuffle volume, iterations, estimates."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from dataclasses import dataclass
from statistics import median

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class PlanStats:
    """What a physical plan holds: the counterparts of map-reduce jobs and input passes."""

    exchanges: int
    reused_exchanges: int
    broadcasts: int
    scans: int
    sorts: int
    python_nodes: int

    @property
    def mr_jobs(self) -> int:
        """Map-reduce jobs of the same shape: one for each shuffle, at least one."""
        return max(1, self.exchanges)


def physical_plan(df: DataFrame) -> str:
    """The physical plan as text; an adaptive plan is given as it stands before or after it ran."""
    return df._jdf.queryExecution().executedPlan().toString()


def plan_stats(df: DataFrame) -> PlanStats:
    text = physical_plan(df)
    if "== Final Plan ==" in text:
        text = text.split("== Initial Plan ==")[0]
    count = lambda p: len(re.findall(p, text, re.M))
    broadcasts = count(r"BroadcastExchange")
    reused = count(r"ReusedExchange")
    return PlanStats(
        exchanges=count(r"(?<!Broadcast)(?<!Reused)Exchange (?:hash|range|Single|Round|single)"),
        reused_exchanges=reused,
        broadcasts=broadcasts,
        scans=count(r"(?:FileScan|Scan ExistingRDD|LocalTableScan|Range \(|BatchScan)"),
        sorts=count(r"(?<![A-Za-z])Sort \["),
        python_nodes=count(r"(?:InPandas|InArrow|ArrowEvalPython|BatchEvalPython|PythonUDF)"),
    )


@dataclass(frozen=True)
class Timing:
    seconds: float
    runs: tuple[float, ...]


def timed(make: Callable[[], DataFrame], runs: int = 3, warm: int = 1) -> Timing:
    """Median wall-clock of the query into a sink that discards rows."""
    took = []
    for i in range(warm + runs):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        if i >= warm:
            took.append(time.perf_counter() - began)
    return Timing(median(took), tuple(took))


@dataclass(frozen=True)
class Improvement:
    """How much faster ``fast`` is than ``slow``, by both denominators."""

    difference: float
    of_slow: float
    of_fast: float


def improvement(fast: float, slow: float) -> Improvement:
    return Improvement(slow - fast, (slow - fast) / slow if slow else 0.0, (slow - fast) / fast if fast else 0.0)


def q_error(estimate: float, observed: float) -> float:
    """Factor by which an estimate is off, 1 at best; empty counts as one row."""
    a, b = max(estimate, 1.0), max(observed, 1.0)
    return max(a / b, b / a)


def dataset_stats(df: DataFrame) -> dict[str, int]:
    """Rows, input partitions and bytes as Catalyst estimates them."""
    return {"rows": df.count(), "partitions": df.rdd.getNumPartitions(), "bytes": int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))}


def cores_per_block(spark: SparkSession, blocks: int) -> float:
    """Cores of the session for each input block."""
    return spark.sparkContext.defaultParallelism / max(1, blocks)


@dataclass(frozen=True)
class Volume:
    """Totals over the stages that ran since a mark."""

    shuffle_bytes: int
    shuffle_records: int
    spilled_bytes: int
    tasks: int


def _stages(spark: SparkSession):
    sc = spark.sparkContext
    store = sc._jsc.sc().statusStore()
    none = sc._gateway.new_array(sc._jvm.double, 0)
    seq = store.stageList(None, False, False, none, None)
    return [seq.apply(i) for i in range(seq.size())]


def shuffle_volume(spark: SparkSession, run: Callable[[], object]) -> Volume:
    """Shuffle bytes and records written, bytes spilled and tasks of whatever ``run`` executes."""
    before = {(s.stageId(), s.attemptId()) for s in _stages(spark)}
    run()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    new = [s for s in _stages(spark) if (s.stageId(), s.attemptId()) not in before]
    total = lambda f: sum(int(f(s)) for s in new)
    return Volume(total(lambda s: s.shuffleWriteBytes()), total(lambda s: s.shuffleWriteRecords()), total(lambda s: s.diskBytesSpilled()), total(lambda s: s.numCompleteTasks()))
