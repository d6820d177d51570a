"""Repetition until no flag is true: state in shared tables, flags counted by the job that writes the state."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from nestbag.storage import forget, shared_root, written


@dataclass
class FixpointResult:
    """The last body result without its flags, and how it came about."""

    df: DataFrame
    iterations: int
    flag_history: list[int] = field(default_factory=list)
    converged: bool = True
    seconds: float = 0.0


def materialize(df: DataFrame, how: str = "parquet", tag: str = "state") -> DataFrame:
    """Serialise an intermediate result: a Parquet table or a reliable checkpoint, both in the shared folder."""
    if how == "parquet":
        return written(df, tag)
    if how == "checkpoint":
        shared_root(df.sparkSession)
        return df.checkpoint(eager=True)
    if how == "persist":
        return df.persist()
    raise ValueError(f"unknown way to materialise: {how}")


def fixpoint(init: DataFrame, step: Callable[[DataFrame], DataFrame], *, limit: int | None = None, flag: str = "_changed", how: str = "parquet") -> FixpointResult:
    """Run ``step`` at least once, until no row of its result has a true ``flag`` or ``limit`` steps are done.

    Each step is one write of the new state; the number of true flags is
    observed in that same job, so the control of the loop costs no pass of its
    own and retried tasks are not counted twice.  An empty result has no true
    flag.  Only the count reaches the driver.  A state's table is deleted when
    the next one is stored.
    """
    state, history, began = init, [], time.perf_counter()
    stored = None
    while True:
        watch = Observation()
        body = step(state).observe(watch, F.count_if(F.coalesce(F.col(flag), F.lit(False))).alias("true"))
        state = materialize(body, how)
        history.append(int(watch.get["true"]))
        forget(stored)
        stored = state
        if not history[-1] or limit is not None and len(history) >= limit:
            return FixpointResult(state.drop(flag), len(history), history, not history[-1], time.perf_counter() - began)
        state = state.drop(flag)
