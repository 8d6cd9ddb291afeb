"""Fixed-point loops over DataFrame states, and where their states are kept.

The loop runs in the driver because a step needs an aggregate; only scalars return.
States are written to the shared folder every few steps, which cuts the plan and
survives lost executors.
"""

from __future__ import annotations

import gc
import math
import re
import tempfile
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, or a temporary folder on a single machine that has none set."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="walkprox-state-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def kept(df: DataFrame) -> DataFrame:
    """The rows written to the shared folder and read again."""
    path = f"{shared_dir(df.sparkSession)}/state-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def free(spark: SparkSession) -> None:
    """Has both collectors of the driver run, so that Spark finds which jobs are done and deletes their shuffle files. For use after jobs that shuffled much."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


@dataclass(frozen=True)
class Stop:
    """``exact_steps`` makes so many steps without a test; else steps go on until the change is at most ``tol``."""

    tol: float = 1e-9
    max_iter: int = 200
    exact_steps: int | None = None
    cut_every: int = 5

    def steps_for(self, c: float) -> int:
        """Steps after which an L1 contraction by c is within ``tol``."""
        return math.ceil(math.log(self.tol / 2) / math.log(c))


@dataclass
class Run:
    """A fixed point: its state, the change of each tested step, and whether it settled."""

    state: DataFrame
    steps: int = 0
    residuals: list[float] = field(default_factory=list)
    converged: bool = False

    def trace(self) -> DataFrame:
        spark = self.state.sparkSession
        return spark.createDataFrame([(i + 1, float(x)) for i, x in enumerate(self.residuals)], "step long, residual double")


def change(a: DataFrame, b: DataFrame, keys: list[str], value: str, norm: str = "l1") -> float:
    """L1 or largest difference of two sparse states; a missing entry is 0."""
    joined = a.select(*keys, F.col(value).alias("_a")).join(b.select(*keys, F.col(value).alias("_b")), keys, "full")
    gap = F.abs(F.coalesce("_a", F.lit(0.0)) - F.coalesce("_b", F.lit(0.0)))
    return float(joined.agg(F.coalesce(F.sum(gap) if norm == "l1" else F.max(gap), F.lit(0.0))).first()[0])


def fixed_point(start: DataFrame, step: Callable[[DataFrame], DataFrame], keys: list[str], value: str, stop: Stop, norm: str = "l1", rows: Callable[[DataFrame], DataFrame] | None = None) -> Run:
    """``rows``: gives a state that is no table of keys and values as one, to be compared. Each such state is read once, so with exact steps it is not written for its readers."""
    state, run = start, Run(start)
    if stop.exact_steps is not None:
        for k in range(1, stop.exact_steps + 1):
            state = step(state)
            if k % (stop.cut_every if rows is None else max(stop.cut_every, 10)) == 0 and k < stop.exact_steps:
                state = kept(state)
        return Run(state, stop.exact_steps)
    state = kept(start)
    for k in range(1, stop.max_iter + 1):
        after = kept(step(state))
        run.residuals.append(change(*((state, after) if rows is None else (rows(state), rows(after))), keys, value, norm))
        state = after
        if run.residuals[-1] <= stop.tol:
            run.converged = True
            break
    run.state, run.steps = state, len(run.residuals)
    return run
