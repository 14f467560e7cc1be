"""Which strategy a top-k query gets."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..functions.spec import Budget
from .waves import replayable, split_groups

#: Up to so many rows Spark's bounded queue is used at once; from there on an operator of ours, which begins as a queue as well.
QUEUE_MOST = 10_000
#: A task finds a cutoff of its own if it sees several times k rows.
ROWS_BY_K = 4


@dataclass(frozen=True)
class Choice:
    strategy: str  # queue, adaptive, waves
    why: str


def row_bytes(df: DataFrame) -> float:
    """The row width that Catalyst assumes for the output's types (20 bytes for a string). Only for estimates: memory is counted on real rows at run time."""
    return float(max(8, df._jdf.schema().defaultSize()))


def input_bytes(df: DataFrame) -> float:
    return float(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def choose(df: DataFrame, k: int, offset: int = 0, budget: Budget = Budget()) -> Choice:
    """Spark's queue for few rows. Else the adaptive operator, a queue that becomes run generation when memory is full: memory itself is never guessed. It runs in waves if tasks are likely to see too few rows for a
    cutoff of their own and the input can be read in groups. All strategies give the same rows, so an estimate that is off costs time only."""
    need = k + offset
    if need <= QUEUE_MOST:
        return Choice("queue", "few rows")
    split = int(df.sparkSession._jsparkSession.sessionState().conf().filesMaxPartitionBytes())
    tasks = max(1.0, input_bytes(df) / split)
    per_task = input_bytes(df) / row_bytes(df) / tasks
    if per_task < ROWS_BY_K * need and replayable(df) and len(split_groups(df)) > 1:
        return Choice("waves", f"a task sees about {per_task:.0f} rows")
    return Choice("adaptive", "tasks see enough rows, or the input can't be read in groups")
