"""Cost and accuracy measures of a run of any method."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.spec import SortSpec
from .operators.sieve import KIND, ROW, buckets_of, metrics_of, relational_cutoff
from .session import materialise

SCHEMA = "workload string, method string, n long, k long, m long, buckets int, runs long, rows_spilled long, cutoff_rank_ratio double, reduction double, filtered double, dropped_admit long, dropped_spill long, consolidations long, seconds double, speedup double, memory_seconds double, cost_ratio double"


def timed(action: Callable[[], object], repeat: int = 1) -> tuple[object, float]:
    """The result, and the median of the seconds taken."""
    took, out = [], None
    for _ in range(repeat):
        began = time.perf_counter()
        out = action()
        took.append(time.perf_counter() - began)
    return out, sorted(took)[len(took) // 2]


def counters(sieved: DataFrame) -> dict[str, int]:
    return {r["measure"]: r["value"] for r in metrics_of(sieved).collect()}


def cutoff_ratio(sieved: DataFrame, source: DataFrame, by: SortSpec, k: int) -> float | None:
    """Rows of the input at or before the final cutoff, by k: 1 is ideal. Free of the keys' distribution."""
    last = relational_cutoff(buckets_of(sieved, by), by, k).select(*by.columns()).first()
    return by.with_key(source).where(by.not_after(tuple(last))).count() / k if last else None


def run_method(spark: SparkSession, workload: str, method: str, make: Callable[[], DataFrame], source: DataFrame, by: SortSpec, n: int, k: int, m: int, buckets: int, base: dict | None = None, row_bytes: int = 100) -> dict:
    """Runs a task-level method and returns its measures; base: the measures of the method to compare with."""
    stored, seconds = timed(lambda: materialise(make(), "measure"))
    c = counters(stored)
    rows = c.get("rows_out", 0) + c.get("merged_rows", 0)
    out = {"workload": workload, "method": method, "n": n, "k": k, "m": m, "buckets": buckets, "runs": c.get("runs", 0), "rows_spilled": rows, "cutoff_rank_ratio": cutoff_ratio(stored, source, by, k), "reduction": None, "filtered": 1 - rows / n if n else None, "dropped_admit": c.get("dropped_admit", 0), "dropped_spill": c.get("dropped_spill", 0), "consolidations": c.get("consolidations", 0), "seconds": seconds, "speedup": None, "memory_seconds": m * row_bytes * seconds / 2**30}
    if base:
        out["reduction"], out["speedup"] = base["rows_spilled"] / max(rows, 1), base["seconds"] / seconds
    return out


def overlap(exact: DataFrame, got: DataFrame, on: list[str]) -> dict[str, float]:
    """Of an approximate answer: its rows by the exact one's, and the share of the exact rows that it has."""
    n, g = exact.count(), got.count()
    return {"row_ratio": g / max(n, 1), "overlap": exact.join(got, on, "left_semi").count() / max(n, 1)}


def survivors(sieved: DataFrame) -> int:
    return sieved.where(F.col(KIND) == ROW).count()
