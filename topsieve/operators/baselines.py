"""What the histogram-filtered operator is compared with."""

from __future__ import annotations

from contextlib import contextmanager

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.sizing import NoBuckets
from ..functions.spec import SortSpec
from ..session import materialise
from .finish import exact_take
from .sieve import Options, rows_of, sieve


@contextmanager
def conf(spark: SparkSession, **settings):
    """Session settings (dots as double underscores) for the time of an action."""
    settings = {k.replace("__", "."): str(v) for k, v in settings.items()}
    old = {k: spark.conf.get(k, None) for k in settings}
    for k, v in settings.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def bounded_queue(df: DataFrame, by: SortSpec, k: int, offset: int = 0) -> DataFrame:
    """A priority queue of k rows in every task and one that joins them."""
    out = df.orderBy(*by.order())
    return (out.offset(offset) if offset else out).limit(k)


def full_sort(df: DataFrame, by: SortSpec, k: int) -> DataFrame:
    """Sorts all rows across the cluster, spilling as need be, and takes the first k: range exchange and sort, no queue."""
    return exact_take(by.with_key(df), by, k, queue_rows=0)


def full_sort_task(df: DataFrame, by: SortSpec, k: int, mem_rows: int) -> DataFrame:
    """Traditional external merge sort as a task does it: every row goes to a run; nothing is known of the runs' keys."""
    return sieve(df, by, k, Options(mem_rows=mem_rows, sizing=NoBuckets(), run_cap=1 << 62, filter_at=frozenset()))


def unfiltered(df: DataFrame, by: SortSpec, k: int, mem_rows: int, rungen: str = "sort") -> DataFrame:
    """The operator itself without buckets: what filtering costs is measured against this."""
    return sieve(df, by, k, Options(mem_rows=mem_rows, sizing=NoBuckets(), rungen=rungen))


def optimised_sort_task(df: DataFrame, by: SortSpec, k: int, mem_rows: int, fan_in: int = 10, merges: int | None = None) -> DataFrame:
    """Optimised external merge sort: runs of at most k rows in files, and an early merge step after every fan_in runs (at most `merges` of them) whose k-th row is a cutoff. The task gives the merged first k rows."""
    return sieve(df, by, k, Options(mem_rows=mem_rows, sizing=NoBuckets(), rungen="merge", fan_in=fan_in, merges=merges))


def finish_task(sieved: DataFrame, by: SortSpec, k: int) -> DataFrame:
    return exact_take(rows_of(materialise(sieved, "baseline")), by, k)


def range_partition(df: DataFrame, by: SortSpec, k: int, buckets: int = 64) -> DataFrame:
    """Range partitioning: quantiles of the leading key bound the partitions, counts say how many of the first ones hold k rows, and only those are sorted."""
    keyed = by.with_key(df)
    lead, asc = by.directions()[1]
    shares = [i / buckets for i in range(1, buckets)]
    bounds = keyed.where("__r0 = 0").agg(F.percentile_approx(lead, shares, 10_000)).first()[0] or []
    bounds = sorted(set(bounds))
    part = sum((F.when(F.col(lead) > F.lit(b), 1).otherwise(0) for b in bounds), F.lit(0))
    place = F.when(F.col("__r0") < 0, -1).when(F.col("__r0") > 0, len(bounds) + 1).otherwise(part if asc else len(bounds) - part)
    counts = sorted((r[0], r[1]) for r in keyed.groupBy(place.alias("p")).count().collect())
    total = np.cumsum([n for _, n in counts])
    last = next((p for (p, _), t in zip(counts, total, strict=True) if t >= k), None)
    return exact_take(keyed.where(place <= last) if last is not None else keyed, by, k)
