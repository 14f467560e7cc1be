"""Exact take of k rows in order, with offset, without a task that holds them all."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.spec import SortSpec
from ..session import materialise

#: Up to so many rows Spark's bounded queue is used; beyond them, positions in range partitions.
QUEUE_ROWS = 100_000
_PID, _POS = "__pid", "__pos"


def exact_take(keyed: DataFrame, by: SortSpec, k: int, offset: int = 0, parts: int | None = None, queue_rows: int = QUEUE_ROWS, ordered: bool = True) -> DataFrame:
    """Rows offset + 1 ... offset + k of keyed (a frame with by's key columns), without the key columns, in query order if ordered."""
    order = by.key_order()
    if k <= 0:
        return keyed.limit(0).drop(*by.columns())
    if k + offset <= queue_rows:
        out = keyed.orderBy(*order)
        return (out.offset(offset) if offset else out).limit(k).drop(*by.columns())
    placed, start = positions(keyed, order, parts)
    at = start[F.col(_PID)] + F.col(_POS)
    taken = placed.where((at >= offset) & (at < offset + k))
    return (taken.orderBy(*order) if ordered else taken).drop(_PID, _POS, *by.columns())


def positions(keyed: DataFrame, order: list, parts: int | None = None):
    """keyed as a stored table in range partitions with each row's partition and place in it, and the rows before each partition, as an array of one number a partition."""
    spark = keyed.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranged = keyed.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    # the lower 33 bits number the rows of a partition
    placed = materialise(ranged.withColumns({_PID: F.spark_partition_id(), _POS: F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)}), "take")
    counts = {r[0]: r[1] for r in placed.groupBy(_PID).count().collect()}
    before, start = 0, []
    for pid in range(max(counts, default=-1) + 1):
        start.append(before)
        before += counts.get(pid, 0)
    return placed, F.array(*[F.lit(s).cast("long") for s in start or [0]])


def with_ties(df: DataFrame, by: SortSpec, k: int, taken: DataFrame) -> DataFrame:
    """df's rows at or before the last of `taken` (the first k rows of df)."""
    last = by.with_key(taken).orderBy(*[F.col(c).desc() if asc else F.col(c).asc() for c, asc in by.directions()]).select(*by.columns()).first()
    if last is None:
        return df.limit(0)
    return by.with_key(df).where(by.not_after(tuple(last))).orderBy(*by.key_order()).drop(*by.columns())
