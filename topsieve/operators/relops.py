"""Relational operators around a top-k: what produces its input and what uses its result."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.spec import SortSpec
from .topk import topk


def within(df: DataFrame, top: DataFrame, on: list[str]) -> DataFrame:
    """df's rows whose key is in a top-k set."""
    return df.join(top.select(*on).distinct(), on, "left_semi")


def outside(df: DataFrame, top: DataFrame, on: list[str]) -> DataFrame:
    return df.join(top.select(*on).distinct(), on, "left_anti")


def intersection(lists: list[DataFrame]) -> DataFrame:
    """Rows that are in all lists."""
    out = lists[0]
    for other in lists[1:]:
        out = out.intersect(other)
    return out


def top_share(df: DataFrame, by: SortSpec, share: float, **options) -> DataFrame:
    """The first share of df's rows (rounded down)."""
    return topk(df, by, int(df.count() * share), **options)


def as_of(left: DataFrame, right: DataFrame, on: str, left_time: str, right_time: str, values: list[str]) -> DataFrame:
    """left with the `values` of the latest row of right with the same key at or before its time (null if none). Both sides are put in one order per key
    and the last known row is carried on; ties at one time go to right's rows, of which the largest values win. No row of one side is paired with a row of the other."""
    lcols = left.columns
    a = left.select(F.col(on).alias("__on"), F.col(left_time).alias("__t"), F.lit(1).alias("__side"), F.struct(*lcols).alias("__l"), F.lit(None).cast(right.select(F.struct(*values)).schema[0].dataType).alias("__v"))
    b = right.select(F.col(on).alias("__on"), F.col(right_time).alias("__t"), F.lit(0).alias("__side"), F.lit(None).cast(left.select(F.struct(*lcols)).schema[0].dataType).alias("__l"), F.struct(*values).alias("__v"))
    w = Window.partitionBy("__on").orderBy("__t", "__side", "__v").rowsBetween(Window.unboundedPreceding, 0)
    out = a.unionByName(b).withColumn("__last", F.last("__v", ignorenulls=True).over(w)).where("__side = 1")
    return out.select("__l.*", *[F.col(f"__last.{v}").alias(f"last_{v}") for v in values])
