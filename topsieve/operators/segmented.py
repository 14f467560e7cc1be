"""Top-k over input whose order shares a prefix with the wanted one."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.spec import SortSpec
from ..session import materialise
from .finish import QUEUE_ROWS
from .sieve import Options
from .topk import topk


def topk_segmented(df: DataFrame, prefix: SortSpec, rest: SortSpec, k: int, opts: Options = Options(), strategy: str = "auto") -> DataFrame:
    """The first k rows in the order (prefix, rest). Segments (distinct prefixes) before the one in which the k-th row lies are taken whole, later ones are not looked at, and only the
    boundary segment is sieved for the rows still missing. If one segment has k rows, it is the only one that is sorted.

    Counts per segment are aggregated before the shuffle; see _edge for their running sum. The result's order is left to the final sort."""
    if k <= 0:
        return df.limit(0)
    keyed, order, cols = prefix.with_key(df), prefix.key_order(), prefix.columns()
    edge = _edge(keyed.groupBy(*cols).agg(F.count("*").alias("rows")), order, k)
    both = SortSpec(prefix.keys + rest.keys)
    if edge is None:
        return df.orderBy(*both.order())
    key = tuple(edge[c] for c in cols)
    here = [F.col(c) == F.lit(v) for c, v in zip(cols, key, strict=True)]
    same = here[0]
    for h in here[1:]:
        same = same & h
    whole = keyed.where(prefix.not_after(key) & ~same).drop(*cols)
    last = topk(keyed.where(same).drop(*cols), rest, k - (edge["upto"] - edge["rows"]), opts=opts, strategy=strategy)
    return whole.unionByName(last).orderBy(*both.order())


def _edge(counts: DataFrame, order: list, k: int):
    """The segment in which the k-th row lies, with the rows up to its end; None if all segments have fewer. Few segments: a bounded queue and one window. Many: segments in range partitions, whose
    sums (one number a partition) say in which one the row is; only that partition's segments are added up one by one."""
    running = F.sum("rows").over(Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
    if k <= QUEUE_ROWS:
        return counts.orderBy(*order).limit(k).withColumn("upto", running).where(F.col("upto") >= k).orderBy(*order).limit(1).first()  # k segments hold k rows
    parts = int(counts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = materialise(counts.repartitionByRange(parts, *order).withColumn("__pid", F.spark_partition_id()), "segments")
    before = 0
    for r in sorted(placed.groupBy("__pid").agg(F.sum("rows").alias("rows")).collect(), key=lambda r: r["__pid"]):
        if before + r["rows"] >= k:
            return placed.where(F.col("__pid") == r["__pid"]).withColumn("upto", F.lit(before) + running).where(F.col("upto") >= k).orderBy(*order).limit(1).first()
        before += r["rows"]
    return None
