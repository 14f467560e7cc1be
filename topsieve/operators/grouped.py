"""The k best rows of every group."""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.model import CutoffModel
from ..functions.sizing import PerGroup
from ..functions.spec import SortSpec
from ..session import materialise
from .finish import _PID, _POS, positions

#: Spark filters below the window up to this k.
WINDOW_MOST = 999
#: Groups whose cutoffs are broadcast.
GROUPS_MOST = 200_000


def topk_grouped(df: DataFrame, by: SortSpec, k: int, groups: list[str], strategy: str = "auto", sizing: PerGroup = PerGroup()) -> DataFrame:
    """df's rows that are among the first k of their group (null is a group), with all columns. strategy: window (row_number, which Spark limits before the shuffle for small k) or
    sieve (a cutoff for each group from histograms, then positions in range partitions: a group of any size is spread over tasks)."""
    if k <= 0:
        return df.limit(0)
    if strategy == "window" or (strategy == "auto" and k <= WINDOW_MOST):
        rank = F.row_number().over(Window.partitionBy(*groups).orderBy(*by.order()))
        return df.withColumn("__rank", rank).where(F.col("__rank") <= k).drop("__rank")
    keyed = by.with_key(df)
    cut = group_cutoffs(keyed, by, k, groups, sizing)
    on = [F.col(f"l.{g}").eqNullSafe(F.col(f"r.{g}")) for g in groups]
    joined = keyed.alias("l").join(_small(cut).alias("r"), on, "left")
    keep = _not_after_columns(by)
    survivors = joined.where(F.col("r.__c0").isNull() | keep).select("l.*")
    return finish_distributed(survivors, by, k, groups)


def _small(per_group: DataFrame) -> DataFrame:
    """A table of one row a group, stored; broadcast if its rows are counted to be few, so that a hot group's rows stay where they are. Beyond that adaptive execution splits what is skewed."""
    stored = materialise(per_group, "groups")
    return F.broadcast(stored) if stored.count() <= GROUPS_MOST else stored


def _not_after_columns(by: SortSpec):
    parts = [(c, asc, f"__c{i}") for i, (c, asc) in enumerate(by.directions())]
    keep = None
    for c, asc, bound in reversed(parts):
        a, b = F.col(f"l.{c}"), F.col(f"r.{bound}")
        before, same = (a < b if asc else a > b), a == b
        keep = before | (same if keep is None else same & keep)
    return keep


#: Buckets that a task keeps over all its groups; beyond them the groups seen so far are handed on and begin anew.
TASK_BUCKETS = 1 << 20


def group_buckets(keyed: DataFrame, by: SortSpec, k: int, groups: list[str], sizing: PerGroup) -> DataFrame:
    """Bucket rows of every task's groups: a queue of buckets and a cutoff for each group, tightened as batches come, so that a task hands on the buckets that cover k rows of a group and no more. In a
    batch, every w-th key of a group is a boundary, where w is the group's own choice. Nothing is shuffled."""
    cols, directions = by.columns(), [a for _, a in by.directions()]
    schema = T.StructType([*(keyed.schema[g] for g in groups), *(keyed.schema[c] for c in cols), T.StructField("rows", T.LongType())])

    def run(batches):
        models: dict[tuple, CutoffModel] = {}
        held = 0

        def hand_on():
            rows = [(*g, *b.key, n) for g, m in models.items() for b, n in m.buckets()]
            models.clear()
            if rows:
                target = _arrow(schema)
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(target)], schema=target)

        for batch in batches:
            table = pa.Table.from_batches([batch])
            order = pc.sort_indices(table, [(g, "ascending") for g in groups] + [(c, "ascending" if a else "descending") for c, a in zip(cols, directions, strict=True)])
            table = table.take(order)
            names = list(zip(*(table.column(g).to_pylist() for g in groups), strict=True))
            keys = [table.column(c).to_pylist() for c in cols]
            at = 0
            while at < len(names):
                end = at
                while end < len(names) and names[end] == names[at]:
                    end += 1
                width = min(sizing.width(end - at, 0), k)
                if width:
                    model = models.setdefault(names[at], CutoffModel(k))
                    held -= len(model.queue)
                    for i in range(at + width - 1, end, width):
                        bound = by.bound(tuple(c[i] for c in keys))
                        if model.eliminates(bound):
                            break  # the group's later keys lie behind it too
                        model.add(bound, width)
                    held += len(model.queue)
                at = end
            if held > TASK_BUCKETS:
                yield from hand_on()
                held = 0
        yield from hand_on()

    return keyed.select(*groups, *cols).mapInArrow(run, schema)


def _arrow(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def group_cutoffs(keyed: DataFrame, by: SortSpec, k: int, groups: list[str], sizing: PerGroup = PerGroup()) -> DataFrame:
    """(group, __c0, __c1 ...): the first boundary up to which a group's buckets cover k rows; groups without one are absent."""
    buckets = group_buckets(keyed, by, k, groups, sizing)
    order = by.key_order()
    covered = F.sum("rows").over(Window.partitionBy(*groups).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
    reached = buckets.withColumn("__covered", covered).where((F.col("__covered") >= k) & (F.col("__covered") - F.col("rows") < k))
    return reached.select(*groups, *[F.col(c).alias(f"__c{i}") for i, c in enumerate(by.columns())])


def finish_distributed(survivors: DataFrame, by: SortSpec, k: int, groups: list[str]) -> DataFrame:
    """The first k of each group by place in range partitions on (group, key): a row's place less its group's first place."""
    placed, start = positions(survivors, [*[F.col(g).asc() for g in groups], *by.key_order()])
    placed = placed.withColumn("__at", start[F.col(_PID)] + F.col(_POS))
    first = placed.groupBy(*groups).agg(F.min("__at").alias("__first"))
    on = [F.col(f"l.{g}").eqNullSafe(F.col(f"r.{g}")) for g in groups]
    joined = placed.alias("l").join(_small(first).alias("r"), on).where(F.col("l.__at") - F.col("r.__first") < k)
    return joined.select("l.*").drop("__at", _PID, _POS, *by.columns())
