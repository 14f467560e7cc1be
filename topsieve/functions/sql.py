"""The engine from SQL: functions to register in a session, and a top-k over a query's result."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import CutoffModel
from .spec import SortSpec

BUCKETS = "array<struct<boundary: double, rows: bigint>>"


def sql(spark: SparkSession, query: str, order_by: list[str], limit: int, offset: int = 0, **options) -> DataFrame:
    """The first rows of a query's result by the engine's own strategies; order_by as in SortSpec.of()."""
    from ..operators.topk import topk

    return topk(spark.sql(query), SortSpec.of(*order_by), limit, offset, **options)


def register(spark: SparkSession) -> None:
    """run_histogram(key, width): the buckets of a group's keys in order, `width` rows each (an aggregate, for runs that fit a task). cutoff(buckets, k): the cutoff
    that buckets prove, null if they cover fewer than k rows. topsieve_trace(n, k, m, buckets): the runs of an ideal input, as a table function."""

    @F.pandas_udf(BUCKETS)
    def run_histogram(key: pd.Series, width: pd.Series) -> list:
        w = int(width.iloc[0]) if len(width) else 1
        ordered = key.dropna().sort_values().to_numpy()
        return [{"boundary": float(ordered[i]), "rows": w} for i in range(w - 1, len(ordered), w)]

    @F.pandas_udf("double")
    def cutoff(buckets: pd.Series, k: pd.Series) -> pd.Series:
        out = []
        for some, least in zip(buckets, k, strict=True):
            model = CutoffModel(int(least))
            model.merge((b["boundary"], b["rows"]) for b in (some if some is not None else ()))
            out.append(model.cutoff)
        return pd.Series(out, dtype="float64")

    @F.udtf(returnType="run int, remaining double, cutoff_before double, rows double, cutoff_after double")
    class Trace:
        def eval(self, n: int, k: int, m: int, buckets: int):
            from topsieve.plans.analysis import runs

            for r in runs(n, k, m, buckets):
                yield r["run"], r["remaining"], r["cutoff_before"], r["rows"], r["cutoff_after"]

    spark.udf.register("run_histogram", run_histogram)
    spark.udf.register("cutoff", cutoff)
    spark.udtf.register("topsieve_trace", Trace)


__all__ = ["BUCKETS", "register", "sql"]
