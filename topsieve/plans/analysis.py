"""The arithmetic of ideal runs: how cutoff, runs and rows develop for uniform keys that arrive in the best-mixed order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.model import CutoffModel

TRACE = "run int, remaining double, cutoff_before double, fill double, rows double, cutoff_after double, deciles array<double>"
SUMMARY = "n long, k long, m long, buckets int, runs int, rows double, cutoff double, ideal double, ratio double"


def runs(n: int, k: int, m: int, buckets: int) -> list[dict]:
    """One entry per run. Keys are uniform in 0..1; a run holds m rows that pass the cutoff (the last one what is left), a bucket m / buckets rows."""
    model, remaining, out = CutoffModel(k, most_bytes=1 << 62), float(n), []
    while remaining > 1e-6:
        before = 1.0 if model.cutoff is None else model.cutoff
        fill = min(float(m), remaining * before)
        used = fill / before
        parts = max(2, buckets) if buckets else 0
        width = m / parts if parts else 0.0
        for j in range(1, parts):
            key = before * j * width / fill
            if key > before or model.eliminates(key):
                break
            model.add(key, width)
        after = 1.0 if model.cutoff is None else model.cutoff
        out.append({"run": len(out) + 1, "remaining": remaining, "cutoff_before": before, "fill": fill, "rows": fill * min(1.0, after / before), "cutoff_after": after, "deciles": [d for j in range(1, 10) if (d := before * j * m / 10 / fill) <= after]})
        remaining -= used
    return out


def trace(spark: SparkSession, n: int = 1_000_000, k: int = 5_000, m: int = 1_000, buckets: int = 10) -> DataFrame:
    return spark.createDataFrame([tuple(r.values()) for r in runs(n, k, m, buckets)], TRACE)


def summarise(n: int, k: int, m: int, buckets: int) -> tuple:
    got = runs(n, k, m, buckets)
    ideal, last = min(1.0, k / n), got[-1]["cutoff_after"]
    return n, k, m, buckets, len(got), sum(r["rows"] for r in got), last, ideal, last / ideal


def summary(spark: SparkSession, grid: list[tuple[int, int, int, int]]) -> DataFrame:
    """One row per (n, k, m, buckets) of the grid; experiments are dealt to tasks."""
    import pandas as pd

    frame = spark.createDataFrame([(i, *g) for i, g in enumerate(grid)], "i int, n long, k long, m long, buckets int")

    def run(key, pdf):
        return pd.DataFrame([summarise(*map(int, pdf.loc[0, ["n", "k", "m", "buckets"]]))], columns=[c.split()[0] for c in SUMMARY.split(", ")])

    return frame.groupBy("i").applyInPandas(run, SUMMARY)


def keys_at(df: DataFrame, key: str, places: DataFrame, place: Column) -> DataFrame:
    """places with `total`, df's number of rows, `place`, from that number, and `key`, the value of df's column at that place in ascending order (from 1). For keys of few values, such as days: one row a value is kept."""
    per = df.groupBy(key).agg(F.count("*").alias("c"))
    upto = per.select(F.col(key).alias("value"), F.sum("c").over(Window.orderBy(key).rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))
    asked = places.crossJoin(F.broadcast(per.agg(F.sum("c").alias("total")))).withColumn("place", place)
    names = asked.columns
    return asked.join(F.broadcast(upto), F.col("upto") >= F.col("place")).groupBy(*names).agg(F.min("value").alias("key"))


def table_summary(df: DataFrame, key: str, grid: list[tuple[int, int, int, int]]) -> DataFrame:
    """The grid on a table: of each (n, k, m, buckets) the ideal runs, and with the table's rows for n, k in proportion and the table's key at place k, where the ideal cutoff lies."""
    k = F.floor((F.col("total") * F.col("k") + F.col("n") - 1) / F.col("n"))
    found = keys_at(df, key, summary(df.sparkSession, grid), k)
    return found.select(F.col("n").alias("published_n"), F.col("total").alias("n"), F.col("place").alias("k"), "buckets", "runs", "key")


def table_trace(df: DataFrame, key: str, at: list[int]) -> DataFrame:
    """Before some runs of the published example: the cutoff as a share of the keys, and the table's key there."""
    steps = trace(df.sparkSession).where(F.col("run").isin(at)).select("run", F.round("cutoff_before", 4).alias("cutoff"))
    place = F.floor((F.round(F.col("cutoff") * 10_000).cast("long") * F.col("total") + 9_999) / 10_000)
    return keys_at(df, key, steps, place).select("run", "cutoff", "key")


#: The published parameter grids.
BUCKETS_GRID = [(1_000_000, 5_000, 1_000, b) for b in (0, 1, 5, 10, 20, 50, 100, 1000)]
OUTPUT_GRID = [(1_000_000, k, 1_000, b) for k, b in ((2_000, 10), (5_000, 10), (10_000, 10), (20_000, 10), (50_000, 10), (50_000, 100), (50_000, 1000))]
INPUT_SIZES = (6_000, 7_000, 10_000, 20_000, 50_000, 100_000, 200_000, 500_000, 1_000_000, 2_000_000, 5_000_000, 10_000_000, 20_000_000, 50_000_000, 100_000_000)
INPUT_GRID = [(n, 5_000, 1_000, 10) for n in INPUT_SIZES]
INPUT_MEDIAN_GRID = [(n, 5_000, 1_000, 1) for n in INPUT_SIZES]
