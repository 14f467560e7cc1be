"""The histogram-filtered operator: one pass over each partition that drops rows which can't be among the first k."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace
from functools import partial

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.model import CutoffModel
from ..functions.rungen import Counters, RunWriter, adaptive, early_merge, load_sort_store, replacement_selection
from ..functions.sizing import PerRun, Sizing
from ..functions.spec import SortSpec

KIND, RUN, N, NAME = "__kind", "__run", "__n", "__name"
ROW, BUCKET, METRIC = 0, 1, 2


@dataclass(frozen=True)
class Options:
    """mem_rows: rows of a task's memory; mem_bytes: the same in bytes (by the mean row width), if mem_rows is None. sizing and rungen choose buckets and runs; steps: how finely replacement selection spills; run_cap: rows of a run (default k + offset);
    filter_at: where rows are tested; refine: buckets act within the run that is being written; model_bytes: size at which the model's
    buckets become one; buckets (boundary, rows) of runs already kept start the model."""

    mem_rows: int | None = None
    mem_bytes: int = 1 << 30
    sizing: Sizing = field(default_factory=PerRun)
    rungen: str = "sort"  # sort, replacement, merge, or adaptive: a queue in memory for as long as k rows fit, then sort
    steps: int = 8  # replacement selection writes this part of the memory at a time
    fan_in: int = 10
    merges: int | None = None  # early merge steps at most (none: after every fan_in runs)
    run_cap: int | None = None
    filter_at: frozenset[str] = frozenset({"admit", "spill"})
    refine: bool = True
    model_bytes: int = 1 << 20
    seed: tuple = ()

    def generator(self, k: int) -> Callable:
        if self.rungen == "merge":
            return early_merge(k, self.fan_in, self.merges)
        if self.rungen == "adaptive":
            return adaptive(k, (lambda t: t.num_rows <= self.mem_rows) if self.mem_rows is not None else (lambda t: t.nbytes <= self.mem_bytes))
        return {"sort": load_sort_store, "replacement": partial(replacement_selection, steps=self.steps)}[self.rungen]

    def but(self, **changes) -> Options:
        return replace(self, **changes)


def sieve_task(by: SortSpec, k: int, opts: Options, payload: list[str], schema: pa.Schema) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The function of one task: survivors (kind 0), buckets (1) and counters (2) of its partition under one schema."""
    keys = by.columns()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, count = CutoffModel(k, opts.model_bytes), Counters()
        model.merge((by.bound(b), n) for b, n in opts.seed)
        first = next((b for b in batches if b.num_rows), None)
        if first is None:
            return
        # a bound in bytes holds for rows as they come; replacement selection counts rows of the first batch's width
        memory = opts.mem_rows if opts.mem_rows is not None else max(1, int(opts.mem_bytes / max(1, first.nbytes / first.num_rows))) if opts.rungen == "replacement" else 1 << 62
        writer = RunWriter(by, model, opts.sizing, opts.run_cap or k, opts.filter_at, opts.refine, count, opts.mem_bytes if opts.mem_rows is None else 1 << 62)

        def tables():
            yield pa.Table.from_batches([first])
            for b in batches:
                if b.num_rows:
                    yield pa.Table.from_batches([b])

        def out(rows: int, **given) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([given[f.name] if f.name in given else pa.nulls(rows, f.type) for f in schema], schema=schema)

        for number, table in opts.generator(k)(tables(), by, memory, writer):
            for b in table.combine_chunks().to_batches():
                yield out(b.num_rows, **{c: b.column(c).cast(schema.field(c).type) for c in (*payload, *keys)}, **{KIND: pa.array([ROW] * b.num_rows, pa.int8()), RUN: pa.array([number] * b.num_rows, pa.int32())})
        if writer.buckets:
            n = len(writer.buckets)
            columns = {c: pa.array([b[0][i] for b in writer.buckets], schema.field(c).type) for i, c in enumerate(keys)}
            yield out(n, **columns, **{KIND: pa.array([BUCKET] * n, pa.int8()), RUN: pa.array([b[2] for b in writer.buckets], pa.int32()), N: pa.array([b[1] for b in writer.buckets], pa.int64())})
        measures = vars(count) | {"consolidations": model.consolidations, "model_buckets": len(model.queue)}
        yield out(len(measures), **{KIND: pa.array([METRIC] * len(measures), pa.int8()), NAME: pa.array(list(measures), pa.string()), N: pa.array(list(measures.values()), pa.int64())})

    return run


def sieve(df: DataFrame, by: SortSpec, k: int, opts: Options = Options()) -> DataFrame:
    """df's surviving rows with their key columns, and bucket and metric rows, told apart by __kind. Every partition is passed over once."""
    if k <= 0:
        raise ValueError("k must be positive")
    from pyspark.sql.pandas.types import to_arrow_schema

    keyed = by.with_key(df)
    fields = [T.StructField(f.name, f.dataType) for f in keyed.schema] + [T.StructField(KIND, T.ByteType()), T.StructField(RUN, T.IntegerType()), T.StructField(N, T.LongType()), T.StructField(NAME, T.StringType())]
    schema = T.StructType(fields)
    return keyed.mapInArrow(sieve_task(by, k, opts, df.columns, to_arrow_schema(schema)), schema)


def rows_of(sieved: DataFrame) -> DataFrame:
    return sieved.where(F.col(KIND) == ROW).drop(KIND, RUN, N, NAME)


def buckets_of(sieved: DataFrame, by: SortSpec) -> DataFrame:
    return sieved.where(F.col(KIND) == BUCKET).select(*by.columns(), F.col(N).alias("rows"))


def metrics_of(sieved: DataFrame) -> DataFrame:
    return sieved.where(F.col(KIND) == METRIC).groupBy(F.col(NAME).alias("measure")).agg(F.sum(N).alias("value"))


def collect_buckets(sieved: DataFrame, by: SortSpec, k: int, model: CutoffModel) -> CutoffModel:
    """Adds committed buckets to a model, row by row; the model keeps within its byte limit."""
    for *key, rows in buckets_of(sieved, by).toLocalIterator():
        model.add(by.bound(tuple(key)), rows)
    return model


def relational_cutoff(buckets: DataFrame, by: SortSpec, k: int) -> DataFrame:
    """The cutoff as one aggregate over bucket rows (at most one row): the first boundary up to which the buckets cover k rows."""
    from pyspark.sql import Window

    per = buckets.groupBy(*by.columns()).agg(F.sum("rows").alias("rows"))  # few rows: runs times buckets
    covered = F.sum("rows").over(Window.orderBy(*by.key_order()).rowsBetween(Window.unboundedPreceding, 0))
    return per.withColumn("covered", covered).where(F.col("covered") >= k).orderBy(*by.key_order()).limit(1)
