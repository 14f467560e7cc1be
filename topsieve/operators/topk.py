"""Top-k: one entry for all strategies."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.spec import Budget, FunctionalDependency, SortSpec, reduce_order
from ..plans.choose import choose
from ..plans.waves import run_waves
from .finish import QUEUE_ROWS, exact_take, with_ties
from .sieve import Options, relational_cutoff, buckets_of, rows_of, sieve
from ..session import materialise


def topk(df: DataFrame, by: SortSpec, k: int, offset: int = 0, strategy: str = "auto", budget: Budget = Budget(), opts: Options | None = None, dependencies: list[FunctionalDependency] | None = None, ties: str = "keep") -> DataFrame:
    """Rows offset + 1 ... offset + k of df in the order of `by`, sorted, with df's columns.

    strategy: auto, queue, adaptive (a queue in every task's memory that becomes run generation when it no longer fits), sieve (run generation from the start, one shuffle of survivors), private (the same without a
    common cutoff before the shuffle), waves, pushback, keyscan. opts: memory, buckets, runs; by default budget says the memory and the strategy is adaptive inside.
    ties, where several rows have the last row's keys: "keep" any of them, as many as k allows; "with" all of them, beyond k; "any" the same rows as "keep", and their order among equal keys is open, which
    lets k rows be cut without a final sort. k = 0 and empty tables give no rows; k beyond the input gives all."""
    by = reduce_order(by, dependencies) if dependencies else by
    if k <= 0:
        return df.limit(0)
    if opts is None:
        opts = Options(mem_rows=budget.rows, mem_bytes=budget.bytes, rungen="adaptive")
    if strategy == "auto":
        strategy = choose(df, k, offset, budget).strategy
    if strategy == "adaptive":
        strategy, opts = "sieve", opts.but(rungen="adaptive")
    need = k + offset
    finish = partial(exact_take, by=by, k=k, offset=offset, ordered=ties != "any")
    if strategy == "queue":
        out = df.orderBy(*by.order())
        out = (out.offset(offset) if offset else out).limit(k)
    elif strategy in ("waves", "pushback"):
        out = finish(run_waves(df, by, need, opts, pushback=strategy == "pushback").keyed)
    elif strategy == "keyscan":
        out = finish(keyscan(df, by, need))
    elif need <= QUEUE_ROWS:
        # survivors go straight into the final queue: one job, nothing is stored in between
        out = finish(rows_of(sieve(df, by, need, opts)))
    else:
        kept = materialise(sieve(df, by, need, opts), "sieve")
        keyed = rows_of(kept)
        if strategy == "sieve":
            last = relational_cutoff(buckets_of(kept, by), by, need).select(*by.columns()).first()
            keyed = keyed.where(by.not_after(tuple(last))) if last else keyed
        out = finish(keyed)
    return with_ties(df, by, need, out) if ties == "with" and not offset else out


def keyscan(df: DataFrame, by: SortSpec, k: int, slack: float = 0.02) -> DataFrame:
    """df's rows at or before a bound that provably covers k rows, with key columns: a sketch over the key columns alone proposes the bound, a count
    confirms it or a larger rank is tried. Reads df's key columns twice; meant for columnar scans. Leading keys that are numbers or times; others (text, binary, boolean) go to the sieve, which filters any key."""
    keyed = by.with_key(df)
    lead, asc = by.directions()[1]
    kind = keyed.schema[lead].dataType.typeName()
    if kind not in ("byte", "short", "integer", "long", "float", "double", "decimal") and not kind.startswith("decimal"):
        return rows_of(sieve(df, by, k, Options(rungen="adaptive")))
    n, before = keyed.agg(F.count("*"), F.count(F.when(F.col("__r0") < 0, 1))).first()
    if n <= k:
        return keyed
    plain = keyed.where("__r0 = 0")
    rank = max(k - before, 1)
    while rank < n:
        share = min(1.0, rank * (1 + slack) / n + slack / 100)
        bound = plain.agg(F.percentile_approx(lead, share if asc else 1 - share, 10_000)).first()[0]
        if bound is None:
            return keyed
        near = F.col(lead) <= F.lit(bound) if asc else F.col(lead) >= F.lit(bound)
        keep = keyed.where((F.col("__r0") < 0) | ((F.col("__r0") == 0) & near))
        if keep.count() >= k:
            return keep
        rank = rank * 2
    return keyed


def topk_per_row(left: DataFrame, right: DataFrame, on: str, by: SortSpec, k: int) -> DataFrame:
    """The k best rows of `right` for each row of `left` with the same `on` (a left row without any is left out)."""
    ranked = right.withColumn("__rank", F.row_number().over(Window.partitionBy(on).orderBy(*by.order()))).where(F.col("__rank") <= k).drop("__rank")
    return left.join(ranked, on)
