"""Waves over the input: every wave starts with the buckets that earlier waves have committed."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.model import CutoffModel
from ..functions.spec import SortSpec
from ..operators.sieve import KIND, METRIC, N, NAME, ROW, Options, collect_buckets, rows_of, sieve
from ..session import staging_path


@dataclass
class Staged:
    """What waves have kept: sorted runs as Parquet, a folder for each wave, and the model of all of them."""

    path: str
    keyed: DataFrame  # survivors at or before the final cutoff, with key columns
    model: CutoffModel
    waves: int
    measures: dict[str, int] = field(default_factory=dict)


def replayable(df: DataFrame) -> bool:
    """Whether df is projections and filters over one file scan, so that groups of its files can be read by themselves."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    names = [line.strip(" :+-").split(" ")[0] for line in plan.splitlines() if line.strip()]
    return bool(names) and all(n in ("Project", "Filter", "Relation", "RelationV2") for n in names) and sum(n.startswith("Relation") for n in names) == 1


def split_groups(df: DataFrame, growth: float = 2.0, first: int = 1) -> list[list[str]]:
    """df's files in groups that grow: a cutoff is found early, and later waves can be large because little of them is kept. Files alternate between the ends of their order by name, so that a
    table written in key order does not come in that order."""
    names = sorted(re.sub(r"^(\w+):///", r"\1:/", f) for f in df.inputFiles())  # as _metadata.file_path has them
    files, groups, size = [f for pair in zip(names, reversed(names), strict=True) for f in pair], [], float(first)
    files = list(dict.fromkeys(files))
    while files:
        n = max(1, int(size))
        groups.append(files[:n])
        files, size = files[n:], size * growth
    return groups


#: Path of the file that a row is read from; a condition on it prunes files before the scan.
_FILE = "_metadata.file_path"


def run_waves(df: DataFrame, by: SortSpec, k: int, opts: Options = Options(), growth: float = 2.0, pushback: bool = False) -> Staged:
    """Sieves df in waves. Only committed buckets reach the model, so lost or repeated tasks can't count a row twice. pushback: later waves
    get the cutoff alone, as a filter, and not the buckets.

    A wave is df itself with a condition on the file that rows come from, so df's own filters and projections stay and nothing is copied. What isn't filters and projections over one scan
    (a join's result, a stream's batch) is one wave, in which every task has a model of its own. The cutoff is applied as a filter of the raw leading column, which reaches the
    scan, and again inside the task on all keys. Each wave collects its buckets row by row into a model of bounded size."""
    spark = df.sparkSession
    path, model, measures = staging_path(spark, "runs"), CutoffModel(k, opts.model_bytes), {}
    groups = split_groups(df, growth) if replayable(df) else [[]]
    for w, files in enumerate(groups or [[]]):
        batch = df
        if len(groups) > 1:  # the last wave takes all files that no other has, so none can be missed
            batch = df.where(F.col(_FILE).isin(files)) if w < len(groups) - 1 else df.where(~F.col(_FILE).isin([f for g in groups[:-1] for f in g]))
        if model.cutoff is not None:
            batch = batch.where(by.raw_not_after(model.cutoff.key, batch))
        seed = () if pushback or not model.queue else tuple((b.key, n) for b, n in model.buckets())
        kept = sieve(batch, by, k, opts.but(seed=seed))
        if pushback and model.cutoff is not None:
            kept = kept.where((F.col(KIND) != ROW) | by.not_after(model.cutoff.key))
        kept.write.parquet(f"{path}/wave={w}")
        done = spark.read.schema(kept.schema).parquet(f"{path}/wave={w}")
        collect_buckets(done, by, k, model)
        for r in done.where(F.col(KIND) == METRIC).groupBy(NAME).agg(F.sum(N)).collect():
            measures[r[0]] = measures.get(r[0], 0) + r[1]
    keyed = rows_of(spark.read.schema(kept.schema).parquet(*[f"{path}/wave={w}" for w in range(max(1, len(groups)))]))
    if model.cutoff is not None:
        keyed = keyed.where(by.not_after(model.cutoff.key))
    return Staged(path, keyed, model, max(1, len(groups)), measures)
