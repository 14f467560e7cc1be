"""Merge steps over sorted runs on secondary storage: early end, sharper cutoffs, the choice of runs, and where a merge with an offset may begin."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.model import CutoffModel
from ..functions.spec import Bound, SortSpec
from ..session import materialise
from .sieve import BUCKET, KIND, N, ROW, RUN


@dataclass
class RunInfo:
    """A sorted run: where it is, its rows, first and last keys, and all its buckets (also those a queue has popped)."""

    data: DataFrame
    rows: int
    low: Bound
    high: Bound
    buckets: list[tuple[Bound, int]] = field(default_factory=list)
    made: int = 0


def manifest(sieved: DataFrame, by: SortSpec) -> list[RunInfo]:
    """The runs of a stored sieve result of one partition, from one pass over them: rows, first and last keys, buckets. A few rows for each run reach the driver, however long the runs are."""
    cols, rows = by.columns(), sieved.where(F.col(KIND) == ROW)
    up, down = (F.row_number().over(Window.partitionBy(RUN).orderBy(*order)) for order in (by.key_order(), _reverse(by)))
    ends = rows.select(RUN, *cols, up.alias("__first"), down.alias("__at")).where("__first = 1 or __at = 1").collect()
    count = {r[RUN]: r["__first"] for r in ends if r["__at"] == 1}
    low, high = ({r[RUN]: by.bound(tuple(r[c] for c in cols)) for r in ends if r[which] == 1} for which in ("__first", "__at"))
    runs = {n: RunInfo(rows.where(F.col(RUN) == n), count[n], low[n], high[n], made=n) for n in sorted(count)}
    for *key, n, run in sieved.where(F.col(KIND) == BUCKET).select(*cols, N, RUN).toLocalIterator():
        if run in runs:
            runs[run].buckets.append((by.bound(tuple(key)), n))
    return list(runs.values())


def _reverse(by: SortSpec) -> list:
    return [F.col(c).desc() if asc else F.col(c).asc() for c, asc in by.directions()]


def pick(runs: list[RunInfo], fan_in: int, policy: str) -> list[RunInfo]:
    """lowest: runs with the lowest last keys (the latest ones, as a rule); smallest: runs with the fewest rows."""
    key = (lambda r: (r.high, r.made)) if policy == "lowest" else (lambda r: (r.rows, r.made))
    return sorted(runs, key=key)[:fan_in]


def merge_step(group: list[RunInfo], by: SortSpec, k: int, model: CutoffModel, buckets: int = 50, made: int = 0) -> tuple[RunInfo, int]:
    """One run of the group's first k rows at or before the cutoff, and the rows it has written. Its histogram takes the place of its inputs': the rows are the same ones."""
    data = group[0].data
    for r in group[1:]:
        data = data.unionByName(r.data)
    if model.cutoff is not None:
        data = data.where(by.not_after(model.cutoff.key))
    # the limit's rows are in one partition, in order: their numbers are their places
    run = materialise(data.orderBy(*by.key_order()).limit(k).withColumn("__at", F.monotonically_increasing_id()), "merge")
    n = run.count()
    width = max(1, n // max(2, buckets))
    ends = run.where((F.col("__at") % width == width - 1) | (F.col("__at") == 0) | (F.col("__at") == n - 1)).select("__at", *by.columns()).collect()
    keys = {r["__at"]: by.bound(tuple(r[c] for c in by.columns())) for r in ends}
    own = [(keys[i], width) for i in range(width - 1, n, width)]
    return RunInfo(run.drop("__at"), n, keys[0] if n else group[0].low, keys[n - 1] if n else group[0].high, own, made), n


def merge_all(runs: list[RunInfo], by: SortSpec, k: int, fan_in: int = 4, policy: str = "lowest", buckets: int = 50) -> tuple[DataFrame, dict[str, int]]:
    """Merges until fan_in runs are left, then takes the first k rows. Measures: steps, rows written by steps."""
    steps = written = 0

    def model_of() -> CutoffModel:
        model = CutoffModel(k)
        for r in runs:
            model.merge(r.buckets)
        return model

    model = model_of()
    while len(runs) > fan_in:
        group = pick(runs, fan_in, policy)
        merged, n = merge_step(group, by, k, model, buckets, made=10**9 + steps)
        runs = [r for r in runs if all(r is not g for g in group)] + [merged]
        before, model = model.cutoff, model_of()
        if before is not None and (model.cutoff is None or before < model.cutoff):
            model.cutoff = before  # a cutoff once proven stays
        steps, written = steps + 1, written + n
    data = runs[0].data
    for r in runs[1:]:
        data = data.unionByName(r.data)
    data = data.where(by.not_after(model.cutoff.key)) if model.cutoff is not None else data
    return data.orderBy(*by.key_order()).limit(k).drop(*by.columns(), KIND, RUN, N, "__name"), {"steps": steps, "rows_written": written}


def floor_key(runs: list[RunInfo], offset: int) -> Bound | None:
    """The highest bucket boundary whose rank is `offset` at most, whatever lies inside buckets: every row up to it can be skipped. None if there is none."""
    events = []  # (key, change of the most rows that can be at or before it, is it a boundary?)
    for r in runs:
        ordered = sorted(r.buckets, key=lambda x: x[0])
        size = [n for _, n in ordered] + [r.rows - sum(n for _, n in ordered)]
        events.append((r.low, size[0], False))  # from its first key on, a run's first bucket may be passed
        events += [(at, size[i + 1], True) for i, (at, _) in enumerate(ordered)]  # a bucket is passed: the next one may be
    events.sort(key=lambda e: e[0])
    best, most = None, 0
    for i, (key, more, boundary) in enumerate(events):
        most += more
        if most > offset:
            break
        if i + 1 < len(events) and events[i + 1][0] == key:
            events[i + 1] = (key, events[i + 1][1], boundary or events[i + 1][2])
        elif boundary:
            best = key
    return best


def merge_with_offset(runs: list[RunInfo], by: SortSpec, k: int, offset: int) -> tuple[DataFrame, int]:
    """Rows offset + 1 ... offset + k; runs are read from behind the floor key: the condition on stored key columns lets the scan pass over row groups before it, which are in order within a run. Also the
    rows skipped without being merged."""
    data = runs[0].data
    for r in runs[1:]:
        data = data.unionByName(r.data)
    floor, skipped = floor_key(runs, offset), 0
    if floor is not None:
        passed = by.not_after(floor.key)
        skipped = data.where(passed).count()
        data = data.where(~passed)
    out = data.orderBy(*by.key_order()).offset(offset - skipped).limit(k)
    return out.drop(*by.columns(), KIND, RUN, N, "__name"), skipped
