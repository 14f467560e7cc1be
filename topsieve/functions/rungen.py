"""Run generation inside a task: rows that pass the cutoff become sorted runs, whose buckets feed the model."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
import pyarrow.compute as pc

from .model import CutoffModel
from .sizing import Estimated, Sizing
from .spec import SortSpec


@dataclass
class Counters:
    rows_in: int = 0
    dropped_admit: int = 0
    dropped_spill: int = 0
    rows_out: int = 0
    runs: int = 0
    merges: int = 0
    merged_rows: int = 0
    switches: int = 0


@dataclass
class RunWriter:
    """Writes sorted slices as parts of runs: second test, run cap, buckets."""

    by: SortSpec
    model: CutoffModel
    sizing: Sizing
    cap: int
    filter_at: frozenset[str]
    refine: bool
    count: Counters
    most_bytes: int = 1 << 62  # of memory for a run
    buckets: list[tuple[tuple, int, int]] = field(default_factory=list)  # (boundary, rows, run)
    run: int = 0
    written: int = 0
    closed: int = 0
    since: int = 0
    width: int = 0
    expected: int = 0

    def start(self, expected: int) -> None:
        self.run += 1
        self.count.runs += 1
        self.written = self.closed = self.since = 0
        self.expected = expected
        self.width = self.sizing.width(expected, 0)

    def _upto(self, key, low: int, high: int) -> int:
        """Rows of a sorted slice, of its first `high`, that are not behind the cutoff; the first `low` are known not to be."""
        model, bound = self.model, self.by.bound
        if model.cutoff is None or high <= low or not model.eliminates(bound(key(high - 1))):
            return high
        while low < high:
            mid = (low + high) // 2
            if model.eliminates(bound(key(mid))):
                high = mid
            else:
                low = mid + 1
        return low

    def write(self, table: pa.Table) -> pa.Table:
        """The part of a sorted slice that goes to the run."""
        columns = [table.column(c).combine_chunks() for c, _ in self.by.directions()]
        key = lambda i: tuple([c[i].as_py() for c in columns])
        n, test = table.num_rows, "spill" in self.filter_at
        end = min(self._upto(key, 0, n) if test else n, max(0, self.cap - self.written))
        at, pending = 0, []
        while self.width and at + self.width - self.since <= end:
            at += self.width - self.since
            last = key(at - 1)
            rows = self.sizing.reported(self.width) if isinstance(self.sizing, Estimated) else self.width
            self.buckets.append((last, rows, self.run))
            self.closed += 1
            self.since = 0
            if self.refine:
                before = self.model.cutoff
                self.model.add(self.by.bound(last), rows)
                if test and self.model.cutoff is not before:
                    end = self._upto(key, at, end)
            else:
                pending.append((last, rows))
            self.width = self.sizing.width(self.expected, self.closed)
        for last, rows in pending:
            self.model.add(self.by.bound(last), rows)
        self.since += end - at
        self.written += end
        self.count.dropped_spill += n - end
        self.count.rows_out += end
        return table.slice(0, end)


def admit(table: pa.Table, by: SortSpec, model: CutoffModel, count: Counters) -> pa.Table:
    """First test, before rows are buffered."""
    if model.cutoff is None:
        return table
    kept = table.filter(by.arrow_not_after(table, model.cutoff.key))
    count.dropped_admit += table.num_rows - kept.num_rows
    return kept


def load_sort_store(tables: Iterator[pa.Table], by: SortSpec, memory: int, writer: RunWriter) -> Iterator[tuple[int, pa.Table]]:
    """Fills memory, sorts, writes a run; again. Rows are tested as they come, so memory fills with rows that can matter."""
    held, size, width = [], 0, 0

    def store() -> tuple[int, pa.Table]:
        run = by.arrow_sort(pa.concat_tables(held))
        writer.start(run.num_rows)
        return writer.run, writer.write(run)

    for table in tables:
        writer.count.rows_in += table.num_rows
        at = 0
        while at < table.num_rows:
            piece = table.slice(at, memory - size)
            at += piece.num_rows
            if "admit" in writer.filter_at:
                piece = admit(piece, by, writer.model, writer.count)
            if piece.num_rows:
                held.append(piece)
                size += piece.num_rows
                width += piece.nbytes
            if size >= memory or width >= writer.most_bytes:
                yield store()
                held, size, width = [], 0, 0
    if held:
        yield store()


def replacement_selection(tables: Iterator[pa.Table], by: SortSpec, memory: int, writer: RunWriter, steps: int = 8) -> Iterator[tuple[int, pa.Table]]:
    """Replacement selection in slices: when memory is full, the first 1/steps of it goes to the run; rows that come after it but belong before what has
    been written wait for the next run. Runs are about twice the memory on random input, one run if the input is sorted."""
    slice_rows = max(1, memory // steps)
    current: pa.Table | None = None
    later: list[pa.Table] = []
    waiting, last = 0, None

    def emit() -> Iterator[tuple[int, pa.Table]]:
        nonlocal current, later, waiting, last
        if current is None or not current.num_rows:
            if not later:
                return
            current, later, waiting, last = by.arrow_sort(pa.concat_tables(later)), [], 0, None
        if last is None:
            writer.start(2 * memory)
        out, current = current.slice(0, slice_rows), current.slice(slice_rows)
        last = by.key_at(out, out.num_rows - 1)
        yield writer.run, writer.write(out)

    for table in tables:
        writer.count.rows_in += table.num_rows
        at = 0
        while at < table.num_rows:
            room = memory - (current.num_rows if current is not None else 0) - waiting
            if room <= 0:
                yield from emit()
                continue
            piece = table.slice(at, min(room, slice_rows))
            at += piece.num_rows
            if "admit" in writer.filter_at:
                piece = admit(piece, by, writer.model, writer.count)
            if not piece.num_rows:
                continue
            if last is not None:
                early = by.arrow_not_after(piece, last)
                wait, piece = piece.filter(early), piece.filter(pc.invert(early))
                if wait.num_rows:
                    later.append(wait)
                    waiting += wait.num_rows
            if piece.num_rows:
                current = by.arrow_sort(pa.concat_tables([current, piece]) if current is not None else pa.concat_tables([piece]))
    while (current is not None and current.num_rows) or later:
        yield from emit()


def adaptive(k: int, fits: Callable[[pa.Table], bool], after: Callable = load_sort_store) -> Callable:
    """The in-memory queue for as long as it fits, run generation from then on. Nothing is chosen beforehand: the queue holds the first k rows seen, whose last key is the cutoff; when they no longer
    fit (k rows too many, or rows that turn out wide) what is held becomes the first run, and `after` goes on with the input under the cutoff found so far."""

    def generate(tables: Iterator[pa.Table], by: SortSpec, memory: int, writer: RunWriter) -> Iterator[tuple[int, pa.Table]]:
        held, size = [], 0
        for table in tables:
            writer.count.rows_in += table.num_rows
            if "admit" in writer.filter_at:
                table = admit(table, by, writer.model, writer.count)
            if not table.num_rows:
                continue
            held.append(table)
            size += table.num_rows
            now = pa.concat_tables(held)
            if size < 2 * k and fits(now):
                continue
            best = by.arrow_sort(now).slice(0, k)
            writer.count.dropped_admit += now.num_rows - best.num_rows
            held, size = [best], best.num_rows
            if size >= k:
                last = by.bound(by.key_at(best, k - 1))
                if writer.model.cutoff is None or last < writer.model.cutoff:
                    writer.model.cutoff = last
            if not fits(best):
                writer.count.switches += 1
                writer.start(size)
                yield writer.run, writer.write(best)
                yield from after(tables, by, memory, writer)
                return
        if held:
            best = by.arrow_sort(pa.concat_tables(held)).slice(0, k)
            writer.count.dropped_admit += size - best.num_rows
            writer.start(best.num_rows)
            yield writer.run, writer.write(best)

    return generate


class SpilledRun:
    """A sorted run in a file of Spark's spill folder (SPARK_LOCAL_DIRS, as PySpark's own external sorter uses it), read batch by batch; it is gone when the task ends."""

    def __init__(self, schema: pa.Schema, folder: str):
        self.path, self.schema, self.rows = f"{folder}/{uuid.uuid4().hex}.arrow", schema, 0
        self.last = None
        self._writer = pa.ipc.new_stream(self.path, schema)

    def add(self, table: pa.Table) -> None:
        if table.num_rows:
            self.rows += table.num_rows
            self._writer.write_table(table, max_chunksize=BATCH)

    def close(self) -> SpilledRun:
        self._writer.close()
        return self

    def tables(self) -> Iterator[pa.Table]:
        with pa.ipc.open_stream(self.path) as reader:
            for batch in reader:
                yield pa.Table.from_batches([batch])
        os.unlink(self.path)


#: Rows that a merge reads of a run at a time.
BATCH = 4096


def merge_runs(runs: list[SpilledRun], by: SortSpec, most: int | None = None) -> Iterator[pa.Table]:
    """The rows of sorted runs in order, at most `most`. Of every run one batch is in memory: what is not behind the first of the batches' last keys is sorted and passed on."""
    sources = [r.tables() for r in runs]
    heads = [next(s, None) for s in sources]
    given = 0
    while any(h is not None for h in heads) and (most is None or given < most):
        edge = min(by.bound(by.key_at(h, h.num_rows - 1)) for h in heads if h is not None)
        ready = []
        for i, h in enumerate(heads):
            if h is None:
                continue
            n = pc.sum(by.arrow_not_after(h, edge.key)).as_py() or 0  # sorted: they come first
            if n:
                ready.append(h.slice(0, n))
            heads[i] = h.slice(n) if n < h.num_rows else next(sources[i], None)
        out = by.arrow_sort(pa.concat_tables(ready))
        out = out if most is None else out.slice(0, most - given)
        given += out.num_rows
        yield out
    for s in sources:  # what is left of the runs goes with their files
        s.close()
    for r in runs:
        if os.path.exists(r.path):
            os.unlink(r.path)


def early_merge(k: int, fan_in: int, merges: int | None = None, inner: Callable = load_sort_store) -> Callable:
    """Optimised external merge sort: runs go to files; after every fan_in of them a merge step makes one run of their first k rows, whose k-th key is a cutoff. What it writes counts as written again.
    Runs are merged in turn: none a second time before all have been merged once. merges: how many early steps there are at most (none: as many as runs allow)."""

    def generate(tables: Iterator[pa.Table], by: SortSpec, memory: int, writer: RunWriter) -> Iterator[tuple[int, pa.Table]]:
        fresh: list[SpilledRun] = []
        merged: list[SpilledRun] = []
        top = os.environ.get("SPARK_LOCAL_DIRS", "").split(",")[0] or None
        with tempfile.TemporaryDirectory(prefix="topsieve-merge-", dir=top) as folder:

            def step(group: list[SpilledRun]) -> SpilledRun:
                run, last = SpilledRun(group[0].schema, folder), None
                for part in merge_runs(group, by, k):
                    run.add(part)
                    last = part
                writer.count.merges += 1
                writer.count.merged_rows += run.rows
                if run.rows >= k:
                    edge = by.bound(by.key_at(last, last.num_rows - 1))
                    if writer.model.cutoff is None or edge < writer.model.cutoff:
                        writer.model.cutoff = edge
                return run.close()

            for _, table in inner(tables, by, memory, writer):
                run = SpilledRun(table.schema, folder)
                run.add(table)
                fresh.append(run.close())
                if len(fresh) == fan_in and (merges is None or writer.count.merges < merges):
                    merged.append(step(fresh))
                    fresh = []
                    if len(merged) == fan_in and (merges is None or writer.count.merges < merges):
                        merged = [step(merged)]
            rest = [*merged, *fresh]
            while len(rest) > fan_in * fan_in:  # final merges read fan_in runs at a time
                rest = [*rest[fan_in:], step(rest[:fan_in])]
            for part in merge_runs(rest, by, k) if rest else ():
                yield 0, part

    return generate
