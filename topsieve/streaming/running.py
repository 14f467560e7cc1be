"""Top-k over streams: running, keyed, windowed."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.model import CutoffModel
from ..functions.spec import SortSpec
from ..operators.finish import exact_take
from ..operators.sieve import Options, collect_buckets, rows_of, sieve


class RunningTopK:
    """The first k rows of an unbounded stream, for foreachBatch. A batch is sieved under the buckets of batches committed before, and its survivors are written
    to a folder of its own, so a batch that comes again replaces itself. Rows never expire: a model's proof needs its rows to stay."""

    def __init__(self, spark: SparkSession, path: str, by: SortSpec, k: int, opts: Options = Options(mem_rows=100_000)):
        self.spark, self.path, self.by, self.k, self.opts = spark, path.rstrip("/"), by, k, opts

    def _fs(self):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        return p, p.getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _batches(self) -> list[int]:
        p, fs = self._fs()
        found = fs.globStatus(self.spark._jvm.org.apache.hadoop.fs.Path(p, "batch=*/_SUCCESS")) or []
        return sorted(int(s.getPath().getParent().getName()[6:]) for s in found)

    def _read(self, batches: list[int]) -> DataFrame:
        return self.spark.read.parquet(*[f"{self.path}/batch={b}" for b in batches])

    def model(self, before: int | None = None) -> CutoffModel:
        model, known = CutoffModel(self.k, self.opts.model_bytes), [b for b in self._batches() if before is None or b < before]
        return collect_buckets(self._read(known), self.by, self.k, model) if known else model

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        model = self.model(batch_id)
        opts = self.opts.but(seed=tuple((b.key, n) for b, n in model.buckets()))
        sieve(batch, self.by, self.k, opts).write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")

    def result(self) -> DataFrame:
        known = self._batches()
        if not known:
            raise ValueError("no batch yet")
        keyed, model = rows_of(self._read(known)), self.model()
        if model.cutoff is not None:
            keyed = keyed.where(self.by.not_after(model.cutoff.key))
        return exact_take(keyed, self.by, self.k)


def keyed_topk(stream: DataFrame, group: str, value: str, k: int) -> DataFrame:
    """Running k largest values of each group (a string) as operator state: emits (group, values) whenever they change. The state is k numbers a group, the smallest
    of which is the cutoff for what follows."""
    import pandas as pd

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        best = json.loads(state.get[0]) if state.exists else []
        before = list(best)
        for pdf in frames:
            values = pdf[value].dropna()
            if len(best) >= k:
                values = values[values > best[-1]]
            best = sorted([*best, *values.nlargest(k).tolist()], reverse=True)[:k]
        state.update((json.dumps(best),))
        if best != before:
            yield pd.DataFrame({group: [key[0]], "values": [best]})

    from pyspark.sql.streaming.state import GroupStateTimeout

    return stream.groupBy(group).applyInPandasWithState(update, f"{group} string, values array<double>", "best string", "update", GroupStateTimeout.NoTimeout)


def windowed(stream: DataFrame, time_col: str, late: str, size: str, slide: str | None = None, unique: list[str] | None = None) -> DataFrame:
    """The stream with its event-time window; late rows are dropped behind the watermark, repeated ones (by `unique`) within it."""
    out = stream.withWatermark(time_col, late)
    out = out.dropDuplicatesWithinWatermark(unique) if unique else out
    return out.withColumn("window", F.window(time_col, size, slide) if slide else F.window(time_col, size))


def window_topk(rows: DataFrame, by: SortSpec, k: int) -> DataFrame:
    """The first k rows of each window; each window has its own order, because rows that leave a window would break a common cutoff's proof."""
    rank = F.row_number().over(Window.partitionBy("window").orderBy(*by.order()))
    return rows.withColumn("__rank", rank).where(F.col("__rank") <= k).drop("__rank")
