"""How many rows a bucket of a run's histogram has."""

from __future__ import annotations

from dataclasses import dataclass


class Sizing:
    """width(run_rows, n) is the size of a run's n-th bucket (from 0); 0: no further bucket."""

    def width(self, run_rows: int, n: int) -> int:
        raise NotImplementedError


@dataclass(frozen=True)
class NoBuckets(Sizing):
    def width(self, run_rows: int, n: int) -> int:
        return 0


@dataclass(frozen=True)
class PerRun(Sizing):
    """`buckets` equal parts of a run; the last, open part is not reported. One bucket: the median."""

    buckets: int = 50

    def width(self, run_rows: int, n: int) -> int:
        parts = max(2, self.buckets)
        return max(1, run_rows // parts) if n < parts - 1 else 0


@dataclass(frozen=True)
class MedianOnly(Sizing):
    def width(self, run_rows: int, n: int) -> int:
        return max(1, run_rows // 2) if n == 0 else 0


@dataclass(frozen=True)
class FixedWidth(Sizing):
    rows: int

    def width(self, run_rows: int, n: int) -> int:
        return self.rows


@dataclass(frozen=True)
class EveryKey(Sizing):
    def width(self, run_rows: int, n: int) -> int:
        return 1


@dataclass(frozen=True)
class Tapered(Sizing):
    """Wide buckets first, each `ratio` times as wide as the one before, down to one row: fine where the cutoff is likely to fall."""

    first: float = 0.2
    ratio: float = 0.8

    def width(self, run_rows: int, n: int) -> int:
        return max(1, int(run_rows * self.first * self.ratio**n))


@dataclass(frozen=True)
class PerGroup(Sizing):
    """A width for each group from its expected rows in a run; groups with fewer than min_rows get none."""

    min_rows: int = 2
    buckets: int = 50

    def width(self, run_rows: int, n: int) -> int:
        return max(1, run_rows // self.buckets) if run_rows >= self.min_rows else 0


@dataclass(frozen=True)
class Estimated(Sizing):
    """Bucket sizes known only up to a relative error: reports sizes `error` too large. Only for approximate answers, which may then fall short of k rows."""

    inner: Sizing
    error: float = 0.1

    def width(self, run_rows: int, n: int) -> int:
        return self.inner.width(run_rows, n)

    def reported(self, rows: int) -> int:
        return max(1, round(rows * (1 + self.error)))
