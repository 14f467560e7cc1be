"""The cutoff model: buckets of runs in a queue with the last boundary on top."""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field
from typing import Any

#: Bytes that a boundary and its count are taken to need.
ENTRY_BYTES = 48


class _Last:
    """Turns the order round for heapq."""

    __slots__ = ("key",)

    def __init__(self, key):
        self.key = key

    def __lt__(self, other: _Last) -> bool:
        return other.key < self.key


@dataclass
class CutoffModel:
    """A bucket (boundary, rows) says that `rows` distinct retained rows have keys at or before the boundary; no row is in two buckets of a model.

    If the buckets with boundaries up to c cover k rows, the k-th key of the whole input is at or before c, whatever has been dropped: dropped rows lie
    behind an earlier cutoff, and cutoffs never loosen. This holds for every distribution of keys. Keys are any values ordered by `<`."""

    k: int
    most_bytes: int = 1 << 20
    entry_bytes: int = ENTRY_BYTES
    queue: list = field(default_factory=list)
    covered: int = 0
    consolidations: int = 0
    cutoff: Any = None  # None until k rows are covered

    def add(self, boundary, rows: int) -> None:
        if rows <= 0 or (self.cutoff is not None and self.cutoff < boundary):
            return  # can't help: the cutoff is before it
        heapq.heappush(self.queue, (_Last(boundary), rows))
        self.covered += rows
        self._tighten()
        if len(self.queue) * self.entry_bytes > self.most_bytes:
            self.consolidate()

    def _tighten(self) -> None:
        while self.queue and self.covered - self.queue[0][1] >= self.k:
            self.covered -= heapq.heappop(self.queue)[1]
        if self.queue and self.covered >= self.k:
            top = self.queue[0][0].key
            if self.cutoff is None or top < self.cutoff:
                self.cutoff = top

    def consolidate(self) -> None:
        """Makes one bucket of all: the last boundary and the sum of rows."""
        if self.queue:
            self.queue = [(self.queue[0][0], self.covered)]
            self.consolidations += 1

    def eliminates(self, key) -> bool:
        return self.cutoff is not None and self.cutoff < key

    def buckets(self) -> list[tuple[Any, int]]:
        return sorted(((b.key, n) for b, n in self.queue), key=lambda x: x[0])

    def merge(self, buckets) -> None:
        for boundary, rows in buckets:
            self.add(boundary, rows)
