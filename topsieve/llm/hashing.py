"""Hashes of all words of many texts at once, in whole arrays of bytes: a word's hash is a difference of running sums, so no word becomes a Python object."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np

#: Bytes of text that are looked at together.
GROUP = 1 << 19
_BASE, _MIX, _MIX2 = 0x9E3779B97F4A7C15, np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)
#: Words between ASCII white space (space and \x09-\x0D); the byte 0 parts texts and never comes from one, see clean().
BLANKS = np.array([0 if c in (0x20, 0) or 0x09 <= c <= 0x0D else 1 for c in range(256)], np.uint8)
_WHITE = (b" ", b"\t", b"\n", b"\x0b", b"\x0c", b"\r")


@lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number and of its inverse, modulo 2^64."""

    def of(base: int) -> np.ndarray:
        out = np.full(n + 1, base, np.uint64)
        out[0] = 1
        return np.cumprod(out, dtype=np.uint64)

    return of(_BASE), of(pow(_BASE, -1, 1 << 64))


def spread(h: np.ndarray) -> np.ndarray:
    """64 bits, each of which depends on all bits of a hash."""
    h = (h ^ (h >> np.uint64(29))) * _MIX
    h = (h ^ (h >> np.uint64(32))) * _MIX2
    return h ^ (h >> np.uint64(31))


def distinct(values: np.ndarray) -> np.ndarray:
    """Ascending, each once; by sorting, which NumPy does faster than by hashing."""
    values = np.sort(values)
    return values[np.concatenate([[True], values[1:] != values[:-1]])] if len(values) else values


def segments(texts: list[bytes | None], most: int | None = None) -> Iterator[list[tuple[int, bytes]]]:
    """(row, bytes) in groups of about `most` bytes (default GROUP); longer texts are cut behind white space, the same way wherever they stand."""
    most = most or GROUP
    held, size = [], 0
    for row, data in enumerate(texts):
        at, n = 0, len(data or b"")
        while at < n:
            end = n
            if n - at > most:
                before = max(data.rfind(w, at, at + most) for w in _WHITE)
                after = min((x for w in _WHITE if (x := data.find(w, at + most)) >= 0), default=n - 1) if before < 0 else before
                end = after + 1
            if held and size + end - at > most:
                yield held
                held, size = [], 0
            held.append((row, data[at:end]))
            size += end - at
            at = end
    if held:
        yield held


class Words:
    """The words of a group of segments, in order: row, kind, hash, and hashes of their first n bytes. kinds: a number for each byte; 0 parts words, as does a change from one kind to another."""

    def __init__(self, group: list[tuple[int, bytes]], kinds: np.ndarray):
        data = np.frombuffer(b"\0".join([x for _, x in group]) + b"\0", np.uint8)
        up, self._down = (p[: len(data) + 1] for p in _powers(max(2 * GROUP, 1 << len(data).bit_length())))
        kind = kinds[data]
        start = np.concatenate([[0], np.flatnonzero(kind[1:] != kind[:-1]) + 1])
        end = np.append(start[1:], len(data))
        real = kind[start] > 0
        self.start, end = start[real], end[real]
        self.size = end - self.start
        self._sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(data * up[:-1], dtype=np.uint64)])
        first = np.cumsum([0, *(len(x) + 1 for _, x in group[:-1])])
        self.row = np.array([r for r, _ in group], np.int64)[np.searchsorted(first, self.start, "right") - 1]
        self.kind = kind[self.start]
        self.hash = (self._sums[end] - self._sums[self.start]) * self._down[self.start]

    def beginnings(self, at: np.ndarray, n: int) -> np.ndarray:
        """Hashes of the first n bytes of the words at these places."""
        start = self.start[at]
        return (self._sums[start + n] - self._sums[start]) * self._down[start]


def clean(text: bytes | None) -> bytes | None:
    """A text without the byte 0, which would part words: it becomes \\x01."""
    return text.replace(b"\0", b"\x01") if text and b"\0" in text else text


def shingles(texts: list[bytes | None], k: int) -> list[np.ndarray]:
    """For each text the hashes of its runs of k words (A-Z lower-cased), ascending, each once; of the whole sequence if it has fewer words; nothing if it has none."""
    rows, hashes = [], []
    for group in segments([clean(t.lower()) if t else None for t in texts]):
        words = Words(group, BLANKS)
        rows.append(words.row)
        hashes.append(spread(words.hash + words.size.astype(np.uint64)))
    if not rows:
        return [np.zeros(0, np.uint64) for _ in texts]
    row, h = np.concatenate(rows), np.concatenate(hashes)
    count = np.bincount(row, minlength=len(texts))
    stop = np.cumsum(count)
    runs = np.zeros(max(len(h) - k + 1, 0), np.uint64)
    for j in range(k):
        runs = runs * np.uint64(_BASE) + h[j : j + len(runs)]
    runs = spread(runs)
    out = []
    for a, b in zip((stop - count).tolist(), stop.tolist(), strict=True):
        if b - a > k - 1:
            out.append(distinct(runs[a : b - k + 1]))
        elif b > a:
            few = np.array([b - a], np.uint64)
            for x in h[a:b]:
                few = spread(few * np.uint64(_BASE) + x)
            out.append(few)
        else:
            out.append(np.zeros(0, np.uint64))
    return out
