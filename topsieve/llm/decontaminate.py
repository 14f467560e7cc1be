"""Benchmark decontamination with suffix arrays over shards of the training text."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import alnum_words, slices

#: Words of a window; words of training text in one suffix array; bytes of benchmark text that one broadcast holds.
WINDOW, SHARD_WORDS, BLOCK_BYTES = 10, 1 << 18, 16 << 20


@dataclass
class TestBlock:
    """Items of the benchmark as one array of word numbers. A suffix stands for a window's start."""

    vocabulary: dict[bytes, int]
    words: np.ndarray  # all items, one after the other
    suffix: np.ndarray  # places where windows start
    length: np.ndarray  # words of the window that starts there
    room: np.ndarray  # words from there to the item's end
    item: np.ndarray  # number of the item
    item_ids: list

    @classmethod
    def of(cls, items: list[tuple[object, bytes | None]], window: int = WINDOW) -> TestBlock:
        found = [(key, w) for key, text in items if (w := alnum_words(text))]
        # numbers follow the order of the words, so that suffixes are in lexicographic order
        vocabulary = {w: i for i, w in enumerate(sorted({x for _, w in found for x in w}))}
        flat, suffix, length, room, item, at = [], [], [], [], [], 0
        for number, (_, words) in enumerate(found):
            flat += [vocabulary[w] for w in words]
            for i in range(max(1, len(words) - window + 1)):
                suffix.append(at + i)
                length.append(min(window, len(words)))
                room.append(len(words) - i)
                item.append(number)
            at += len(words)
        as_int = lambda x: np.array(x, np.int64)
        return cls(vocabulary, np.array(flat, np.int32), as_int(suffix), as_int(length), as_int(room), as_int(item), [key for key, _ in found])


def suffix_array(words: np.ndarray, ends: np.ndarray, least: int, depth: int) -> np.ndarray:
    """Starts of suffixes in the order of their first `depth` words; words of -1 are unknown to the benchmark. Suffixes that begin with
    fewer than `least` known words can't match a window and are left out. ends: for each place the end of its document."""
    n = len(words)
    known = words >= 0
    # words until the next unknown one or the document's end, from each place
    stop = np.where(known, n, np.arange(n))
    stop = np.minimum(np.minimum.accumulate(stop[::-1])[::-1], ends)
    starts = np.flatnonzero(stop - np.arange(n) >= least)
    if not len(starts):
        return starts
    span = stop[starts] - starts
    keys = [np.where(span > j, words[np.minimum(starts + j, n - 1)], -1) for j in range(depth)]
    return starts[np.lexsort(keys[::-1])]


def _compare(words, ends, at, block: TestBlock, query) -> np.ndarray:
    """Sign of (training suffix - window) on the window's words, for pairs of places."""
    sign = np.zeros(len(at), np.int8)
    live = np.arange(len(at))
    for j in range(int(block.length[query].max(initial=0))):
        live = live[block.length[query[live]] > j]
        if not len(live):
            break
        a = at[live] + j
        own = np.where(a < ends[at[live]], words[np.minimum(a, len(words) - 1)], -1)
        other = block.words[block.suffix[query[live]] + j]
        d = np.sign(own - other).astype(np.int8)
        sign[live] = d
        live = live[d == 0]
    return sign


def search(words: np.ndarray, ends: np.ndarray, order: np.ndarray, block: TestBlock) -> tuple[np.ndarray, np.ndarray]:
    """Binary search of every test window in the suffix array: the range [low, high) of suffixes that begin with it."""
    m = len(block.suffix)
    bounds = []
    for upper in (False, True):
        low, high = np.zeros(m, np.int64), np.full(m, len(order), np.int64)
        while True:
            open_ = np.flatnonzero(low < high)
            if not len(open_):
                break
            mid = (low[open_] + high[open_]) // 2
            sign = _compare(words, ends, order[mid], block, open_)
            right = sign <= 0 if upper else sign < 0
            low[open_[right]] = mid[right] + 1
            high[open_[~right]] = mid[~right]
        bounds.append(low)
    return bounds[0], bounds[1]


def longest(words, ends, at, block: TestBlock, query) -> np.ndarray:
    """Words that the training text from `at` and the test suffix share, to the end of either."""
    size = np.zeros(len(at), np.int64)
    live = np.arange(len(at))
    while len(live):
        j = size[live]
        fits = (at[live] + j < ends[at[live]]) & (j < block.room[query[live]])
        live, j = live[fits], j[fits]
        same = words[at[live] + j] == block.words[block.suffix[query[live]] + j]
        live = live[same]
        size[live] += 1
    return size


def _shards(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[tuple[list, list]]:
    """Rows as (row number in the shard -> key, words), in shards of about `most` words; a document is never cut."""
    keys, texts, size = [], [], 0
    for batch in (part for whole in batches for part in slices(whole, 1)):
        for key, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist(), strict=True):
            words = alnum_words(text)
            keys.append(key)
            texts.append(words)
            size += len(words)
            if size >= most:
                yield keys, texts
                keys, texts, size = [], [], 0
    if keys:
        yield keys, texts


def _matches(texts: list, block: TestBlock):
    """All places of windows in a shard: (row, word in the row, window)."""
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    first = np.concatenate([[0], np.cumsum(lengths)])
    get = block.vocabulary.get
    words = np.fromiter(map(get, chain.from_iterable(texts), repeat(-1)), np.int32, int(first[-1]))
    ends = np.repeat(first[1:], lengths)
    row = np.repeat(np.arange(len(texts)), lengths)
    nothing = np.zeros(0, np.int64)
    if not len(words) or not len(block.suffix):
        return words, ends, row, first, nothing, nothing
    order = suffix_array(words, ends, int(block.length.min()), int(block.length.max()))
    if not len(order):
        return words, ends, row, first, nothing, nothing
    low, high = search(words, ends, order, block)
    count = high - low
    query = np.repeat(np.arange(len(count)), count)
    within = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
    return words, ends, row, first, order[np.repeat(low, count) + within], query


def test_blocks(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> list[TestBlock]:
    """The benchmark in blocks of at most block_bytes of text (or one item), read row by row: no broadcast is larger, however large it is."""
    blocks, items, size = [], [], 0
    for key, text in benchmark.select(id_col, F.col(text_col).cast("binary")).toLocalIterator():
        items.append((key, bytes(text) if text is not None else None))
        size += len(text or b"")
        if size >= block_bytes:
            blocks.append(TestBlock.of(items, window))
            items, size = [], 0
    return blocks + ([TestBlock.of(items, window)] if items or not blocks else [])


def _profile(texts: list, shared: list) -> tuple[np.ndarray, np.ndarray, list[set]]:
    """Of each document of a shard: words, words hit, items."""
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    first = np.concatenate([[0], np.cumsum(lengths)])
    depth = np.zeros(int(first[-1]) + 1, np.int64)
    items: list[set] = [set() for _ in texts]
    for held in shared:
        block = held.value
        _, _, row, _, at, query = _matches(texts, block)
        np.add.at(depth, at, 1)
        np.add.at(depth, at + block.length[query], -1)
        for r, i in np.unique(np.stack([row[at], block.item[query]]), axis=1).T.tolist():
            items[r].add(block.item_ids[i])
        if len(shared) > 1:
            held.__dict__.pop("_value", None)  # one block at a time in a worker's memory
    hit = np.concatenate([[0], np.cumsum(np.cumsum(depth)[:-1] > 0)])
    return lengths, hit[first[1:]] - hit[first[:-1]], items


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, shard_words: int = SHARD_WORDS, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document row: id, n_words, n_hit (words inside any occurrence of a benchmark window), n_items, items_sha256, item_ids.

    A window is `window` consecutive words of an item; an item of fewer words is one window, an item without words has none. Null and empty
    texts have no words. Ties and repeated rows or items each count for themselves (a repeated item id counts once). Every task packs its rows into shards of
    about shard_words words, sorts the shard's suffixes, and binary-searches every test window. With several benchmark blocks the
    blocks are searched one after the other in the same task, each from a broadcast of bounded size; hits are merged in the task, so no shuffle is needed."""
    sc = docs.sparkSession.sparkContext
    shared = [sc.broadcast(b) for b in test_blocks(benchmark, item_col, item_text, window, block_bytes)]
    kind, item_kind = docs.schema[id_col].dataType, benchmark.schema[item_col].dataType
    schema = T.StructType([T.StructField(id_col, kind), T.StructField("n_words", T.LongType()), T.StructField("n_hit", T.LongType()), T.StructField("n_items", T.LongType()), T.StructField("items_sha256", T.StringType()), T.StructField("item_ids", T.ArrayType(item_kind))])

    def run(batches):
        for keys, texts in _shards(batches, shard_words):
            lengths, per, items = _profile(texts, shared)
            ordered = [sorted(s - {None}, key=str) for s in items]
            digest = [hashlib.sha256(",".join(map(str, s)).encode()).hexdigest() for s in ordered]
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(lengths), pa.array(per), pa.array([len(s) for s in ordered], pa.int64()), pa.array(digest), pa.array(ordered)], schema=_arrow(schema))

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def _arrow(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def longest_matches(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, shard_words: int = SHARD_WORDS, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Every maximal verbatim match of a test suffix: id, item, item_word, doc_word and n_words (matches that continue one begun a word earlier
    are left out). Same rules as contamination()."""
    sc = docs.sparkSession.sparkContext
    shared = [sc.broadcast(b) for b in test_blocks(benchmark, item_col, item_text, window, block_bytes)]
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField(item_col, benchmark.schema[item_col].dataType), T.StructField("item_word", T.LongType()), T.StructField("doc_word", T.LongType()), T.StructField("n_words", T.LongType())])

    def run(batches):
        for keys, texts in _shards(batches, shard_words):
            for held in shared:
                block = held.value
                words, ends, row, first, at, query = _matches(texts, block)
                begin = np.searchsorted(block.item, block.item[query])
                place = query - begin
                before = (place > 0) & (at > first[row[at]])
                before &= words[np.maximum(at - 1, 0)] == block.words[np.maximum(block.suffix[query] - 1, 0)]
                at, query, place = at[~before], query[~before], place[~before]
                size = longest(words, ends, at, block, query)
                yield pa.RecordBatch.from_arrays([pa.array([keys[r] for r in row[at]]), pa.array([block.item_ids[i] for i in block.item[query]]), pa.array(place), pa.array(at - first[row[at]]), pa.array(size)], schema=_arrow(schema))

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def decontaminate(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", window: int = WINDOW, shard_words: int = SHARD_WORDS, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The documents in which no benchmark window occurs, with all their columns; each row is judged by its own text (null and empty texts stay).
    Rows are filtered where they are read: nothing is shuffled or joined."""
    sc = docs.sparkSession.sparkContext
    shared = [sc.broadcast(b) for b in test_blocks(benchmark, item_col, item_text, window, block_bytes)]
    place = docs.columns.index(text_col)

    def run(batches):
        held, texts, size = [], [], 0

        def clean():
            keep = _profile(texts, shared)[1] == 0
            at = 0
            for batch in held:
                mask = pa.array(keep[at : at + batch.num_rows])
                at += batch.num_rows
                yield batch.filter(mask)

        for batch in (part for whole in batches for part in slices(whole, place)):
            found = [alnum_words(t) for t in batch.column(place).cast(pa.binary()).to_pylist()]
            held.append(batch)
            texts += found
            size += sum(map(len, found))
            if size >= shard_words:
                yield from clean()
                held, texts, size = [], [], 0
        if held:
            yield from clean()

    return docs.mapInArrow(run, docs.schema)
