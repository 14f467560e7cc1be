"""SimHash near-duplicates: fingerprints, vantage-point trees over Hamming distance, components of linked fingerprints."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import blank_words, fresh, materialise, slices
from .components import component_ids, connected

#: Fingerprints that one shard of the tree should hold; fingerprints the top of the tree is fitted on, for each shard (at best, at least) and in all.
LEAF, SAMPLE_PER_LEAF, SAMPLE_LEAST, SAMPLE_MOST = 1 << 16, 1024, 16, 1 << 20
#: Shards of at most so many fingerprints are compared directly.
DIRECT = 192
_SEED = 42


def shingle_hashes(text: bytes | None, k: int, seed: int = _SEED) -> np.ndarray:
    """XXH64 of every run of k words, repeats included; of the whole sequence if it has fewer words; nothing if it has none."""
    from xxhash import xxh64_intdigest

    words = blank_words(text)
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    if len(words) <= k:
        return np.array([xxh64_intdigest(joined, seed)], np.uint64)
    size = np.fromiter(map(len, words), np.int64, len(words)) + 1
    start = np.cumsum(size) - size
    stop = (start + size - 1)[k - 1 :].tolist()
    return np.array([xxh64_intdigest(joined[a:b], seed) for a, b in zip(start[: len(stop)].tolist(), stop, strict=True)], np.uint64)


def fingerprint(hashes: np.ndarray, words: int = 1) -> list[int]:
    """`words` unsigned 64-bit numbers: a bit is 1 if it is set in over half the hashes. Numbers after the first are of hashes mixed anew."""
    out = []
    for j in range(words):
        h = hashes if j == 0 else _mix(hashes, j)
        total = np.zeros(64, np.int64)
        for at in range(0, len(h), 1 << 15):
            total += np.unpackbits(h[at : at + (1 << 15)].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        bits = (2 * total > len(h)).astype(np.uint8)
        out.append(int(np.packbits(bits, bitorder="little").view("<u8")[0]))
    return out


def _mix(h: np.ndarray, j: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        z = h + np.uint64((0x9E3779B97F4A7C15 * j) & 0xFFFFFFFFFFFFFFFF)
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, words: int = 4) -> DataFrame:
    """One row per input row: id and `fp`, an array of `words` signed 64-bit numbers. Null texts and texts without words have fingerprint zero."""
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType), T.StructField("fp", T.ArrayType(T.LongType(), False))])

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, 1)):
            out = []
            for text in batch.column(1).cast(pa.binary()).to_pylist():
                out.append(fingerprint(shingle_hashes(text, shingle), words))
            flat = np.array(out, np.uint64).reshape(-1).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(len(out) + 1, dtype=np.int32) * words), pa.array(flat))], [id_col, "fp"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hamming distances of rows of 64-bit numbers, broadcast over the leading axes."""
    total = np.bitwise_count(a[..., 0] ^ b[..., 0]).astype(np.int16)
    for j in range(1, a.shape[-1]):
        total += np.bitwise_count(a[..., j] ^ b[..., j])
    return total


@dataclass
class Tree:
    """Top of a vantage-point tree in heap order: node i has children 2i+1 (inside the threshold) and 2i+2; shards are the last level."""

    vantage: np.ndarray
    threshold: np.ndarray
    depth: int

    @classmethod
    def fit(cls, sample: np.ndarray, depth: int) -> Tree:
        inner = (1 << depth) - 1
        vantage, threshold = np.zeros((inner, sample.shape[1]), np.uint64), np.full(inner, 32 * sample.shape[1], np.int64)
        groups = {0: sample}
        for node in range(inner):
            own = groups.pop(node, sample[:0])
            if len(own):
                vantage[node] = own[0]
                d = distance(own, own[0])
                threshold[node] = _split(d)
                inside = d <= threshold[node]
                groups[2 * node + 1], groups[2 * node + 2] = own[inside], own[~inside]
        return cls(vantage, threshold, depth)

    def route(self, fp: np.ndarray, margin: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, shard, home): every fingerprint's own shard, and the shards it must ask. Of two fingerprints that a threshold parts, the inner one asks the outer one's side, if
        a ball of `margin` around it reaches there (the triangle bound); so each pair meets once. A guest goes wherever its ball reaches."""
        row, node, home = np.arange(len(fp)), np.zeros(len(fp), np.int64), np.ones(len(fp), bool)
        for _ in range(self.depth):
            d = distance(fp[row], self.vantage[node]).astype(np.int64)
            t = self.threshold[node]
            left, right = np.where(home, d, d - margin) <= t, d + margin > t
            row, node, home = (np.concatenate([x[left], y[right]]) for x, y in ((row, row), (2 * node + 1, 2 * node + 2), (home, home & (d > t))))
        return row, node - ((1 << self.depth) - 1), home


def _split(d: np.ndarray) -> int:
    """A threshold that parts the distances as evenly as can be, with something on either side if they differ."""
    t = int(np.median(d))
    return t if t < d.max() else max(int(d.min()), t - 1)


def links(fp: np.ndarray, home: np.ndarray, radius: int, margin: int) -> np.ndarray:
    """The smallest row index that each row is linked to within a shard, over chains; pairs need one row at home. Prunes by a tree of its own."""
    label = np.arange(len(fp))

    def unite(a: np.ndarray, b: np.ndarray) -> None:
        nonlocal label
        while True:
            x, y = label[a], label[b]
            differ = x != y
            if not differ.any():
                return
            a, b = a[differ], b[differ]
            x, y = x[differ], y[differ]
            np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
            while not np.array_equal(label, up := label[label]):
                label = up

    stack = [(np.flatnonzero(home), np.flatnonzero(~home), 0)]
    while stack:
        own, guests, level = stack.pop()
        if not len(own):
            continue
        if len(own) > DIRECT and level < 40:
            vantage = fp[own[len(own) // 2]]
            d_own, d_guests = distance(fp[own], vantage), distance(fp[guests], vantage)
            t = _split(d_own)
            inside = d_own <= t
            inner, outer = own[inside], own[~inside]
            near = guests[d_guests - margin <= t]
            far = np.concatenate([guests[d_guests + margin > t], own[inside & (d_own + margin > t)]])
            # deeper only where the halves together compare less than the whole
            cost = len(inner) * (len(inner) + len(near)) + len(outer) * (len(outer) + len(far))
            if len(inner) and len(outer) and cost < 0.95 * len(own) * (len(own) + len(guests)):
                stack += [(inner, near, level + 1), (outer, far, level + 1)]
                continue
        asks = np.concatenate([own, guests])
        step = max(1, (1 << 20) // len(own))
        for at in range(0, len(asks), step):
            some = asks[at : at + step]
            i, j = np.nonzero(distance(fp[some][:, None, :], fp[own][None, :, :]) <= radius)
            unite(some[i], own[j])
    return label


def linked(nodes: DataFrame, radius: int, margin: int | None = None, words: int = 1, leaf: int = LEAF) -> DataFrame:
    """Edges (a, b) between nodes whose fingerprints differ in at most `radius` bits, as a star for each group linked within a shard: chains of edges join
    exactly what chains of links join if margin (default: radius) is not less than the radius.

    nodes: node long (unique) and fp array<long> (unique). The tree's top is fitted on a sample of bounded size (the fingerprints
    with the smallest hashes) and only says where rows go; every row is searched. A shard too large splits again inside its task."""
    margin = radius if margin is None else margin
    spark = nodes.sparkSession
    shards = max(1, -(-nodes.count() // leaf))
    depth = min((shards - 1).bit_length(), (SAMPLE_MOST // SAMPLE_LEAST).bit_length() - 1)
    sample = nodes.orderBy(F.xxhash64("fp"), "node").limit(min(SAMPLE_PER_LEAF << depth, SAMPLE_MOST)).select("fp").toArrow() if depth else None
    flat = np.zeros((0, words), np.uint64) if sample is None else sample.column(0).combine_chunks().flatten().to_numpy().view(np.uint64).reshape(-1, words)
    tree = spark.sparkContext.broadcast(Tree.fit(flat, depth))

    def route(batches):
        for batch in batches:
            if batch.num_rows:
                fp = batch.column(1).flatten().to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, words)
                row, shard, home = tree.value.route(fp, margin)
                yield pa.RecordBatch.from_arrays([pa.array(shard), batch.column(0).take(pa.array(row)), batch.column(1).take(pa.array(row)), pa.array(home)], ["shard", "node", "fp", "home"])

    def search(table: pa.Table) -> pa.Table:
        node = table.column("node").to_numpy()
        fp = table.column("fp").combine_chunks().flatten().to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, words)
        label = links(fp, table.column("home").to_numpy(zero_copy_only=False), radius, margin)
        moved = label != np.arange(len(label))
        return pa.table({"a": node[moved], "b": node[label[moved]]})

    return nodes.select("node", "fp").mapInArrow(route, "shard long, node long, fp array<long>, home boolean").groupBy("shard").applyInArrow(search, "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, words: int = 4, radius: int = 44, margin: int | None = None, leaf: int = LEAF) -> DataFrame:
    """One row per input row: id, fp (array<long>) and component_id, the smallest id whose fingerprint can be reached over links.

    Decides by fingerprints alone: at the defaults (five-word shingles, 256 bits, at most 44 differing bits) sets of Jaccard similarity 0.8 are not always linked and
    less similar ones sometimes are; deduplicate() decides by the sets themselves. With margin=None (default) routing is exact; a smaller margin than the radius loses links. Copies have one fingerprint and are joined before anything is compared. Null texts
    and texts without words share fingerprint zero. A null id gets its group's component; a group of null ids alone has a null component."""
    prints = materialise(fingerprints(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), "id", "text", shingle, words).withColumn("node", F.col("fp")[0] if words == 1 else F.xxhash64("fp")), "simhash")
    nodes = materialise(prints.groupBy("node").agg(F.min("id").alias("low"), F.min("fp").alias("fp")), "simhash")
    groups = connected(linked(nodes, radius, margin, words, leaf))
    return prints.join(component_ids(nodes, groups), "node").select(F.col("id").alias(id_col), "fp", "component_id")


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The documents, with all their columns, that have the smallest id of their group of near duplicates: SimHash neighbours and all other pairs of enough exact Jaccard similarity; of rows that share that
    id, one. Rows without id can't be told apart in groups and stay. Options as for jaccard.near_copies().

    Only texts that may go are shuffled: a bitmap over the hashes of the ids to drop, of bounded size and broadcast, lets the others pass where they are read; its false hits are settled by the exact join."""
    from .jaccard import near_copies

    named = docs.where(F.col(id_col).isNotNull())
    groups = near_copies(named, id_col, text_col, **options)
    per_id = groups.groupBy(F.col(id_col).alias("id")).agg(F.count("*").alias("n"), F.min("component_id").alias("component_id"))
    some = materialise(per_id.where((F.col("id") != F.col("component_id")) | (F.col("n") > 1)).select("id", (F.col("id") == F.col("component_id")).alias("stays")), "simhash")
    n = some.count()
    if not n:
        return docs
    bits = min(1 << 28, max(1 << 16, 1 << (8 * n).bit_length()))
    bit = F.pmod(F.xxhash64("id"), F.lit(bits))
    bitmap = some.select(bit.alias("bit")).groupBy(F.floor(F.col("bit") / 64).alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(bit % 64 as int)))").alias("bits"))
    word, mask, at = (fresh(docs.columns, c) for c in ("word", "bits", "bit"))
    marked = docs.withColumn(at, F.pmod(F.xxhash64(id_col), F.lit(bits))).join(F.broadcast(bitmap.toDF(word, mask)), F.col(word) == F.floor(F.col(at) / 64), "left")
    hit = F.col(id_col).isNotNull() & F.coalesce(F.expr(f"shiftright(`{mask}`, cast(`{at}` % 64 as int)) & 1L") == 1, F.lit(False))
    drop, stay = (some.where(c).select(F.col("id").alias(at)) for c in ("not stays", "stays"))
    may_go = marked.where(hit).select(docs.columns)
    kept = may_go.join(drop, F.col(id_col) == F.col(at), "left_anti")
    if stay.limit(1).count():
        kept = kept.dropDuplicates([id_col])
    return marked.where(~hit).select(docs.columns).unionByName(kept)
