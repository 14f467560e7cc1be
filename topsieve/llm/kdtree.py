"""Exact top-k inner products with one KD-tree per shard of candidates."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, staging_path

#: Vectors of a shard's tree and of a leaf; bytes of query vectors in one broadcast.
SHARD, LEAF, BLOCK_BYTES = 16384, 128, 32 << 20


class KDTree:
    """Median splits along the widest axis; every node has a tight bounding box. Node i holds vectors[begin[i]:end[i]]; its children are left[i] and left[i] + 1, or it is a leaf (-1)."""

    def __init__(self, ids: np.ndarray, rows: np.ndarray, vectors: np.ndarray, leaf: int = LEAF):
        order = np.arange(len(ids))
        self.begin, self.end, self.left, low, high = [0], [len(ids)], [-1], [], []
        node = 0
        while node < len(self.begin):
            a, b = self.begin[node], self.end[node]
            own = vectors[order[a:b]]
            low.append(own.min(axis=0))
            high.append(own.max(axis=0))
            axis = int(np.argmax(high[-1] - low[-1]))
            if b - a > leaf and high[-1][axis] > low[-1][axis]:
                mid = (b - a) // 2
                order[a:b] = order[a:b][np.argpartition(own[:, axis], mid)]
                self.left[node] = len(self.begin)
                self.begin += [a, a + mid]
                self.end += [a + mid, b]
                self.left += [-1, -1]
            node += 1
        self.ids, self.rows, self.vectors = ids[order], rows[order], vectors[order]
        self.low, self.high = np.array(low), np.array(high)

    def bound(self, node: int, queries: np.ndarray) -> np.ndarray:
        """The most that the inner product of each query with any point of the node's box can be."""
        return np.maximum(queries, 0) @ self.high[node] + np.minimum(queries, 0) @ self.low[node]


class Best:
    """The k best of every query so far: scores fall, ties by id."""

    def __init__(self, n: int, k: int):
        self.k, self.score, self.ids = k, np.full((n, k), -np.inf), np.full((n, k), np.iinfo(np.int64).max)

    def kth(self) -> np.ndarray:
        return self.score[:, -1]

    def add(self, rows: np.ndarray, ids: np.ndarray, scores: np.ndarray) -> None:
        """rows: queries; scores[i, j] of candidate ids[j]; -inf for none."""
        if len(ids) > 4 * self.k:  # keeps all that tie with the k-th
            edge = np.partition(scores, len(ids) - self.k, axis=1)[:, len(ids) - self.k]
            keep = ((scores >= edge[:, None]) & (scores > -np.inf)).any(axis=0)
            ids, scores = ids[keep], scores[:, keep]
        all_ids = np.concatenate([self.ids[rows], np.broadcast_to(ids, (len(rows), len(ids)))], axis=1)
        all_scores = np.concatenate([self.score[rows], scores], axis=1)
        top = np.lexsort((all_ids, -all_scores), axis=1)[:, : self.k]
        self.ids[rows], self.score[rows] = np.take_along_axis(all_ids, top, 1), np.take_along_axis(all_scores, top, 1)


def search(tree: KDTree, query_rows: np.ndarray, queries: np.ndarray, best: Best) -> None:
    """Best-first from the root: of the nodes that wait, the one with the highest bound is next, with all queries that wait there. A query whose k-th score is above the node's bound for it is left out; at a leaf
    the others are scored together, which raises their k-th scores for all that still waits; else both children wait, each with its own bounds."""
    start = tree.bound(0, queries)
    waiting = [(-float(start.max()), 0, 0, np.arange(len(queries)), start)] if len(queries) else []
    number = 0
    while waiting:
        _, _, node, rows, bound = heapq.heappop(waiting)
        open_ = bound >= best.kth()[rows]
        rows = rows[open_]
        if not len(rows):
            continue
        if tree.left[node] >= 0:
            for child in (tree.left[node], tree.left[node] + 1):
                bound = tree.bound(child, queries[rows])
                near = bound >= best.kth()[rows]
                if near.any():
                    number += 1
                    heapq.heappush(waiting, (-float(bound[near].max()), number, child, rows[near], bound[near]))
            continue
        a, b = tree.begin[node], tree.end[node]
        scores = queries[rows] @ tree.vectors[a:b].T
        scores = np.where(tree.rows[None, a:b] == query_rows[rows, None], -np.inf, scores)
        useful = (scores >= best.kth()[rows, None]).any(axis=1) & (scores > -np.inf).any(axis=1)
        if useful.any():
            best.add(rows[useful], tree.ids[a:b], scores[useful])


def scaled(vectors: DataFrame, id_col: str, vec_col: str, scale: float) -> DataFrame:
    """(id, v): floor(scale * x) of every component as a double; rows without id, null vectors and vectors with null or non-finite components are left out."""
    x = F.col(vec_col)
    good = F.col(id_col).isNotNull() & x.isNotNull() & F.forall(x, lambda c: F.coalesce(c.isNotNull() & ~F.isnan(c) & (F.abs(c) < F.lit(float("inf"))), F.lit(False)))
    whole = F.transform(x, lambda c: F.floor(c.cast("double") * F.lit(float(scale))).cast("double"))
    return vectors.where(good).select(F.col(id_col).cast("long").alias("id"), whole.alias("v"))


def _by_length(ids: np.ndarray, rows: np.ndarray, lists: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    size = np.diff(lists.offsets.to_numpy())
    flat = lists.flatten().to_numpy(zero_copy_only=False)
    start = np.cumsum(size) - size
    for n in np.unique(size):
        at = np.flatnonzero(size == n)
        yield int(n), ids[at], rows[at], flat[start[at][:, None] + np.arange(n)]


def _column(batches, name: str) -> pa.Array:
    return pa.concat_arrays([b.column(name) for b in batches])


def top_k(vectors: DataFrame, is_query, k: int = 5, id_col: str = "vec_id", vec_col: str = "embedding", scale: float = 256.0, shard: int = SHARD, leaf: int = LEAF, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's k highest inner products with all other rows (all, if fewer), ties to the smaller id.

    is_query: a condition on `id`; every such row is a query of its own, also where an id is repeated. Vectors are floored after scaling, so that scores are whole numbers; queries meet only vectors of their own
    length. A repeated row is one candidate for each copy; a query doesn't meet its own row, but its copies. Rows that hold nulls or non-finite numbers take no part.

    Queries are taken in blocks of about block_bytes, dealt by a hash of their row: a block is fetched as Arrow columns, broadcast, and searched against all rows before the next is fetched, so the driver and each
    task hold one block. Each task builds a tree for every `shard` candidates and hands the k-th scores on from tree to tree. k rows for each query and task are shuffled."""
    spark = vectors.sparkSession
    rows = materialise(scaled(vectors, id_col, vec_col, scale).withColumn("row", F.monotonically_increasing_id()), "kdtree")
    queries = rows.where(is_query)
    size = queries.agg(F.sum(8 * F.size("v") + 16)).first()[0] or 0
    blocks = max(1, -(-size // block_bytes))
    kinds, found = "query_id long, query_row long, vec_id long, score long", None
    for block in range(blocks):
        part = queries.where(F.pmod(F.xxhash64("row"), F.lit(blocks)) == block) if blocks > 1 else queries
        held = part.toArrow().combine_chunks().to_batches()
        own = {n: (i, r, v) for b in held for n, i, r, v in _by_length(b.column("id").to_numpy(), b.column("row").to_numpy(), b.column("v"))}
        shared = spark.sparkContext.broadcast(own)

        def run(batches, shared=shared):
            best = {n: Best(len(ids), k) for n, (ids, _, _) in shared.value.items()}

            def visit(held):
                for n, ids, at, v in _by_length(_column(held, "id").to_numpy(), _column(held, "row").to_numpy(), _column(held, "v")):
                    if n in best:
                        _, query_rows, q = shared.value[n]
                        _check(v, q)
                        search(KDTree(ids, at, v, leaf), query_rows, q, best[n])

            held, size = [], 0
            for batch in batches:
                if batch.num_rows:
                    held.append(batch)
                    size += batch.num_rows
                    if size >= shard:
                        visit(held)
                        held, size = [], 0
            if held:
                visit(held)
            for n, b in best.items():
                i, j = np.nonzero(b.score > -np.inf)
                ids, query_rows, _ = shared.value[n]
                yield pa.RecordBatch.from_arrays([pa.array(ids[i]), pa.array(query_rows[i]), pa.array(b.ids[i, j]), pa.array(b.score[i, j].astype(np.int64))], [f.split()[0] for f in kinds.split(", ")])

        one = rows.mapInArrow(run, kinds)
        if blocks > 1:  # block by block: what is found is stored, so that no plan grows with the queries
            if found is None:
                found = staging_path(spark, "kdtree-found")
            one.write.mode("append").parquet(found)
            shared.unpersist()
    out = spark.read.schema(kinds).parquet(found) if found else one
    rank = F.row_number().over(Window.partitionBy("query_id", "query_row").orderBy(F.desc("score"), "vec_id"))
    return out.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _check(v: np.ndarray, q: np.ndarray) -> None:
    if v.size and q.size and float(np.abs(v).max()) * float(np.abs(q).max()) * v.shape[1] >= 2**53:
        raise OverflowError("inner products of these vectors don't fit exactly; use a smaller scale")
