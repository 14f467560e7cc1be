"""Importance resampling: the ratio of hashed n-gram models of target and raw text, sampled by Gumbel top-k."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import materialise, slices
from .hashing import GROUP, Words, distinct, segments, spread

#: Labelled rows that are used at most; bits of the hashed n-grams (half of the buckets for words, a quarter for word beginnings, a quarter for signs and repetitions);
#: pseudo-count; standard errors by which a target count is raised before it is compared; bytes of word beginnings.
LABELS, BITS, PRIOR, SURE, HEADS = 40_000, 21, 1.0, 5.0, (4, 5, 6)
WEIGHT = "__topsieve_weight"
#: Bytes of words (letters and all of UTF-8's sequences), numbers and signs; 0 parts tokens.
_CLASS = np.array([0 if c <= 0x20 or c == 0x7F else 2 if chr(c).isdigit() else 1 if c >= 0x80 or chr(c).isalpha() else 3 for c in range(256)], np.uint8)


def _hash40(h: np.ndarray) -> np.ndarray:
    return spread(h) >> np.uint64(24)


def ngrams(texts: list[str | None], bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """(row, bucket) of the texts' n-grams, each once, ascending: words and word beginnings; and in powers of two which share of its tokens follow their like, follow their like one
    token later, and are a certain sign. None for null and for texts without tokens. Whole arrays of bytes are hashed at once: a token's hash is a difference of running sums."""
    half, quarter, shift = np.uint64((1 << (bits - 1)) - 1), np.uint64((1 << (bits - 2)) - 1), np.uint64(bits)
    beginnings, rest = half + np.uint64(1), half + quarter + np.uint64(2)
    keys: list[np.ndarray] = []
    total, again, later = (np.zeros(len(texts), np.int64) for _ in range(3))
    signs: list[np.ndarray] = []
    for group in segments([text.lower().encode("utf-8", "surrogatepass") if text else None for text in texts]):
        words = Words(group, _CLASS)
        row, h = words.row, words.hash
        if not len(row):
            continue
        place, word = row.astype(np.uint64) << shift, _hash40(h)
        total += np.bincount(row, minlength=len(texts))
        keys.append(distinct(place | (word & half)))
        letters = words.kind == 1
        for n in HEADS:
            at = np.flatnonzero(letters & (words.size > n))
            begin = _hash40(words.beginnings(at, n) + np.uint64(n))
            keys.append(distinct(place[at] | (beginnings + (begin & quarter))))
        same, equal = row[1:] == row[:-1], h[1:] == h[:-1]
        again += np.bincount(row[1:][same & equal], minlength=len(texts))
        third = (row[2:] == row[:-2]) & (h[2:] == h[:-2]) & ~equal[1:]
        later += np.bincount(row[2:][third], minlength=len(texts))
        at = np.flatnonzero(words.kind == 3)
        signs.append((row[at].astype(np.uint64) << np.uint64(40)) | word[at])
    if not keys:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    sign, count = np.unique(np.concatenate(signs), return_counts=True)
    rows = np.arange(len(texts))
    for what, row, n in ((sign & np.uint64((1 << 40) - 1), (sign >> np.uint64(40)).astype(np.int64), count), (np.full(len(texts), 1 << 41, np.uint64), rows, again), (np.full(len(texts), 1 << 42, np.uint64), rows, later)):
        share = np.floor(np.log2(np.maximum(total[row], 1) / np.maximum(n, 1))).astype(np.uint64)
        at = np.flatnonzero((n > 0) & (share < 5))
        keys.append(row[at].astype(np.uint64) << shift | (rest + (_hash40(what[at] * np.uint64(8) + share[at]) & quarter)))
    both = distinct(np.concatenate(keys))
    return (both >> shift).astype(np.int64), (both & ((np.uint64(1) << shift) - np.uint64(1))).astype(np.int64)


@dataclass
class Model:
    """How many documents of the target and of all documents hold an n-gram of each bucket; ids of the target's documents."""

    target: np.ndarray
    raw: np.ndarray
    targets: int
    documents: int
    prior: float
    sure: float
    good: frozenset
    ratio: tuple[np.ndarray, np.ndarray] = field(init=False)

    def __post_init__(self):
        self.ratio = self._ratio(0), self._ratio(1)

    def _ratio(self, own: int) -> np.ndarray:
        """log of target to raw for every bucket, without the document itself (own: it is in the target), by a target count raised by `sure` standard errors: what chance may explain says nothing. 0 where
        the target has more: much good text doesn't make up for what the target hardly ever has, so importance is at most 1."""
        target = np.maximum(self.target - own, 0) + self.prior
        expected = np.maximum(self.raw - 1, 0) * (max(self.targets - own, 0) / max(self.documents - 1, 1))
        return np.minimum(np.log((target + self.sure * np.sqrt(target)) / np.maximum(expected, 1e-9)), 0.0).astype(np.float32)

    def __getstate__(self):
        return self.__dict__ | {"target": None, "raw": None}  # executors need the ratios only

    def weights(self, keys: list, texts: list[str | None], bits: int) -> np.ndarray:
        """The log importance of whole documents: the sum of the log ratios of their n-grams. 0 for a text without tokens."""
        row, bucket = ngrams(texts, bits)
        counted = np.array([key in self.good for key in keys], bool)[row] if len(row) else np.zeros(0, bool)
        return np.bincount(row, weights=np.where(counted, self.ratio[1][bucket], self.ratio[0][bucket]), minlength=len(texts))


def labelled(labels: DataFrame, id_col: str, good: Column, most: int = LABELS) -> dict:
    """id -> good? of at most `most` labelled rows, those whose ids have the smallest hashes. Ids with contradictory labels count as bad, null ids and labels not at all."""
    rows = labels.select(F.col(id_col).alias("id"), good.alias("good")).where("id is not null and good is not null").groupBy("id").agg(F.min("good").alias("good"))
    return {r["id"]: bool(r["good"]) for r in rows.orderBy(F.xxhash64("id"), "id").limit(most).collect()}


def fit(docs: DataFrame, known: dict, id_col: str = "doc_id", text_col: str = "text", bits: int = BITS, prior: float = PRIOR, sure: float = SURE) -> Model:
    """The raw model counts the documents with each n-gram over all documents, the target model over the good labelled ones. Every task adds up its counts before they
    are shuffled, so that at most 2^bits sums leave it; the model has 2^bits numbers whatever the input."""
    good = docs.sparkSession.sparkContext.broadcast(frozenset(k for k, v in known.items() if v))

    def count(batches):
        target, raw = np.zeros((1 << bits) + 1, np.int64), np.zeros((1 << bits) + 1, np.int64)
        for batch in (part for whole in batches for part in slices(whole, 1, GROUP)):
            row, bucket = ngrams(batch.column(1).to_pylist(), bits)
            member = np.array([key in good.value for key in batch.column(0).to_pylist()], bool)
            documents = np.unique(row)
            np.add.at(raw, bucket, 1)
            raw[-1] += len(documents)
            if member.any():
                np.add.at(target, bucket[member[row]], 1)
                target[-1] += int(member[documents].sum())
        full = np.flatnonzero(raw)
        for at in range(0, len(full), 1 << 16):
            i = full[at : at + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int32)), pa.array(target[i]), pa.array(raw[i])], ["bucket", "target", "raw"])

    sums = docs.select(id_col, text_col).mapInArrow(count, "bucket int, target long, raw long").groupBy("bucket").agg(F.sum("target").alias("target"), F.sum("raw").alias("raw")).toArrow()
    target, raw = np.zeros((1 << bits) + 1, np.int64), np.zeros((1 << bits) + 1, np.int64)
    where = sums.column("bucket").to_numpy()
    target[where], raw[where] = sums.column("target").to_numpy(), sums.column("raw").to_numpy()
    return Model(target[:-1], raw[:-1], int(target[-1]), int(raw[-1]), prior, sure, good.value)


def weigh(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", bits: int = BITS) -> DataFrame:
    """docs, all columns, and WEIGHT: every document's log importance."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    place, at = docs.columns.index(text_col), docs.columns.index(id_col)

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole, place, GROUP)):
            got = shared.value.weights(batch.column(at).to_pylist(), batch.column(place).to_pylist(), bits)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(got, pa.float64())], [*batch.schema.names, WEIGHT])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(WEIGHT, T.DoubleType())]))


def cut(weighed: DataFrame, known: dict, id_col: str = "doc_id", lose: float = 0.003) -> float:
    """The weight below which a document counts as bad: midway between good and bad labelled rows where few of either are on the wrong side, and never so high that more
    than `lose` of the good ones are below. -inf without good or without bad rows. Looks at the bounded number of labelled rows only."""
    if not known:
        return -np.inf
    ids = weighed.sparkSession.createDataFrame(list(known.items()), T.StructType([T.StructField("__id", weighed.schema[id_col].dataType), T.StructField("__good", T.BooleanType())]))
    rows = weighed.join(F.broadcast(ids), F.col(id_col) == F.col("__id")).select(WEIGHT, "__good").collect()
    good, bad = (np.sort([w for w, g in rows if g is want]) for want in (True, False))
    if not len(good) or not len(bad):
        return -np.inf
    return float(min(_middle(good, bad), good[int(lose * len(good))]))


def _middle(good: np.ndarray, bad: np.ndarray) -> float:
    at = np.unique(np.concatenate([good, bad]))
    wrong = np.searchsorted(good, at) * (len(bad) / len(good)) * 2 + (len(bad) - np.searchsorted(bad, at))
    best = at[int(np.argmin(wrong))]
    below = bad[bad < best]
    return float((best + below[-1]) / 2 if len(below) else best)


def gumbel(id_col: Column, seed: int) -> Column:
    """A Gumbel number that depends only on the id and the seed."""
    u = (F.pmod(F.xxhash64(id_col, F.lit(seed)), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)
    return -F.log(-F.log(u))


def sampling_key(id_col: str, temperature: float, seed: int) -> Column:
    """log importance / temperature + Gumbel noise: the k largest keys are a sample without replacement whose inclusion follows importance^(1/temperature)."""
    return F.col(WEIGHT) / F.lit(temperature) + gumbel(F.coalesce(F.col(id_col).cast("string"), F.lit("")), seed)


def kth_largest(df: DataFrame, key: str, k: int) -> float | None:
    """The k-th largest value of a column of finite doubles, exactly; None if there are fewer. Each round counts the values of 4096 bins between the bounds
    so far and goes on with the smallest and largest value of the bin that holds the k-th: only those sums come to the driver."""
    values = df.select(F.col(key).alias("v"))
    low, high, n = values.agg(F.min("v"), F.max("v"), F.count("v")).first()
    if k <= 0 or n < k:
        return None
    while low < high:
        inside, width = values.where(F.col("v").between(low, high)), (high - low) / 4096
        # so narrow that few doubles are left between the bounds: every value is a bin
        exact = low + width == low or high - width == high
        bin_ = F.col("v") if exact else F.floor((F.col("v") - F.lit(low)) / F.lit(width)).cast("double")
        bins = inside.groupBy(bin_.alias("b")).agg(F.count("*").alias("n"), F.min("v").alias("low"), F.max("v").alias("high")).collect()
        for r in sorted(bins, key=lambda r: -r["b"]):
            if k <= r["n"]:
                low, high = r["low"], r["high"]
                break
            k -= r["n"]
    return low


def _least(weighed: DataFrame, known: dict, k: int | None, temperature: float, seed: int, id_col: str, lose: float) -> tuple[float, float]:
    """(cut, smallest key that is selected). k defaults to the number of documents whose weight is not below the cut."""
    edge = cut(weighed, known, id_col, lose)
    if k is None:
        k = weighed.where(F.col(WEIGHT) >= F.lit(edge)).count()
    kth = kth_largest(weighed.select(sampling_key(id_col, temperature, seed).alias("key")), "key", k)
    return edge, kth if kth is not None else (np.inf if k <= 0 else -np.inf)


def resample(docs: DataFrame, labels: DataFrame, good: Column, k: int | None = None, temperature: float = 0.1, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", most: int = LABELS, bits: int = BITS, lose: float = 0.003) -> DataFrame:
    """One row per input row: id, log_weight, key, cut and selected.

    A document's importance is the ratio of the hashed n-gram models of target (good labelled text) and raw text (all), over the whole document. key = log importance / temperature + Gumbel
    noise; the k largest keys are selected, all that tie with the k-th too: a sample by importance^(1/temperature), which at the default temperature leaves little to chance but near the k-th. k defaults to the number of documents whose log weight reaches the cut between good and bad labelled rows.
    Null and empty texts have log weight 0. Repeated ids have equal noise; null ids too. Without good or bad labelled rows all are selected, if k is not given."""
    known = labelled(labels, "doc_id", good, most)
    only = docs.select(id_col, text_col)
    weighed = materialise(weigh(only, fit(only, known, id_col, text_col, bits), id_col, text_col, bits).drop(text_col), "quality")
    edge, least = _least(weighed, known, k, temperature, seed, id_col, lose)
    out = weighed.select(id_col, F.col(WEIGHT).alias("log_weight"), sampling_key(id_col, temperature, seed).alias("key"), F.lit(float(edge)).alias("cut"))
    return out.withColumn("selected", F.col("key") >= F.lit(float(least)))


def select(docs: DataFrame, labels: DataFrame, good: Column, k: int | None = None, temperature: float = 0.1, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", most: int = LABELS, bits: int = BITS, lose: float = 0.003) -> DataFrame:
    """The documents that resample() selects, with all their columns. They are written once with their weights and read again, so that no text is scored twice or shuffled for a join."""
    known = labelled(labels, "doc_id", good, most)
    weighed = materialise(weigh(docs, fit(docs, known, id_col, text_col, bits), id_col, text_col, bits), "quality")
    _, least = _least(weighed, known, k, temperature, seed, id_col, lose)
    return weighed.where(sampling_key(id_col, temperature, seed) >= F.lit(float(least))).drop(WEIGHT)
