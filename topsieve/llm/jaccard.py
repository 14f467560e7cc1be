"""Near duplicates by the Jaccard similarity of shingle sets, exactly: SimHash neighbours first, then prefix-filtered candidates for all that they leave; every link verified on whole sets."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import discard, fresh, materialise, slices
from .components import component_ids, connected
from .hashing import GROUP
from .hashing import shingles as shingle_sets
from .simhash import fingerprint, linked

#: One of SAMPLE documents (of LEAST at least) has its shingles counted to tell common ones, of which at most COMMON are kept: they only set the order, which may be any.
SAMPLE, LEAST, COMMON, OFTEN = 16, 1 << 12, 1 << 18, 3
#: From so many members on, those of a shingle are first held against two of them.
MANY = 32
#: Classes of shingles whose parity a set keeps (a power of two, 64 at least).
PARITY = 512
#: Bits of the filter that says which documents' sets are needed again; a false hit costs a set, none is missed.
BITS = 1 << 25


def digest(shingles: np.ndarray) -> int:
    """A signed 64-bit digest of a set: equal sets are one node."""
    from xxhash import xxh64_intdigest

    return int(np.uint64(xxh64_intdigest(shingles.tobytes(), 7)).view(np.int64))


def prefix(shingles: np.ndarray, threshold: Fraction, common: np.ndarray, often: np.ndarray) -> np.ndarray:
    """The first n - ceil(threshold n) + 1 shingles in the global order, in which common ones come last, by frequency: sets as similar as the threshold share one of them."""
    n = len(shingles)
    size = n + (-n * threshold.numerator) // threshold.denominator + 1
    if len(common):
        at = np.minimum(np.searchsorted(common, shingles), len(common) - 1)
        shingles = shingles[np.lexsort((shingles, np.where(common[at] == shingles, often[at], 0)))]
    return shingles[:size]


def parity(found: np.ndarray) -> np.ndarray:
    """For each of PARITY classes of shingles, whether a set has an odd number of them, as 64-bit words. Two sets differ in at least as many shingles as these bits differ: a bound that never errs."""
    odd = np.bincount((found >> np.uint64(7)).astype(np.int64) & (PARITY - 1), minlength=PARITY).astype(np.uint8) & 1
    return np.packbits(odd, bitorder="little").view(np.int64)


def _sets(docs: DataFrame, text_col: str, shingle: int, schema: T.StructType, row, *more: str) -> DataFrame:
    """mapInArrow over (more..., text): a row for each text, what `row` gives for (more..., set of shingles); None for none. The set is None for a text that `wanted` of row passes over."""
    from pyspark.sql.pandas.types import to_arrow_schema

    wanted = getattr(row, "wanted", None)

    def run(batches):
        target = to_arrow_schema(schema)
        for batch in (part for whole in batches for part in slices(whole, len(more), GROUP)):
            others = list(zip(*(c.to_pylist() for c in batch.columns[:-1]), strict=True)) if more else [()] * batch.num_rows
            texts = batch.column(len(more)).cast(pa.binary()).to_pylist()
            if wanted:
                keep = [i for i, o in enumerate(others) if wanted(*o)]
                others, texts = [others[i] for i in keep], [texts[i] for i in keep]
            out = [row(*o, s) for o, s in zip(others, shingle_sets(texts, shingle), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(target)], schema=target)

    return docs.select(*more, text_col).mapInArrow(run, schema)


def _fields(text: str) -> T.StructType:
    return T.StructType.fromDDL(text)


def common_shingles(docs: DataFrame, text_col: str, shingle: int) -> tuple[np.ndarray, np.ndarray]:
    """(shingle, documents) of the most frequent shingles of a fixed share of documents, ascending by shingle."""
    n = docs.count()
    some = docs.sample(max(1 / SAMPLE, LEAST / n), seed=42) if n > LEAST else docs
    sets = _sets(some, text_col, shingle, _fields("s array<bigint>"), lambda found: (found.view(np.int64),))
    rows = sets.select(F.explode("s").alias("s")).groupBy("s").agg(F.count("*").alias("n")).where(F.col("n") >= OFTEN).orderBy(F.desc("n"), "s").limit(COMMON).toArrow()
    common, often = rows.column("s").to_numpy().view(np.uint64), rows.column("n").to_numpy()
    order = np.argsort(common)
    return common[order], often[order]


def _similar(pairs: DataFrame, sets: DataFrame, threshold: Fraction) -> DataFrame:
    """The pairs (a, b) whose whole sets have a Jaccard similarity of the threshold or more, in whole numbers."""
    p, q = threshold.numerator, threshold.denominator
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("s").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("s").alias("y")), "b")
    shared = F.size(F.array_intersect("x", "y"))
    return both.where(shared * (p + q) >= (F.size("x") + F.size("y")) * p).select("a", "b")


def _sets_of(docs: DataFrame, nodes: DataFrame, pairs: DataFrame, id_col: str, text_col: str, shingle: int) -> DataFrame:
    """(node, s): the whole sets of the nodes in pairs, from the texts once more. A filter of bounded size, over the hashes of ids, says which texts, so that none is shuffled."""
    active = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct().join(nodes.select("node", "low"), "node")
    bits = active.select(F.pmod(F.xxhash64("low"), F.lit(BITS)).alias("bit")).groupBy(F.floor(F.col("bit") / 64).alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(bit % 64 as int)))").alias("bits")).toArrow()
    words = np.zeros(BITS // 64, np.int64)
    words[bits.column("word").to_numpy()] = bits.column("bits").to_numpy()
    wanted = docs.sparkSession.sparkContext.broadcast(words)

    def again(_, found):
        return digest(found), found.view(np.int64)

    again.wanted = lambda at: (int(wanted.value[at >> 6]) >> (at & 63)) & 1
    bit = fresh(docs.columns, "bit")
    found = _sets(docs.withColumn(bit, F.pmod(F.xxhash64(id_col), F.lit(BITS))), text_col, shingle, _fields("node bigint, s array<bigint>"), again, bit)
    return materialise(found.dropDuplicates(["node"]), "jaccard")


def _verified(docs: DataFrame, nodes: DataFrame, pairs: DataFrame, threshold: Fraction, id_col: str, text_col: str, shingle: int) -> DataFrame:
    """_similar() over the whole sets, which are stored no longer than that takes."""
    sets = _sets_of(docs, nodes, pairs, id_col, text_col, shingle)
    found = materialise(_similar(pairs, sets, threshold), "jaccard")
    discard(sets)
    return found


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, threshold: Fraction = Fraction(4, 5), radius: int = 4) -> DataFrame:
    """One row per input row: id and component_id, the smallest id of those that chains of links reach; linked are documents whose sets of `shingle`-word runs have a Jaccard
    similarity of `threshold` or more. A null id gets its group's component. Null texts and texts without words have the empty set and are one group.

    Exact but for collisions of 64-bit hashes. Equal sets are joined first. Then a vantage-point tree finds the sets whose SimHash fingerprints differ in at most `radius` bits. At a similarity of 0.8
    fingerprints of 64 bits differ in a dozen bits, too many for a tree to prune by, so a search by prefixes finds the rest: sets as similar as the threshold share a shingle of their
    prefixes; the size and the place of that shingle in both bound what can be shared. Every candidate of either kind is verified on whole sets.
    Where a shingle has many members, all are held against two of them; then every pair is looked at that no chain joins yet, so that many copies of one text are not compared in pairs."""
    spark = docs.sparkSession
    common = spark.sparkContext.broadcast(common_shingles(docs, text_col, shingle))

    def first(key, found):
        return key, digest(found), len(found), prefix(found, threshold, *common.value).view(np.int64), np.array(fingerprint(found), np.uint64).view(np.int64), parity(found)

    schema = T.StructType([T.StructField("id", docs.schema[id_col].dataType), *_fields("node bigint, size int, prefix array<bigint>, fp array<bigint>, parity array<bigint>").fields])
    wide = materialise(_sets(docs, text_col, shingle, schema, first, id_col), "jaccard")
    nodes = wide.groupBy("node").agg(F.min("id").alias("low"), F.min("size").alias("size"), F.min("prefix").alias("prefix"), F.min("fp").alias("fp"), F.min("parity").alias("parity"))
    whole = materialise(nodes, "jaccard")
    # prefixes are most of what is stored: each copy of them goes as soon as the next is made
    prints = materialise(wide.select("id", "node"), "jaccard")
    discard(wide)
    # dealt out once by shingle, for the groups and for the join with them
    places = whole.where("size > 0").select("node", "size", F.posexplode("prefix").alias("pos", "token")).repartition("token")
    group = places.groupBy("token").agg(F.count("*").alias("members"), F.min("node").alias("one"), F.max("node").alias("two")).where("members > 1")
    shared = materialise(places.join(group, "token"), "jaccard")
    nodes = materialise(whole.drop("prefix"), "jaccard")
    discard(whole)

    links = spark.createDataFrame([], "a long, b long")
    stars = shared.where(F.col("members") > MANY).select(F.explode(F.array("one", "two")).alias("a"), F.col("node").alias("b")).where("a != b").groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).agg(F.count("*").alias("c"))
    near = linked(nodes.where("size > 0"), radius)
    stars = materialise(stars.where("c > 1").select("a", "b").unionAll(near.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))).distinct(), "jaccard")
    if stars.limit(1).count():
        links = _verified(docs, nodes, stars, threshold, id_col, text_col, shingle)

    rooted = shared.select("token", "node", "size", "pos").join(connected(links), "node", "left").withColumn("root", F.coalesce("root", "node"))
    stored = materialise(rooted, "jaccard")
    rooted = stored.repartition("token")
    split = rooted.groupBy("token").agg(F.min("root").alias("r1"), F.max("root").alias("r2")).where("r1 < r2").select("token")
    open_ = materialise(rooted.join(split, "token").select("token", "node", "size", "pos", "root"), "jaccard")
    for done in (shared, stored):
        discard(done)
    held = open_.join(nodes.select("node", "parity"), "node").repartition("token")
    x = held.select("token", F.col("node").alias("a"), F.col("size").alias("n"), F.col("pos").alias("i"), F.col("root").alias("r"), F.col("parity").alias("u"))
    y = held.select("token", F.col("node").alias("b"), F.col("size").alias("m"), F.col("pos").alias("j"), F.col("root").alias("s"), F.col("parity").alias("v"))
    p, q = threshold.numerator, threshold.denominator
    # similar sets share nothing before their first common place, and differ in few shingles: what parity shows is checked before a pair is made
    differ = reduce(add, (F.bit_count(F.col("u")[w].bitwiseXOR(F.col("v")[w])) for w in range(PARITY // 64)))
    fits = (F.least("n", "m") * q >= F.greatest("n", "m") * p) & (F.least(F.col("n") - F.col("i"), F.col("m") - F.col("j")) * (p + q) >= (F.col("n") + F.col("m")) * p) & (differ * (p + q) <= (F.col("n") + F.col("m")) * (q - p))
    pairs = materialise(x.join(y, "token").where((F.col("a") < F.col("b")) & (F.col("r") != F.col("s")) & fits).select("a", "b").distinct(), "jaccard")
    links = links.unionAll(_verified(docs, nodes, pairs, threshold, id_col, text_col, shingle))

    return prints.select(F.col("id").alias(id_col), "node").join(component_ids(nodes, connected(links)), "node").select(id_col, "component_id")
