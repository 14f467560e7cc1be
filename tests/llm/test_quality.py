"""Importance resampling: n-grams, model, keys and selection against brute force; inclusion by weight; labels that the model has not seen."""

import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from topsieve.llm import hashing, quality, registry

MASK = (1 << 64) - 1


def spread(h):
    h = ((h ^ (h >> 29)) * 0xC2B2AE3D27D4EB4F) & MASK
    h = ((h ^ (h >> 32)) * 0x165667B19E3779F9) & MASK
    return (h ^ (h >> 31)) >> 24


def token_hash(token: bytes) -> int:
    return sum(b * pow(0x9E3779B97F4A7C15, i, 1 << 64) for i, b in enumerate(token)) & MASK


def reference(text, bits):
    half, quarter = (1 << (bits - 1)) - 1, (1 << (bits - 2)) - 1
    tokens = re.findall(rb"[a-zA-Z\x80-\xff]+|[0-9]+|[!-/:-@\[-`{-~]+", (text or "").lower().encode())
    out = {spread(token_hash(t)) & half for t in tokens}
    for t in tokens:
        if re.match(rb"[a-z\x80-\xff]", t):
            out |= {half + 1 + (spread((token_hash(t[:n]) + n) & MASK) & quarter) for n in (4, 5, 6) if len(t) > n}
    count = Counter(spread(token_hash(t)) for t in tokens if re.match(rb"[!-/:-@\[-`{-~]", t))
    count[1 << 41] = sum(a == b for a, b in zip(tokens, tokens[1:], strict=False))
    count[1 << 42] = sum(a == c != b for a, b, c in zip(tokens, tokens[1:], tokens[2:], strict=False))
    for what, n in count.items():
        if n and (share := int(math.log2(len(tokens) / n))) < 5:
            out.add(half + 1 + quarter + 1 + (spread((what * 8 + share) & MASK) & quarter))
    return out


TEXTS = [None, "", "  \n", "one", "One one ONE", "a b a b a b", "!! x!! 12 12 ** Ärger über", "word " * 500, "the quick-brown fox_jumps 12:30 over\x00nul", "réeuxment réeuxvi le la", "x|y|z | | |", "tie\ttie"]


@pytest.mark.parametrize("group", [1 << 20, 64])
def test_ngrams_are_those_of_the_definition(group, monkeypatch):
    monkeypatch.setattr(hashing, "GROUP", group)
    hashing._powers.cache_clear()
    rows, buckets = quality.ngrams(TEXTS, 16)
    got = [set(buckets[rows == i].tolist()) for i in range(len(TEXTS))]
    for text, found in zip(TEXTS, got, strict=True):
        if group > 64 or len(text or "") < 64:  # pieces of a long text do not know what follows what across a cut
            assert found == reference(text, 16), text
    hashing._powers.cache_clear()


def corpus(n=240):
    r = random.Random(3)
    good, bad = [f"word{i}" for i in range(60)], [f"junk{i}" for i in range(6)]
    rows, labels = [], []
    for i in range(n):
        spoilt = i % 4 == 0
        rows.append((i, " ".join(r.choices(good, k=r.randint(5, 40)) + (r.choices(bad, k=6) if spoilt else []))))
        if i % 3 == 0:
            labels.append((i, int(not spoilt), 0))
    return rows, labels


def test_model_keys_and_selection_against_brute_force(spark):
    rows, labels = corpus()
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string").repartition(5), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r for r in quality.resample(docs, marks, registry.good(), bits=14).collect()}
    grams = {i: reference(t, 14) for i, t in rows}
    good = {i for i, q, _ in labels if q}
    raw, target = Counter(), Counter()
    for i, g in grams.items():
        raw.update(g)
        target.update(g if i in good else ())

    def ratio(b, own):
        t, expected = target[b] - own + quality.PRIOR, (raw[b] - 1) * (len(good) - own) / (len(rows) - 1)
        return min(0.0, math.log((t + quality.SURE * math.sqrt(t)) / max(expected, 1e-9)))

    weight = {i: sum(ratio(b, i in good) for b in g) for i, g in grams.items()}
    assert all(got[i]["log_weight"] == pytest.approx(w, abs=1e-4) for i, w in weight.items())
    noise = {r[0]: r[1] for r in docs.select("doc_id", quality.gumbel(F.col("doc_id").cast("string"), 17)).collect()}
    key = {i: weight[i] / 0.1 + noise[i] for i in weight}
    assert all(got[i]["key"] == pytest.approx(k, abs=1e-3) for i, k in key.items())
    k = sum(w >= got[0]["cut"] - 1e-12 for w in weight.values())
    best = sorted(key, key=key.get, reverse=True)[:k]
    assert {i for i, r in got.items() if r["selected"]} == set(best)
    assert {r["doc_id"] for r in quality.select(docs, marks, registry.good(), bits=14).collect()} == set(best)
    assert {r["doc_id"] for r in quality.select(docs, marks, registry.good(), k=50, bits=14).collect()} == set(sorted(key, key=key.get, reverse=True)[:50])


@pytest.mark.parametrize("temperature", [1.0, 2.0])
def test_inclusion_follows_the_weights(spark, temperature):
    """Of three groups of equal size, a small sample has shares as exp(weight / temperature)."""
    df = spark.range(60_000).withColumn(quality.WEIGHT, -F.pmod("id", F.lit(3)).cast("double"))
    key = df.withColumn("key", quality.sampling_key("id", temperature, 5))
    least = quality.kth_largest(key, "key", 1500)
    n = {r[0]: r[1] for r in key.where(F.col("key") >= least).groupBy(F.pmod("id", F.lit(3))).count().collect()}
    assert sum(n.values()) == 1500
    for g in (1, 2):
        assert n[g] / n[0] == pytest.approx(math.exp(-g / temperature), rel=0.2)
    whole = quality.kth_largest(key, "key", 60_000)
    assert key.where(F.col("key") >= whole).count() == 60_000


def test_held_out_labels_by_language(spark, small):
    folder = small.replace("0.001", "0.1")
    docs, labels = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    other = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(2)) == 1
    got = quality.resample(docs, labels.where(~other), registry.good()).select("doc_id", "selected")
    kind = F.when(registry.good(), "clean").when(F.col("quality") == 0, "junk").otherwise("toxic")
    rows = got.join(labels.where(other).select("doc_id", kind.alias("kind")), "doc_id").join(docs.select("doc_id", "lang"), "doc_id").groupBy("kind", "lang").agg(F.sum(F.col("selected").cast("int")).alias("kept"), F.count("*").alias("n")).collect()
    share = {(r["kind"], r["lang"]): r["kept"] / r["n"] for r in rows}
    kept, n = ({k: sum(r[c] for r in rows if r["kind"] == k) for k in ("clean", "junk", "toxic")} for c in ("kept", "n"))
    print(sorted(share.items()), kept, n)
    assert kept["clean"] >= 0.99 * n["clean"] and kept["junk"] <= 0.06 * n["junk"]
    assert all(share["clean", lang] >= 0.98 for lang in ("de", "en", "es", "fr"))
    # with 2,000 labels the words of toxic texts stand out in English only; with 14,000 (check_s) all but 1 of 1,063 are rejected
    assert share["toxic", "en"] <= 0.03


def test_copies_of_a_page_are_judged_alike(spark):
    """A page that is copied a thousand times is raw text as often; nothing is learnt against it that labels do not say."""
    rows, labels = corpus()
    rows += [(1000 + i, "copied words of one page " * 3) for i in range(1000)]
    labels += [(1000 + i, 1, 0) for i in range(0, 1000, 3)]
    got = quality.resample(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"), registry.good(), bits=14)
    assert got.where("doc_id >= 1000 and not selected").count() == 0
    assert np.isfinite(got.first()["cut"])
