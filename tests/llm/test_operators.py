"""Operators of topsieve.llm against brute force, exact round trips, held-out labels and hand-made edge cases."""

import hashlib
import random
import struct
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from topsieve.llm import bpe, chat_format, compaction, components, crf_lang, decontaminate, kdtree, licenses, quality, registry, simhash
from topsieve.llm.common import alnum_words

EDGE = [(1, None), (2, ""), (3, "   \n"), (4, "one"), (5, "!!! ???"), (6, "Ärger über alles " * 3), (7, "word " * 60_000), (None, "null id text"), (8, "tie tie"), (8, "tie tie"), (9, "Licensed under the MIT License, and CC-BY  and cc by.")]


@pytest.fixture(scope="module")
def edge(spark):
    rows = [(i, t, "en", "s", None, "x", 1) for i, t in EDGE]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, id string, item_id int")


@pytest.fixture(scope="module")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.collect()}


# chat


def test_longest_common_prefix(spark):
    rows = [(0, 0, "user", "hi"), (0, 1, "assistant", "yes"), (0, 2, "user", "more"), (0, 3, "assistant", "A"), (1, 0, "user", "hi"), (1, 1, "assistant", "yes"), (1, 2, "user", "more"), (1, 3, "assistant", "B"), (1, 4, "user", "c"),
            (2, 0, "user", "x"), (4, 0, "user", "same"), (5, 0, "user", "same"), (6, 0, None, None), (6, 0, None, None), (7, 0, None, None), (7, 0, "user", "z"), (None, 0, "user", "n"), (8, None, "user", "t")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(3)
    conv = F.col("conv_id")
    out = chat_format.preference_turns(df, F.floor(conv / 2), F.pmod(conv, F.lit(2)) == 0)
    got = Counter((r["pair_id"], r["part"], r["turn"], r["loss_mask"]) for r in out.collect())
    assert got == Counter({(0, "prompt", 0, 0): 1, (0, "prompt", 1, 0): 1, (0, "prompt", 2, 0): 1, (0, "chosen", 3, 1): 1, (0, "rejected", 3, 1): 1, (0, "rejected", 4, 0): 1, (1, "single", 0, 0): 1, (2, "prompt", 0, 0): 1, (3, "chosen", 0, 0): 2, (3, "rejected", 0, 0): 2, (None, "single", 0, 0): 1, (4, "single", None, 0): 1})
    nulls = spark.createDataFrame([(0, 0, None, "a"), (1, 0, "a", None), (2, 0, None, None), (3, 0, None, None)], "conv_id long, turn long, role string, text string")
    parts = {(r["conv_id"], r["part"]) for r in chat_format.preference_turns(nulls.withColumn("pair_id", F.lit("x")), F.floor(conv / 2), F.pmod(conv, F.lit(2)) == 0).collect()}
    assert parts == {(0, "chosen"), (1, "rejected"), (2, "prompt")}
    pair = {r["pair_id"]: r for r in chat_format.assemble(out).collect()}[0]
    assert pair["prompt"] == "<|user|>\nhi<|end|>\n<|assistant|>\nyes<|end|>\n<|user|>\nmore<|end|>\n"
    (a, b), = [(s["start"], s["end"]) for s in pair["chosen_spans"]]
    assert pair["chosen"][a:b] == "A<|end|>\n"
    assert chat_format.preference_turns(df.limit(0), F.floor(conv / 2), F.pmod(conv, F.lit(2)) == 0).count() == 0


# decontamination


def brute_contamination(documents, benchmark, window):
    out = []
    items = [(i, alnum_words(t and t.encode())) for i, t in benchmark]
    for key, text in documents:
        w = alnum_words(text and text.encode())
        hit, found = set(), set()
        for i, x in items:
            m = min(window, len(x))
            grams = {tuple(x[j : j + m]) for j in range(len(x) - m + 1)} if m else set()
            for j in range(len(w) - m + 1) if m else ():
                if tuple(w[j : j + m]) in grams:
                    hit |= set(range(j, j + m))
                    found.add(str(i))
        out.append((key, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()))
    return Counter(out)


@pytest.mark.parametrize("block_bytes,shard", [(1 << 20, 1 << 20), (30, 20)])
def test_contamination_is_exact(spark, block_bytes, shard):
    r = random.Random(5)
    words = ["a", "b", "c", "Ä", "9"]
    documents = [(i, None if r.random() < 0.05 else " ".join(r.choices([*words, "zz"], k=r.randint(0, 60)))) for i in range(80)] + EDGE
    benchmark = [(i, " ".join(r.choices(words, k=r.choice([0, 1, 2, 3, 5, 9])))) for i in range(12)] + [(3, None), (3, "a b c a b c")]
    d, b = spark.createDataFrame(documents, "doc_id long, text string"), spark.createDataFrame(benchmark, "item_id int, text string")
    got = decontaminate.contamination(d, b, window=4, block_bytes=block_bytes, shard_words=shard)
    assert Counter((x["doc_id"], x["n_words"], x["n_hit"], x["n_items"], x["items_sha256"]) for x in got.collect()) == brute_contamination(documents, benchmark, 4)
    clean = decontaminate.decontaminate(d, b, window=4, block_bytes=block_bytes, shard_words=shard)
    assert clean.count() == sum(n for k, n in brute_contamination(documents, benchmark, 4).items() if k[2] == 0)
    assert decontaminate.contamination(d.limit(0), b).count() == 0
    assert decontaminate.contamination(d, b.limit(0)).where("n_hit > 0").count() == 0


def test_longest_matches(spark):
    d = spark.createDataFrame([(1, "x y one two three four five z"), (2, "three four five six")], "doc_id long, text string")
    b = spark.createDataFrame([(7, "zero one two three four five six")], "item_id long, text string")
    got = {(r["doc_id"], r["item_word"], r["doc_word"], r["n_words"]) for r in decontaminate.longest_matches(d, b, window=3).collect()}
    assert got == {(1, 1, 2, 5), (2, 3, 0, 4)}


# quality


def test_resampling_separates_labels(spark, small):
    got = registry.op4_importance_resampling(spark, small.replace("0.001", "0.01")).select("doc_id", "selected")
    labels = spark.read.parquet(f"{small.replace('0.001', '0.01')}/labels.parquet")
    rates = {(r["quality"], r["toxic"]): r["kept"] for r in got.join(labels, "doc_id").groupBy("quality", "toxic").agg(F.avg(F.col("selected").cast("int")).alias("kept")).collect()}
    assert rates[1, 0] > 0.97 and rates[0, 0] < 0.1


def test_selection_edges_and_kth(spark, edge, small):
    labels = spark.createDataFrame([(4, 1, 0), (6, 1, 0), (5, 0, 0), (None, 1, 0), (8, None, 1)], "doc_id long, quality int, toxic int")
    out = quality.resample(edge, labels, registry.good())
    assert out.count() == len(EDGE)
    kept = quality.select(edge, labels, registry.good())
    assert kept.columns == edge.columns and kept.count() == out.where("selected").count()
    assert quality.select(edge, labels.limit(0), registry.good()).count() == len(EDGE)
    assert quality.select(edge.limit(0), labels, registry.good()).count() == 0
    values = [random.Random(2).choice([-5.5, 0.0, 1e300, -1e300, 3.25, random.Random(i).gauss(0, 1)]) for i in range(300)]
    df = spark.createDataFrame([(v,) for v in values], "v double")
    for k in (1, 7, 150, 300):
        assert quality.kth_largest(df, "v", k) == sorted(values, reverse=True)[k - 1]
    assert quality.kth_largest(df, "v", 301) is None
    assert quality.resample(edge, labels, registry.good(), k=10**6).where("selected").count() == len(EDGE)
    assert quality.resample(edge, labels, registry.good(), k=0).where("selected").count() == 0


def test_gumbel_noise(spark):
    noise = [r[0] for r in spark.range(20000).select(quality.gumbel(F.col("id"), 3)).collect()]
    assert np.mean(noise) == pytest.approx(0.5772, abs=0.03)


# SimHash


def brute_components(prints, radius):
    ids = sorted(prints)
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in ids:
        for b in ids:
            if a < b and bin(prints[a] ^ prints[b]).count("1") <= radius:
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def reference_fingerprint(text, k):
    from xxhash import xxh64_intdigest

    words = (text or "").encode().lower().split()
    grams = [b" ".join(words[i : i + k]) for i in range(max(1, len(words) - k + 1))] if words else []
    counts = [0] * 64
    for g in grams:
        h = xxh64_intdigest(g, 42)
        for j in range(64):
            counts[j] += h >> j & 1
    return sum(1 << j for j in range(64) if 2 * counts[j] > len(grams))


def test_fingerprints_and_components(spark, small, texts):
    got = {r["doc_id"]: r for r in registry.op5_simhash_vptree(spark, small).collect()}
    prints = {i: reference_fingerprint(t, 4) for i, t in texts.items()}
    assert {i: r["fingerprint"] for i, r in got.items()} == {i: f"{p:016x}" for i, p in prints.items()}
    assert {i: r["component_id"] for i, r in got.items()} == brute_components(prints, 4)


def test_shards_lose_no_link(spark):
    r = random.Random(9)
    base = [r.getrandbits(64) for _ in range(150)]
    points = list({p ^ sum(1 << b for b in r.sample(range(64), r.randint(0, 4))) for p in base for _ in range(5)})
    signed = [p - (1 << 64) if p >> 63 else p for p in points]
    nodes = spark.createDataFrame([(s, [s]) for s in signed], "node long, fp array<long>")
    out = components.connected(simhash.linked(nodes, 4, leaf=40)).collect()
    root = {x["node"]: x["root"] for x in out}
    want = brute_components(dict(zip(range(len(points)), points, strict=True)), 4)
    groups, other = defaultdict(set), defaultdict(set)
    for i, s in enumerate(signed):
        groups[want[i]].add(s)
        other[root.get(s, s)].add(s)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, other.values()))


def test_components_of_chains_and_stars(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 50)] + [(7, 7), (200, 201), (201, 200)]
    got = {r["node"]: r["root"] for r in components.connected(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(41)) and all(got[100 + i] == 100 for i in range(50)) and got[201] == 200 and len(got) == 93


def test_near_duplicates_of_edges(spark, edge):
    got = Counter((r["doc_id"], r["component_id"]) for r in simhash.near_duplicates(edge).collect())
    assert got[1, 1] == got[2, 1] == got[3, 1] == 1 and got[8, 8] == 2
    kept = simhash.deduplicate(edge)
    assert kept.columns == edge.columns
    assert Counter(r["doc_id"] for r in kept.collect()) == Counter([1, 4, 5, 6, 7, 8, 9, None])
    assert simhash.deduplicate(edge.limit(0)).count() == 0


def test_word_edits_are_near_duplicates(spark):
    r = random.Random(1)
    vocabulary = [f"w{i}" for i in range(5000)]
    rows = []
    for i in range(40):
        words = r.choices(vocabulary, k=r.randint(60, 400))
        rows.append((10 * i, " ".join(words)))
        words[r.randrange(len(words))] = "changed"
        rows.append((10 * i + 1, " ".join(words)))
    got = simhash.deduplicate(spark.createDataFrame(rows, "doc_id long, text string"))
    assert {x["doc_id"] for x in got.collect()} >= {10 * i for i in range(40)} and got.count() <= 42


# compaction


def test_store(spark, tmp_path, docs):
    store = compaction.ShardStore(spark, f"file://{tmp_path}/s", target_bytes=1 << 30, fan_in=3)
    for i in range(7):
        store.append(docs.where(f"doc_id % 7 = {i}"))
    before = store.manifest()[0]
    assert before == 7 and store.read(3).count() < store.read().count() == docs.count()
    store.compact()
    version, _, runs = store.manifest()
    assert version > 7 and len(runs) < 7 and all(r.generation <= 2 for r in runs) and sum(r.rows for r in runs) == docs.count()
    assert store.read(7).exceptAll(store.read()).count() == 0
    with pytest.raises(compaction.Conflict):
        store.commit(3, "{}", [])
    store.sweep()
    assert store.read().exceptAll(docs).count() == 0 and store.layout().count() == len(runs)


def test_a_large_arrival_of_small_files_is_compacted(spark, tmp_path):
    rows = spark.range(0, 6000, numPartitions=48).select("id", F.sha2(F.col("id").cast("string"), 512).alias("x"))
    store = compaction.ShardStore(spark, f"file://{tmp_path}/big", target_bytes=100_000, fan_in=4)
    store.append(rows)
    first = store.manifest()[2]
    assert len(first) == 48 and sum(r.size for r in first) > 4 * store.target and max(r.size for r in first) < store.target / 2
    store.compact()
    last = store.manifest()[2]
    assert len(last) <= 14 and sum(r.rows for r in last) == 6000 and store.read().exceptAll(rows).count() == 0
    assert max(r.size for r in last) <= 1.2 * store.target
    assert store.read(1).count() == 6000  # nothing is deleted before sweep()


def test_two_writers_cannot_both_commit(spark, tmp_path):
    from concurrent.futures import ThreadPoolExecutor

    stores = [compaction.ShardStore(spark, f"file://{tmp_path}/race") for _ in range(8)]
    spark.range(1).write.parquet(f"{tmp_path}/race/data/none")

    def go(i):
        try:
            return stores[i].commit(0, spark.range(1).schema.json(), [compaction.Shard(f"w{i}", 1, 1, 0)])
        except compaction.Conflict:
            return None

    with ThreadPoolExecutor(8) as pool:
        done = list(pool.map(go, range(8)))
    assert done.count(1) == 1 and done.count(None) == 7
    assert stores[0].manifest()[2][0].path == f"w{done.index(1)}"


def test_store_keeps_odd_rows(spark, tmp_path, edge):
    rows = edge.withColumn("source", F.when(F.col("doc_id") > 4, F.col("source")))
    rows = rows.withColumn("__batch", F.lit("own"))
    store = compaction.shard_documents(rows, f"file://{tmp_path}/e", fan_in=2)
    assert store.read().columns == rows.columns and store.read().exceptAll(rows).count() == 0 and store.read().count() == rows.count()


# top-k


@pytest.mark.parametrize("block_bytes", [400, 1 << 20])
def test_kd_tree_is_exact(spark, block_bytes):
    r = np.random.default_rng(3)
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(np.round(r.normal(size=(700, 6)), 1))]
    rows += [(1000, None), (1001, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (1002, [float("nan")] * 6), (1003, [float("inf")] * 6), (None, [1.0] * 6), (1050, [1.0, 2.0]), (5, rows[9][1]), (100, rows[30][1]), (150, rows[150][1])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("id", F.lit("clash")).withColumn("row", F.lit(1)).withColumn("v", F.lit(None).cast("string")).repartition(3)
    got = defaultdict(list)
    for x in kdtree.top_k(df, F.pmod(F.col("id"), F.lit(50)) == 0, shard=100, leaf=8, block_bytes=block_bytes).collect():
        got[x["query_id"]].append((x["rank"], x["score"], x["vec_id"]))
    good = [(i, np.floor(np.float32(v).astype(float) * 256)) for i, v in rows if i is not None and v is not None and all(c is not None and np.isfinite(c) for c in v)]
    want = defaultdict(list)
    for n, (q, v) in enumerate(good):
        if q % 50 == 0:
            scores = sorted(((-int(v @ w), i) for m, (i, w) in enumerate(good) if m != n and len(w) == len(v)))[:5]
            want[q] += [(rank, -s, i) for rank, (s, i) in enumerate(scores, 1)]
    assert {q: sorted(x) for q, x in got.items()} == {q: sorted(x) for q, x in want.items() if x}
    assert kdtree.top_k(df.limit(0), F.col("id") == 0).count() == 0


def test_tree_leaves_out_what_its_bounds_exclude():
    r = np.random.default_rng(1)
    v = np.floor(np.concatenate([r.normal(c, 0.3, size=(400, 3)) for c in ((9, 0, 0), (0, 9, 0), (-9, 0, 0), (0, -9, 0))]) * 256)
    ids, seen = np.arange(len(v)), []
    tree = kdtree.KDTree(ids, ids, v, 16)
    assert all((v[tree.rows[a:b]] >= lo).all() and (v[tree.rows[a:b]] <= hi).all() for a, b, lo, hi in zip(tree.begin, tree.end, tree.low, tree.high, strict=True))

    class Counted(kdtree.Best):
        def add(self, rows, ids, scores):
            seen.append(len(ids))
            super().add(rows, ids, scores)

    best = Counted(1, 5)
    kdtree.search(tree, np.array([0]), v[:1], best)
    order = np.argsort(-(v @ v[0]) + np.where(ids == 0, 1e18, 0), kind="stable")[:5]
    assert best.score[0].tolist() == (v[order] @ v[0]).tolist() and sum(seen) < 400


# licences


def test_license_edges(spark, edge):
    got = {(r["doc_id"], r["n_words"], r["n_base"], r["first_word"], r["last_word"], tuple(r["base_labels"])) for r in licenses.scan(edge).select("doc_id", "license.*").collect()}
    assert {(1, 0, 0, None, None, ()), (5, 0, 0, None, None, ()), (7, 60_000, 0, None, None, ()), (9, 11, 3, 3, 9, ("cc-by", "mit"))} <= got
    assert licenses.scan(edge.limit(0)).count() == 0


def test_prefix_filter_finds_all(spark):
    r = random.Random(4)
    words = "licensed under the apache license version 2 0 released mit cc by x y z".split()
    rows = [(i, "\n".join(" ".join(r.choices(words, k=r.randint(1, 25))) for _ in range(3))) for i in range(150)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(x["doc_id"], n["block"], n["label"]) for x in licenses.scan(df, threshold=0.7).select("doc_id", "license.notices").collect() for n in x["notices"]}
    want = set()
    for i, t in rows:
        for b, line in enumerate(t.split("\n")):
            for label, text in licenses.NOTICES:
                token = set(alnum_words(text.encode()))
                if len(token & set(alnum_words(line.encode()))) >= 0.7 * len(token) - 1e-9:
                    want.add((i, b, label))
    assert got == want and want


# language


def test_forward_backward_is_exact():
    r = np.random.default_rng(0)
    emission, trans, first = r.normal(size=(7, 3)), r.normal(size=(3, 3)), r.normal(size=3)
    start, length = np.array([0, 3, 5]), np.array([3, 2, 2])
    packed = crf_lang.Packed.of(start, length)
    post, pairs = crf_lang.forward_backward(np.exp(emission[packed.order].T), trans, first, packed.begin)
    got = np.empty((7, 3))
    got[packed.order] = post.T
    want, want_pairs = np.zeros((7, 3)), np.zeros((3, 3))
    from itertools import product

    for s, n in zip(start, length, strict=True):
        total, own, two = 0.0, np.zeros((n, 3)), np.zeros((3, 3))
        for y in product(range(3), repeat=int(n)):
            p = np.exp(first[y[0]] + sum(emission[s + i, c] for i, c in enumerate(y)) + sum(trans[a, b] for a, b in zip(y, y[1:], strict=False)))
            total += p
            for i, c in enumerate(y):
                own[i, c] += p
            for a, b in zip(y, y[1:], strict=False):
                two[a, b] += p
        want[s : s + n] = own / total
        want_pairs += two / total
    assert np.allclose(got, want) and np.allclose(pairs, want_pairs)


def test_held_out_accuracy_and_code_switching(spark, small):
    folder = small.replace("0.001", "0.01")
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    got = registry.op9_crf_language(spark, folder).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert got.where("lang = lang_pred").count() >= 0.96 * got.count()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in registry.op9_crf_language(spark, small).collect())
    by = {r["lang"]: r["text"] for r in docs.where("lang in ('de', 'es')").orderBy("doc_id").collect()}
    model = crf_lang.train(docs)
    mixed = by["de"].split("\n")[0] + "\n" + by["es"].split("\n")[0]
    spans = crf_lang.identify(spark.createDataFrame([(1, mixed)], "doc_id long, text string"), model, spans=True).first()["spans"]
    assert {s["lang"] for s in spans} >= {"de", "es"}


def test_language_edges(spark, edge, docs):
    model = crf_lang.train(docs)
    got = {r["doc_id"]: r["lang_pred"] for r in crf_lang.identify(edge, model).collect()}
    assert got[1] == got[2] == got[3] == got[5] == "und" and got[7] in model.labels
    assert crf_lang.keep_known(edge, model, 0.0).columns == edge.columns
    none = crf_lang.train(docs.where("lang is null"))
    assert {r["lang_pred"] for r in crf_lang.identify(edge, none).collect()} == {"und"} and crf_lang.keep_known(edge, none, 0.0).count() == 0
    assert crf_lang.identify(edge.limit(0), model).count() == 0


# BPE


def test_bpe_round_trip(spark, small, texts, edge):
    from topsieve import _tokenizer_assets as P

    path = P.path(registry.RANKS)
    enc = bpe.encoding(path, P.PATTERN)
    for r in registry.op10_byte_bpe(spark, small).collect():
        t = texts[r["doc_id"]] or ""
        ids = enc.encode_ordinary(t)
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (len(ids), hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
    out = bpe.encode_documents(edge, path, P.PATTERN)
    back = Counter((r["doc_id"], bytes(r["decoded"]).decode()) for r in bpe.decode_documents(out, path, P.PATTERN).collect())
    assert back == Counter((i, t or "") for i, t in EDGE)
    assert bpe.encode_documents(edge.limit(0), path, P.PATTERN).count() == 0


def test_pieces_change_nothing():
    from topsieve import _tokenizer_assets as P

    enc, r = bpe.encoding(P.path(registry.RANKS), P.PATTERN), random.Random(6)
    for _ in range(60):
        t = "".join(r.choices(["a", "Bc", " ", "  ", "\n", "\n\n ", "'s", "'", "é", "12", "!?", "\t", " ", "字"], k=400))
        parts = list(bpe.pieces(t, 20))
        assert "".join(parts) == t and len(parts) > 3
        assert [i for p in parts for i in enc.encode_ordinary(p)] == enc.encode_ordinary(t)
