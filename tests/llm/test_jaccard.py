"""Near duplicates by exact Jaccard similarity against brute force, with planted pairs on both sides of the threshold."""

import random
import time
from fractions import Fraction
from pathlib import Path

from topsieve.llm import jaccard, simhash


def brute_groups(texts, k=5):
    """id -> smallest id that chains of pairs with similarity 0.8 or more reach, from words and Python sets alone."""
    sets = {}
    for i, t in texts.items():
        words = (t or "").lower().split()
        sets[i] = frozenset(tuple(words[j : j + k]) for j in range(max(1, len(words) - k + 1))) if words else frozenset()
    ids, low = sorted(sets), {i: i for i in sets}

    def root(i):
        while low[i] != i:
            i = low[i]
        return i

    for n, i in enumerate(ids):
        for j in ids[n + 1 :]:
            a, b = sets[i], sets[j]
            if a == b or 5 * len(a & b) >= 4 * len(a | b):
                x, y = root(i), root(j)
                low[max(x, y)] = min(x, y)
    return {i: root(i) for i in ids}


def edited(words, times, r):
    words = list(words)
    for _ in range(times):
        words[r.randrange(len(words))] = f"new{r.random()}"
    return words


def planted(r):
    """Pairs from well above to well below 0.8, many copies of one text, chains, and a passage that many short texts share."""
    vocabulary = [f"w{i}" for i in range(3000)]
    rows = []
    for _ in range(120):
        words = r.choices(vocabulary, k=r.randint(8, 200))
        rows += [words, edited(words, max(1, round(len(words) * r.uniform(0.005, 0.06))), r)]
    hot = r.choices(vocabulary, k=90)
    rows += [edited(hot, r.randint(1, 4), r) for _ in range(60)]
    passage = r.choices(vocabulary, k=40)
    rows += [[*passage, *r.choices(vocabulary, k=r.randint(1, 40))] for _ in range(60)]
    return {i: " ".join(w) for i, w in enumerate(rows)} | {9000: None, 9001: "", 9002: "one", 9003: "ONE"}


def test_near_copies_are_exact(spark):
    texts = planted(random.Random(4))
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = brute_groups(texts)
    assert {r["doc_id"]: r["component_id"] for r in jaccard.near_copies(df).collect()} == want
    assert {r["doc_id"] for r in simhash.deduplicate(df).collect()} == set(want.values())


def test_near_copies_of_the_given_documents(spark, small):
    df = spark.read.parquet(f"{small}/documents.parquet")
    want = brute_groups({r["doc_id"]: r["text"] for r in df.collect()})
    assert {r["doc_id"]: r["component_id"] for r in jaccard.near_copies(df).collect()} == want


def test_the_threshold_itself_is_linked(spark):
    # 16 of 20 shingles are 0.8 exactly, 15 of 20 are below
    words = [f"a{i}" for i in range(20)]
    cases = {1: words, 2: [*words, *"bcde"], 3: [f"z{i}" for i in range(19)]}
    cases[4] = [*cases[3], *"bcdef"]
    got = {r["doc_id"]: r["component_id"] for r in jaccard.near_copies(spark.createDataFrame([(i, " ".join(w)) for i, w in cases.items()], "doc_id long, text string"), threshold=Fraction(4, 5)).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 4}


def test_no_pair_at_the_threshold_is_lost(spark):
    r = random.Random(8)
    rows = []
    for i in range(600):
        words = [f"{i}x{r.random()}" for _ in range(84)]
        more = [f"{i}y{j}" for j in range(20 if i % 2 else 21)]
        rows += [(2 * i, " ".join(words)), (2 * i + 1, " ".join([*words, *more]))]
    got = {x["doc_id"]: x["component_id"] for x in jaccard.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    # 80 of 100 shingles are linked, 80 of 101 are not
    assert all(got[2 * i + 1] == (2 * i if i % 2 else 2 * i + 1) for i in range(600))


def shuffle_files(spark):
    blocks = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager().getAllFiles()
    return {f for i in range(blocks.size()) if (f := blocks.apply(i).getName()).startswith("shuffle_")}


def test_nothing_wide_stays_on_disk(spark, tmp_path):
    """Neither shuffle files of staged tables nor prefixes and whole sets are left once they have been read."""
    r, before = random.Random(3), shuffle_files(spark)
    texts = planted(r)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(3)
    seen = []

    def staged(df, name, real=jaccard.materialise):
        out = real(df, name)
        seen.append(out)
        return out

    old, jaccard.materialise = jaccard.materialise, staged
    try:
        got = {x["doc_id"]: x["component_id"] for x in jaccard.near_copies(docs).collect()}
    finally:
        jaccard.materialise = old
    assert got == brute_groups(texts)
    there = [x for x in seen if (Path(x.inputFiles()[0].removeprefix("file://")).exists() if x.inputFiles() else False)]
    assert len(there) < len(seen) and not any({"prefix", "s"} & set(x.columns) for x in there)
    time.sleep(2)  # Spark deletes them beside the next query
    # the last query alone, which is collected and not stored, may have left some
    assert len({f.split("_")[1] for f in shuffle_files(spark) - before}) <= 8
