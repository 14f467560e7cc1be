"""Strategies, corners and measures against plain sorting."""

import random

import pytest
from pyspark.sql import functions as F

from topsieve.functions.sizing import EveryKey, Estimated, FixedWidth, MedianOnly, NoBuckets, PerRun, Tapered
from topsieve.functions.spec import SortSpec
from topsieve.operators import baselines, merge
from topsieve.operators.finish import exact_take
from topsieve.operators.grouped import topk_grouped
from topsieve.operators.segmented import topk_segmented
from topsieve.operators.sieve import Options, buckets_of, metrics_of, relational_cutoff, sieve
from topsieve.measure import survivors
from topsieve.operators.topk import topk
from topsieve.plans.choose import choose
from topsieve.plans.waves import run_waves, split_groups
from topsieve.session import materialise
from topsieve.sources.tables import load


def frame(spark, n=400, seed=1, parts=3):
    r = random.Random(seed)
    rows = [(i, None if r.random() < 0.1 else float("nan") if r.random() < 0.1 else float(r.randint(0, 50)), r.choice(["a", "b", "", None, "ab"]), r.randint(-5, 5)) for i in range(n)]
    return spark.createDataFrame(rows, "id long, x double, s string, n int").repartition(parts)


SPECS = [("x", "id"), ("x desc", "id desc"), ("x nulls last", "id"), ("x desc nulls first", "id"), ("s desc", "n", "x desc", "id"), ("s nulls last", "n desc", "id"), ("n", "id")]


@pytest.mark.parametrize("keys", SPECS)
@pytest.mark.parametrize("strategy", ["sieve", "private", "queue"])
def test_orders(spark, keys, strategy):
    df, by = frame(spark), SortSpec.of(*keys)
    want = [r["id"] for r in df.orderBy(*by.order()).limit(60).collect()]
    assert [r["id"] for r in topk(df, by, 60, strategy=strategy, opts=Options(mem_rows=13, sizing=PerRun(5))).collect()] == want


@pytest.mark.parametrize("sizing", [NoBuckets(), MedianOnly(), FixedWidth(2), PerRun(50), EveryKey(), Tapered(), Estimated(PerRun(4), 0.0)])
@pytest.mark.parametrize("rungen", ["sort", "replacement", "merge"])
def test_sizing_and_run_generation(spark, sizing, rungen):
    df, by = frame(spark, 300, 2, 2), SortSpec.of("x", "id")
    want = [r["id"] for r in df.orderBy(*by.order()).limit(40).collect()]
    assert [r["id"] for r in topk(df, by, 40, strategy="sieve", opts=Options(mem_rows=10, sizing=sizing, rungen=rungen, fan_in=3)).collect()] == want


@pytest.mark.parametrize("k,m", [(1, 1), (5, 1), (400, 10), (1000, 10), (30, 1000), (399, 50)])
def test_corners(spark, k, m):
    df, by = frame(spark), SortSpec.of("x", "id")
    want = [r["id"] for r in df.orderBy(*by.order()).limit(k).collect()]
    assert [r["id"] for r in topk(df, by, k, strategy="sieve", opts=Options(mem_rows=m)).collect()] == want


def test_nothing(spark):
    df, by = frame(spark), SortSpec.of("x", "id")
    assert topk(df, by, 0).count() == 0
    for strategy in ("sieve", "queue", "keyscan", "waves"):
        assert topk(df.limit(0), by, 5, strategy=strategy).count() == 0


def test_equal_keys_and_sorted_input(spark):
    same = spark.range(500).select("id", F.lit(1).alias("x"))
    assert topk(same, SortSpec.of("x"), 20, strategy="sieve", opts=Options(mem_rows=7)).count() == 20
    up = spark.range(0, 2000, numPartitions=1)
    kept = materialise(sieve(up, SortSpec.of("id"), 100, Options(mem_rows=20)), "t")
    assert survivors(kept) <= 120
    down = materialise(sieve(up.sortWithinPartitions(F.desc("id")), SortSpec.of("id"), 100, Options(mem_rows=20)), "t")
    assert survivors(down) == 2000


def test_survivors_do_not_depend_on_the_distribution(spark):
    base = spark.range(1, 5001, numPartitions=1).select("id", F.pmod(F.col("id") * F.col("id") * 7919, F.lit(10007)).alias("r"))
    a = materialise(sieve(base, SortSpec.of("r", "id"), 200, Options(mem_rows=40)), "t")
    b = materialise(sieve(base.withColumn("r", F.exp(F.col("r") / 1000.0)), SortSpec.of("r", "id"), 200, Options(mem_rows=40)), "t")
    assert survivors(a) == survivors(b) < 2500


def test_more_buckets_keep_fewer_rows(spark):
    df = spark.range(1, 20001, numPartitions=1).select(F.pmod(F.col("id") * F.col("id") * F.col("id"), F.lit(1000003)).alias("r"))
    kept = [survivors(materialise(sieve(df, SortSpec.of("r"), 300, Options(mem_rows=70, sizing=s)), "t")) for s in (NoBuckets(), MedianOnly(), PerRun(5), PerRun(50))]
    assert kept[0] == 20000 and kept[1] > kept[2] > kept[3]


def test_waves_share_one_model(spark, small):
    df, by = load(spark, small, "lineitem").repartition(16), SortSpec.of("l_extendedprice", "l_orderkey", "l_partkey")
    stored = materialise(df, "t")
    staged = run_waves(stored, by, 90, Options(mem_rows=21))
    private = survivors(materialise(sieve(stored, by, 90, Options(mem_rows=21)), "t"))
    assert staged.waves > 2 and staged.measures["rows_out"] < private
    want = [r[0] for r in stored.orderBy(*by.order()).limit(90).select("l_orderkey").collect()]
    assert [r[0] for r in exact_take(staged.keyed, by, 90).select("l_orderkey").collect()] == want


def test_cutoff_reaches_the_scan(spark, small):
    by = SortSpec.of("l_orderkey")
    df = load(spark, small, "lineitem")
    plan = df.where(by.raw_not_after((0, 50), df))._jdf.queryExecution().executedPlan().toString()
    assert "LessThanOrEqual(l_orderkey,50)" in plan


def test_exact_take_without_queue(spark):
    df, by = frame(spark), SortSpec.of("x", "id")
    want = [r["id"] for r in df.orderBy(*by.order()).offset(50).limit(120).collect()]
    assert [r["id"] for r in exact_take(by.with_key(df), by, 120, 50, 4, queue_rows=0).collect()] == want


def test_groups(spark):
    df, by = frame(spark, 600, 5), SortSpec.of("x desc", "id")
    a = {r["id"] for r in topk_grouped(df, by, 25, ["s"], "window").collect()}
    assert a == {r["id"] for r in topk_grouped(df, by, 25, ["s"], "sieve").collect()}


def test_segments(spark):
    df = frame(spark)
    for k in (10, 150, 1000):
        want = [r["id"] for r in df.orderBy("n", F.desc("x"), "id").limit(k).collect()]
        assert [r["id"] for r in topk_segmented(df, SortSpec.of("n"), SortSpec.of("x desc", "id"), k, Options(mem_rows=9)).collect()] == want


def test_merges_and_floor(spark):
    df, by = frame(spark, 500, 3, 1), SortSpec.of("n", "x", "id")
    stored = materialise(sieve(df, by, 80, Options(mem_rows=30)), "t")
    runs = merge.manifest(stored, by)
    want = [r["id"] for r in df.orderBy(*by.order()).limit(80).collect()]
    for policy in ("lowest", "smallest"):
        out, seen = merge.merge_all(list(runs), by, 80, 3, policy)
        assert [r["id"] for r in out.collect()] == want and seen["steps"] > 0
    out, skipped = merge.merge_with_offset(runs, by, 20, 60)
    assert [r["id"] for r in out.collect()] == want[60:] and 0 <= skipped <= 60


def test_relational_cutoff_is_a_bound(spark):
    df, by = frame(spark, 500, 4, 1), SortSpec.of("n", "id")
    stored = materialise(sieve(df, by, 50, Options(mem_rows=20)), "t")
    last = relational_cutoff(buckets_of(stored, by), by, 50).select(*by.columns()).first()
    assert by.with_key(df).where(by.not_after(tuple(last))).count() >= 50


def test_baselines_agree(spark):
    df, by = frame(spark, 500, 6, 2), SortSpec.of("n desc", "id")
    want = [r["id"] for r in df.orderBy(*by.order()).limit(70).collect()]
    ids = lambda d: [r["id"] for r in d.collect()]
    assert ids(baselines.full_sort(df, by, 70)) == ids(baselines.range_partition(df, by, 70, 8)) == want
    for task in (baselines.full_sort_task(df, by, 70, 15), baselines.optimised_sort_task(df, by, 70, 15, 3), baselines.unfiltered(df, by, 70, 15)):
        assert ids(baselines.finish_task(task, by, 70)) == want


def test_choice(spark, small):
    df = load(spark, small, "lineitem")
    assert choose(df, 10).strategy == "queue" and choose(df, 20_000).strategy == "adaptive"
    many = materialise(df.repartition(6), "t")
    assert choose(many, 20_000).strategy == choose(many.where("l_quantity < 10").select("l_orderkey"), 20_000).strategy == "waves"
    assert choose(many.groupBy("l_orderkey").count(), 20_000).strategy == "adaptive"


@pytest.mark.parametrize("k,mem_bytes,switches", [(50, 1 << 20, 0), (50, 8_000, 1), (3000, 1 << 22, 0), (3000, 9_000, 1), (200, 30_000, 1)])
def test_queue_becomes_run_generation_in_mid_run(spark, k, mem_bytes, switches):
    """Rows are narrow at first and turn wide, so that k of them no longer fit."""
    rows = [(i * 7919 % 2003, "x" * (5 if i < 1200 else 600)) for i in range(2003)]
    df, by = spark.createDataFrame(rows, "id long, pad string").coalesce(1), SortSpec.of("id desc")
    opts = Options(mem_bytes=mem_bytes, rungen="adaptive")
    kept = materialise(sieve(df, by, k, opts), "t")
    seen = {r[0]: r[1] for r in metrics_of(kept).collect()}
    assert seen["switches"] == switches and seen["rows_in"] == 2003
    want = [r["id"] for r in df.orderBy(F.desc("id")).limit(k).collect()]
    assert [r["id"] for r in topk(df, by, k, strategy="adaptive", opts=opts).collect()] == want
    assert [r["id"] for r in topk(df, by, k, strategy="auto", opts=opts).collect()] == want


def test_waves_keep_filters_and_copy_nothing(spark, small):
    by = SortSpec.of("l_extendedprice", "l_orderkey", "l_partkey")
    stored = materialise(load(spark, small, "lineitem").repartition(16), "t")
    df = stored.where("l_quantity < 20").select("l_orderkey", "l_partkey", "l_extendedprice")
    files = split_groups(df, first=2)[0]
    assert len(files) == 2
    plan = df.where(F.col("_metadata.file_path").isin(files))._jdf.queryExecution()
    assert plan.executedPlan().toString().count("FileScan") == 1
    assert df.where(F.col("_metadata.file_path").isin(files)).rdd.getNumPartitions() <= 2
    staged = run_waves(df, by, 90, Options(mem_rows=21))
    assert staged.waves > 2 and staged.measures["rows_in"] <= df.count()
    want = [r[0] for r in df.orderBy(*by.order()).limit(90).collect()]
    assert [r["l_orderkey"] for r in exact_take(staged.keyed, by, 90).collect()] == want


def test_external_merges_leave_no_files(spark, tmp_path, monkeypatch):
    import os

    import pyarrow as pa

    from topsieve.functions import rungen
    from topsieve.functions.model import CutoffModel

    monkeypatch.setenv("SPARK_LOCAL_DIRS", str(tmp_path))
    monkeypatch.setattr(rungen, "BATCH", 7)
    by, r = SortSpec.of("x"), random.Random(8)
    values = [r.randint(0, 500) for _ in range(900)]
    table = pa.table({"__r0": pa.array([0] * 900, pa.int8()), "__k0": pa.array(values, pa.int64())})
    for merges in (None, 1, 0):
        writer = rungen.RunWriter(by, CutoffModel(100), NoBuckets(), 100, frozenset({"admit", "spill"}), True, rungen.Counters())
        out = [t for _, t in rungen.early_merge(100, 3, merges)(iter([table.slice(0, 500), table.slice(500)]), by, 25, writer)]
        assert pa.concat_tables(out).column("__k0").to_pylist() == sorted(values)[:100]
        assert os.listdir(tmp_path) == []


def test_reserved_names_and_staging(spark, tmp_path):
    import os

    from topsieve.session import shared_folder, staging

    with pytest.raises(ValueError):
        topk(spark.range(3).withColumn("__k0", F.lit(1)), SortSpec.of("id"), 2, strategy="sieve")
    top = shared_folder(spark).removeprefix("file:")
    before = set(os.listdir(top))
    with staging(spark):
        assert materialise(spark.range(5), "gone").count() == 5
        assert set(os.listdir(top)) != before
    assert set(os.listdir(top)) == before


def test_groups_of_tasks_are_tightened(spark):
    from topsieve.functions.sizing import PerGroup
    from topsieve.operators.grouped import group_buckets

    df, by = spark.range(0, 40_000, numPartitions=1).select("id", F.pmod("id", F.lit(3)).alias("g"), F.pmod(F.col("id") * 7919, F.lit(40_009)).alias("v")), SortSpec.of("v")
    buckets = group_buckets(by.with_key(df), by, 100, ["g"], PerGroup(2, 200))
    assert buckets.count() < 60  # not a row for every batch and group
    got = {(r["g"], r["v"]) for r in topk_grouped(df, by, 100, ["g"], "sieve").collect()}
    assert got == {(r["g"], r["v"]) for r in topk_grouped(df, by, 100, ["g"], "window").collect()}


def test_segments_beyond_the_queue(spark, monkeypatch):
    from topsieve.operators import segmented

    monkeypatch.setattr(segmented, "QUEUE_ROWS", 0)
    df = frame(spark)
    for k in (10, 150, 399, 1000):
        want = [r["id"] for r in df.orderBy("n", F.desc("x"), "id").limit(k).collect()]
        assert [r["id"] for r in topk_segmented(df, SortSpec.of("n"), SortSpec.of("x desc", "id"), k, Options(mem_rows=9)).collect()] == want
