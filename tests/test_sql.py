"""The SQL surface, other sources, approximate answers and measures."""

from pyspark.sql import functions as F

from topsieve import measure
from topsieve.functions.sql import register, sql
from topsieve.functions.spec import SortSpec
from topsieve.operators import approx, relops
from topsieve.operators.sieve import Options, sieve
from topsieve.operators.topk import topk
from topsieve.session import materialise
from topsieve.sources.tables import load, read, write_ordered


def test_registered_functions(spark, small):
    register(spark)
    load(spark, small, "orders").createOrReplaceTempView("orders")
    got = spark.sql("SELECT o_orderpriority, run_histogram(o_totalprice, 50) AS h FROM orders GROUP BY o_orderpriority").withColumn("c", F.expr("cutoff(h, 100)")).collect()
    prices = {}
    for r in load(spark, small, "orders").collect():
        prices.setdefault(r["o_orderpriority"], []).append(r["o_totalprice"])
    assert all(r["c"] == sorted(prices[r["o_orderpriority"]])[99] for r in got)
    assert spark.sql("SELECT max(run) FROM topsieve_trace(1000000, 5000, 1000, 10)").first()[0] == 39
    want = [r[0] for r in spark.sql("SELECT o_orderkey FROM orders WHERE o_totalprice > 1000 ORDER BY o_totalprice DESC, o_orderkey LIMIT 30").collect()]
    assert [r["o_orderkey"] for r in sql(spark, "SELECT * FROM orders WHERE o_totalprice > 1000", ["o_totalprice desc", "o_orderkey"], 30, strategy="sieve", opts=Options(mem_rows=9)).collect()] == want


def test_sources_and_ordered_sink(spark, small, tmp_path):
    df, by = load(spark, small, "customer"), SortSpec.of("c_acctbal desc", "c_custkey")
    write_ordered(df, by, f"{tmp_path}/o", 3)
    back = [r["c_custkey"] for f in sorted((tmp_path / "o").glob("part-*")) for r in spark.read.parquet(str(f)).collect()]
    assert back == [r["c_custkey"] for r in df.orderBy(*by.order()).collect()]
    for kind in ("csv", "json", "orc"):
        df.write.format(kind).option("header", "true").save(f"{tmp_path}/{kind}")
        assert read(spark, f"{tmp_path}/{kind}", kind, df.schema, header="true").count() == df.count()


def test_approximate(spark, small):
    e, by = load(spark, small, "events", 3), SortSpec.of("value desc", "event_id")
    got, seen = approx.topk_approx(e, by, 100, count_tol=0.1)
    assert 90 <= got.count() == seen.rows <= 110
    exact = topk(e, by, 100, strategy="queue")
    assert measure.overlap(exact, got, ["event_id"])["overlap"] >= 0.9
    near, _ = approx.topk_approx(e, by, 100, rank_tol=0.2)
    assert near.count() == 100 and near.join(topk(e, by, 120, strategy="queue"), "event_id", "left_anti").count() == 0


def test_measures(spark, small):
    df, by = load(spark, small, "lineitem").coalesce(1), SortSpec.of("l_extendedprice")
    stored = materialise(sieve(df, by, 90, Options(mem_rows=21)), "t")
    c = measure.counters(stored)
    assert c["rows_in"] == 6000 == c["dropped_admit"] + c["dropped_spill"] + c["rows_out"] and c["rows_out"] == measure.survivors(stored) < 700
    assert 1 <= measure.cutoff_ratio(stored, df, by, 90) < 1.4


def test_as_of(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9), (None, 3)], "k int, t int")
    right = spark.createDataFrame([(1, 4, 40), (1, 5, 50), (1, 5, 51), (2, 10, 1), (None, 1, 7)], "k int, t int, v int")
    got = {(r["k"], r["t"]): r["last_v"] for r in relops.as_of(left, right, "k", "t", "t", ["v"]).collect()}
    assert got == {(1, 5): 51, (1, 1): None, (2, 9): None, (None, 3): 7}
