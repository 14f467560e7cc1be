"""Running top-k over batches."""

from topsieve.functions.spec import SortSpec
from topsieve.operators.sieve import Options
from topsieve.streaming.running import RunningTopK, keyed_topk, windowed, window_topk


def test_batches_and_replay(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    by = SortSpec.of("value desc", "event_id")
    top = RunningTopK(spark, f"file://{tmp_path}/top", by, 50, Options(mem_rows=20))
    parts = [events.where(f"event_id % 3 = {i}") for i in range(3)]
    for i, p in enumerate(parts):
        top(p, i)
    top(parts[1], 1)
    want = [r["event_id"] for r in events.orderBy(*by.order()).limit(50).collect()]
    assert [r["event_id"] for r in top.result().collect()] == want


def test_keyed_state(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    stream = spark.readStream.schema(events.schema).option("pathGlobFilter", "events.parquet").parquet(small)
    q = keyed_topk(stream, "event_type", "value", 3).writeStream.outputMode("update").format("memory").queryName("keyed").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r["event_type"]: r["values"] for r in spark.table("keyed").collect()}
    for kind, values in got.items():
        want = [r["value"] for r in events.where(events["event_type"] == kind).orderBy("value", ascending=False).limit(3).collect()]
        assert values == want


def test_windows(spark, small):
    rows = windowed(spark.read.parquet(f"{small}/events.parquet"), "ts", "1 hour", "6 hours")
    top = window_topk(rows, SortSpec.of("value desc", "event_id"), 2)
    assert top.groupBy("window").count().where("count > 2").count() == 0
