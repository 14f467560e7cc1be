"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Times are medians of $BENCH_REPEAT runs after one that warms up. `measures` has what the paper reports: runs and rows spilled by the filtered operator and by the baselines in one
task, the reduction, and speed-ups against the optimised and the full external sort of the same harness."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402

from topsieve import workloads  # noqa: E402
from topsieve.functions.spec import SortSpec  # noqa: E402
from topsieve.operators import baselines  # noqa: E402
from topsieve.operators.grouped import topk_grouped  # noqa: E402
from topsieve.operators.sieve import Options  # noqa: E402
from topsieve.operators.topk import topk  # noqa: E402
from topsieve.session import ship  # noqa: E402
from topsieve.sources.tables import load  # noqa: E402


def main() -> None:
    sf_dir, cpus, repeat = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_REPEAT", "3"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    ship(spark)
    lines = load(spark, sf_dir, "lineitem")
    n = lines.count()
    k = int(n / workloads.N_BY_K)
    m = int(k / workloads.K_BY_M)
    by, opts = SortSpec.of("l_orderkey"), Options(mem_rows=m)
    events = load(spark, sf_dir, "events")
    queries = {
        "topk_sieve": lambda: topk(lines, by, k, strategy="sieve", opts=opts),
        "topk_auto": lambda: topk(lines, by, k),
        "topk_adaptive": lambda: topk(lines, by, k, strategy="adaptive"),
        "topk_queue": lambda: topk(lines, by, k, strategy="queue"),
        "topk_waves": lambda: topk(lines, by, k, strategy="waves", opts=opts),
        "topk_keyscan": lambda: topk(lines, by, k, strategy="keyscan"),
        "topk_half": lambda: topk(lines, by, n // 2, strategy="sieve", opts=Options(mem_rows=50_000)),
        "base_full_sort": lambda: baselines.full_sort(lines, by, k),
        "base_range_partition": lambda: baselines.range_partition(lines, by, k),
        "topk_offset": lambda: topk(lines, by, k, 2 * k, strategy="sieve", opts=opts),
        "topk_grouped_sieve": lambda: topk_grouped(events, SortSpec.of("value desc", "event_id"), 2000, ["event_type"], "sieve"),
    }
    seconds = {}
    for name, make in queries.items():
        took = []
        for _ in range(repeat + 1):
            began = time.perf_counter()
            make().write.format("noop").mode("overwrite").save()
            took.append(time.perf_counter() - began)
        seconds[name] = round(sorted(took[1:])[(repeat - 1) // 2], 3)
    one = workloads.one_partition(lines)
    rows = {}
    for _ in range(2):  # the second time counts
        rows = {r["method"]: r for r in workloads.compare(spark, "bench", one, by, n, k, m, methods=("full", "optimised", "unfiltered", "sieve"))}
    measures = {name: {"runs": r["runs"], "rows_spilled": r["rows_spilled"], "seconds": round(r["seconds"], 3)} for name, r in rows.items()}
    measures["reduction_vs_full"] = round(rows["full"]["rows_spilled"] / rows["sieve"]["rows_spilled"], 2)
    measures["reduction_vs_optimised"] = round(rows["optimised"]["rows_spilled"] / rows["sieve"]["rows_spilled"], 2)
    measures["speedup_vs_full"] = round(rows["full"]["seconds"] / rows["sieve"]["seconds"], 2)
    measures["speedup_vs_optimised"] = round(rows["optimised"]["seconds"] / rows["sieve"]["seconds"], 2)
    hostile = {r["method"]: r for r in (x.asDict() for x in workloads.adversarial(spark, sf_dir).collect())}
    measures["adversarial_overhead"] = round(hostile["sieve"]["seconds"] / hostile["unfiltered"]["seconds"] - 1, 3)
    print(json.dumps({"metric": "sum of headline query times", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1], "measures": measures}))
    spark.stop()


if __name__ == "__main__":
    main()
