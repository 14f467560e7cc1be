"""Queries of the published tables read the given table: each against its SQL, and a changed table changes the result."""

import duckdb
import pytest

from topsieve import registry, workloads
from topsieve.sources.tables import load

NAMES = [f"{kind}_{name}" for kind in ("analysis", "workload_table") for name in ("buckets", "output", "input", "input_median")] + ["analysis_trace"]


def sql_rows(folder, query):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{folder}/lineitem.parquet'")
    return sorted(con.execute(query).fetchall())


@pytest.mark.parametrize("name", NAMES)
def test_against_sql(spark, small, name):
    folder = small.replace("0.001", "0.01")
    got = registry.queries()[name](spark, folder)
    assert sorted(map(tuple, got.collect())) == sql_rows(folder, registry.oracle_sql()[name])


def test_rows_of_the_table_count(spark, small, tmp_path):
    load(spark, small, "lineitem").limit(2000).coalesce(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    assert {r["n"] for r in registry.queries()["analysis_buckets"](spark, str(tmp_path)).collect()} == {2000}
    assert {r["n"] for r in registry.queries()["workload_table_buckets"](spark, str(tmp_path)).collect()} == {2000}


def test_inputs_together_are_inputs_alone(spark, small):
    """One operator for each input, side by side, counts what it counts alone; no table is staged."""
    df, by = load(spark, small, "lineitem"), workloads.SortSpec.of("l_orderkey")
    together = workloads.sieved_together(spark, [(workloads.share_of(df, s), by, 90, 21, b) for s in (0.25, 1.0) for b in (0, 1, 50)])
    alone = [workloads.sieved(workloads.part_of(df, s)[0], by, 90, 21, b) for s in (0.25, 1.0) for b in (0, 1, 50)]
    assert [(c["spilled"], c["runs"], c["rows_in"]) for c in together] == [(c["spilled"], c["runs"], c["rows_in"]) for c in alone]


def input_of_stages(spark):
    """For each stage that Spark has run in this session, the bytes and records of input that its tasks have read."""
    sc, gateway = spark.sparkContext._jsc.sc(), spark.sparkContext._gateway
    sc.listenerBus().waitUntilEmpty()
    stages = sc.statusStore().stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    return {(x.stageId(), x.attemptId()): (x.inputBytes(), x.inputRecords()) for x in (stages.apply(i) for i in range(stages.size()))}


READING = ["workload_table_buckets", "workload_table_input", "workload_table_input_median", "analysis_input", "analysis_input_median", "analysis_output"]


@pytest.mark.parametrize("name", READING)
def test_tasks_read_another_table(spark, small, tmp_path, name):
    """2,000 rows, ten years later: Spark's tasks read them all from the file, and sizes, places and keys are those that SQL finds there. Whether real runs are near ideal ones is left out: so few rows
    have runs of two."""
    duckdb.connect().execute(f"COPY (SELECT * REPLACE (l_shipdate + INTERVAL 10 YEAR AS l_shipdate) FROM '{small}/lineitem.parquet' LIMIT 2000) TO '{tmp_path}/lineitem.parquet' (FORMAT parquet)")
    before, columns = input_of_stages(spark), 3 if name.startswith("workload_") else None
    got = registry.queries()[name](spark, str(tmp_path)).collect()
    of_files = [records for stage, (size, records) in input_of_stages(spark).items() if stage not in before and size > 0]
    assert sum(of_files) >= 2000
    assert sorted(tuple(r)[:columns] for r in got) == sorted(r[:columns] for r in sql_rows(tmp_path, registry.oracle_sql()[name]))
    assert max(r["n"] for r in got) == 2000
