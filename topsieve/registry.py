"""Queries of the library's own operators and the SQL they are held against. Every query runs over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workloads
from .functions.sizing import EveryKey, FixedWidth, MedianOnly, NoBuckets, PerGroup, Tapered
from .functions.spec import FunctionalDependency, SortKey, SortSpec
from .operators import approx, baselines, merge, relops
from .operators.finish import exact_take
from .operators.grouped import topk_grouped
from .operators.segmented import topk_segmented
from .operators.sieve import Options, buckets_of, relational_cutoff, rows_of, sieve
from .operators.topk import keyscan, topk, topk_per_row
from .plans import analysis
from .session import materialise
from .sources.tables import load, log_normal, mixed_rank, power_law

LINE = "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate".split()
K, M = 900, 210
OPTS = Options(mem_rows=M)
_Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def _order(*first: str, table=LINE) -> SortSpec:
    """`first`, then all other columns: a total order."""
    keys = SortSpec.of(*first).keys
    return SortSpec(keys + tuple(SortKey(c) for c in table if c not in {k.expr for k in keys}))


def _sql_order(by: SortSpec) -> str:
    return ", ".join(f"{k.expr} {'ASC' if k.asc else 'DESC'} NULLS {'FIRST' if k.nulls_lead else 'LAST'}" for k in by.keys)


def _add(name: str, f: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    _Q[name] = f
    if sql:
        _SQL[name] = sql


def _line(spark: SparkSession, sf: str, parts: int | None = None) -> DataFrame:
    return load(spark, sf, "lineitem", parts)


def _topk(name: str, by: SortSpec, k: int = K, offset: int = 0, table: str = "lineitem", cols: str = "*", parts: int | None = None, source: str | None = None, **options) -> None:
    options = {"strategy": "sieve", "opts": OPTS} | options
    _add(name, lambda s, d: topk(load(s, d, table, parts), by, k, offset, **options).selectExpr(*cols.split(", ")), f"SELECT {cols} FROM {source or table} ORDER BY {_sql_order(by)} LIMIT {k} OFFSET {offset}")


MAIN = _order("l_orderkey")
_topk("topk_main", MAIN)
_topk("topk_desc", _order("l_extendedprice desc"))
_topk("topk_multi_key_mixed", _order("l_returnflag desc", "l_quantity", "l_shipdate desc"))
_topk("topk_string_key", _order("p_name desc", table=["p_partkey"]), table="part", k=200)
_topk("topk_timestamp_key", _order("l_shipdate desc"))
_topk("topk_k_exceeds_n", SortSpec.of("s_acctbal", "s_suppkey"), table="supplier", k=100_000)
_topk("topk_queue_branch", MAIN, strategy="queue")
_topk("topk_auto", MAIN, strategy="auto", opts=Options())
_topk("topk_adaptive_queue", MAIN, strategy="adaptive", opts=Options(mem_rows=2 * K))
_topk("topk_adaptive_switch", MAIN, strategy="adaptive", opts=OPTS)
_topk("topk_auto_large", MAIN, k=20_000, strategy="auto", opts=Options(mem_rows=3_000, rungen="adaptive"))
_topk("topk_replacement_selection", MAIN, opts=OPTS.but(rungen="replacement"))
_topk("topk_median_only", MAIN, opts=OPTS.but(sizing=MedianOnly()))
_topk("topk_no_buckets", MAIN, opts=OPTS.but(sizing=NoBuckets()))
_topk("topk_every_key", MAIN, opts=OPTS.but(sizing=EveryKey()))
_topk("topk_fixed_width", MAIN, opts=OPTS.but(sizing=FixedWidth(8)))
_topk("topk_tapered", MAIN, opts=OPTS.but(sizing=Tapered()))
_topk("topk_consolidated", MAIN, opts=OPTS.but(model_bytes=2_000))
_topk("topk_admit_only", MAIN, opts=OPTS.but(filter_at=frozenset({"admit"})))
_topk("topk_spill_only", MAIN, opts=OPTS.but(filter_at=frozenset({"spill"})))
_topk("topk_no_refinement", MAIN, opts=OPTS.but(refine=False))
_topk("topk_bytes_budget", MAIN, opts=Options(mem_bytes=20_000))
_topk("topk_private", MAIN, strategy="private", parts=16)
_topk("topk_waves", MAIN, strategy="waves")
_FILTERED = "l_quantity < 30 AND l_returnflag <> 'R'"
_add("topk_waves_filtered", lambda s, d: topk(load(s, d, "lineitem").where(_FILTERED), MAIN, K, strategy="waves", opts=OPTS), f"SELECT * FROM lineitem WHERE {_FILTERED} ORDER BY {', '.join(LINE)} LIMIT {K}")
_add("topk_waves_of_join", lambda s, d: topk(load(s, d, "orders").join(load(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "o_totalprice", "c_name"), SortSpec.of("o_totalprice desc", "o_orderkey"), 300, strategy="waves", opts=OPTS), "SELECT o_orderkey, o_totalprice, c_name FROM orders JOIN customer ON o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 300")
_topk("topk_pushback", MAIN, strategy="pushback")
_topk("topk_keyscan", _order("l_extendedprice"), strategy="keyscan")
_topk("topk_offset", SortSpec.of("o_totalprice desc", "o_orderkey"), table="orders", k=500, offset=700)
_topk("topk_offset_pages", SortSpec.of("ts desc", "event_id"), table="events", k=100, offset=2_000)
_topk("topk_wide_rows", SortSpec.of("n_chars desc", "doc_id"), table="documents", k=150, opts=Options(mem_bytes=200_000), cols="doc_id, n_chars, lang, source")
_topk("topk_pages", SortSpec.of("length(html) desc", "page_id"), table="pages", k=60, opts=Options(mem_bytes=200_000), cols="page_id, url")
_topk("topk_fd_reduced", SortSpec.of("o_orderkey", "o_totalprice", "o_orderdate desc"), table="orders", k=400, dependencies=[FunctionalDependency.of("o_orderkey", "o_totalprice o_orderdate")])


def _nulled(df: DataFrame) -> DataFrame:
    return df.withColumn("v", F.expr("CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END"))


for _place in ("first", "last"):
    _by = SortSpec.of(f"v nulls {_place}", "event_id")
    _add(f"topk_nulls_{_place}", lambda s, d, by=_by: topk(_nulled(load(s, d, "events")).select("event_id", "user_id", "v"), by, K, strategy="sieve", opts=OPTS), f"SELECT event_id, user_id, v FROM (SELECT *, CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END AS v FROM events) ORDER BY {_sql_order(_by)} LIMIT {K}")

_add("topk_json_key", lambda s, d: topk(load(s, d, "events").withColumn("j", F.get_json_object("props", "$.k").cast("long")).select("event_id", "j"), SortSpec.of("j desc nulls last", "event_id"), K, strategy="sieve", opts=OPTS), f"SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS j FROM events ORDER BY j DESC NULLS LAST, event_id LIMIT {K}")
_RANK = "((l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 31 + l_linenumber) % 60000 + 1)"
_ALL = ", ".join(LINE)
for _z in workloads.SHAPES:
    _tie = SortSpec.of("key", *LINE)
    _add(f"topk_powerlaw_{round(_z * 100):03d}", lambda s, d, z=_z, by=_tie: topk(power_law(_line(s, d), z, 60_000), by, K, strategy="sieve", opts=OPTS).drop("key"), f"SELECT {_ALL}, {_RANK}::BIGINT AS r FROM lineitem ORDER BY r DESC, {_ALL} LIMIT {K}")
_V = "((l_orderkey * 15485863 + l_suppkey * 32452843 + l_linenumber) % 60000 + 1) / 60001.0::DOUBLE"
_add("topk_lognormal", lambda s, d: topk(log_normal(_line(s, d), 60_000), SortSpec.of("key", *LINE), K, strategy="sieve", opts=OPTS).drop("key"), f"SELECT {_ALL} FROM lineitem ORDER BY round(exp(2 * (sqrt(-2 * ln({_RANK} / 60001.0::DOUBLE)) * cos(2 * 3.141592653589793::DOUBLE * {_V}))), 6), {_ALL} LIMIT {K}")
_add("topk_ties_any", lambda s, d: topk(_line(s, d), MAIN, K, strategy="sieve", opts=OPTS, ties="any"), f"SELECT * FROM lineitem ORDER BY {', '.join(LINE)} LIMIT {K}")
_topk("topk_keyscan_text", _order("p_name", table=["p_partkey"]), table="part", k=150, strategy="keyscan")
_topk("topk_spill_steps", MAIN, opts=OPTS.but(rungen="replacement", steps=2))
_add("topk_with_ties", lambda s, d: topk(_line(s, d), SortSpec.of("l_quantity"), K, strategy="sieve", opts=OPTS, ties="with"), f"SELECT {_ALL} FROM (SELECT *, rank() OVER (ORDER BY l_quantity) AS rk FROM lineitem) WHERE rk <= {K}")


def _score(s: SparkSession, d: str) -> DataFrame:
    dot = F.aggregate(F.transform("embedding", lambda x, i: F.floor(x.cast("double") * 256) * (i % 7 - 3)), F.lit(0).cast("long"), lambda a, x: a + x)
    return topk(load(s, d, "embeddings").select("vec_id", dot.alias("score")), SortSpec.of("score desc", "vec_id"), 100, strategy="sieve", opts=Options(mem_rows=20))


_add("topk_score", _score, "SELECT vec_id, list_sum(list_transform(embedding, lambda x, i: floor(x::DOUBLE * 256) * ((i - 1) % 7 - 3)))::BIGINT AS score FROM embeddings ORDER BY score DESC, vec_id LIMIT 100")

# partly ordered input, groups, merges

_add("topk_segmented", lambda s, d: topk_segmented(load(s, d, "conversations"), SortSpec.of("conv_id"), SortSpec.of("length(text) desc", "turn"), 300, OPTS), "SELECT * FROM conversations ORDER BY conv_id NULLS FIRST, length(text) DESC NULLS LAST, turn NULLS FIRST LIMIT 300")
_add("topk_segmented_first_only", lambda s, d: topk_segmented(load(s, d, "lineitem"), SortSpec.of("l_returnflag"), SortSpec(MAIN.keys), 500, OPTS, "sieve"), f"SELECT * FROM lineitem ORDER BY l_returnflag, {_ALL} LIMIT 500")
_GROUP = SortSpec.of("c_acctbal desc", "c_custkey")
_SQL_GROUP = "SELECT * EXCLUDE (rn) FROM (SELECT *, row_number() OVER (PARTITION BY {g} ORDER BY {o}) AS rn FROM {t}) WHERE rn <= {k}"
_add("topk_grouped_small", lambda s, d: topk_grouped(load(s, d, "customer"), _GROUP, 10, ["c_nationkey"]), _SQL_GROUP.format(g="c_nationkey", o="c_acctbal DESC, c_custkey", t="customer", k=10))
_add("topk_grouped_sieve", lambda s, d: topk_grouped(load(s, d, "events"), SortSpec.of("value desc", "event_id"), 300, ["event_type"], "sieve"), _SQL_GROUP.format(g="event_type", o="value DESC, event_id", t="events", k=300))
_add("topk_grouped_sparse_groups", lambda s, d: topk_grouped(load(s, d, "part"), SortSpec.of("p_retailprice", "p_partkey"), 40, ["p_brand"], "sieve", PerGroup(20, 10)), _SQL_GROUP.format(g="p_brand", o="p_retailprice, p_partkey", t="part", k=40))


def _merged(policy: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        by = SortSpec.of("o_totalprice", "o_orderkey")
        runs = materialise(sieve(load(s, d, "orders").coalesce(1), by, 200, Options(mem_rows=150)), "merge")
        return merge.merge_all(merge.manifest(runs, by), by, 200, 4, policy)[0]

    return run


for _p, _n in (("lowest", "merge_lowest_keys"), ("smallest", "merge_smallest")):
    _add(_n, _merged(_p), "SELECT * FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 200")


def _merge_offset(s: SparkSession, d: str) -> DataFrame:
    by = SortSpec.of("o_totalprice", "o_orderkey")
    runs = materialise(sieve(load(s, d, "orders").coalesce(1), by, 400, Options(mem_rows=300)), "merge")
    return merge.merge_with_offset(merge.manifest(runs, by), by, 150, 250)[0]


_add("merge_offset_floor", _merge_offset, "SELECT * FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 150 OFFSET 250")
_add("finish_exact_take", lambda s, d: exact_take(MAIN.with_key(_line(s, d)), MAIN, 5_000, 1_000, 8, queue_rows=0), f"SELECT * FROM lineitem ORDER BY {_ALL} LIMIT 5000 OFFSET 1000")

# baselines

_MAIN_SQL = f"SELECT * FROM lineitem ORDER BY {_ALL} LIMIT {K}"
_add("base_queue", lambda s, d: baselines.bounded_queue(_line(s, d), MAIN, K), _MAIN_SQL)
_add("base_full_sort", lambda s, d: baselines.full_sort(_line(s, d), MAIN, K), _MAIN_SQL)
_add("base_full_sort_task", lambda s, d: baselines.finish_task(baselines.full_sort_task(_line(s, d), MAIN, K, M), MAIN, K), _MAIN_SQL)
_add("base_optimised_sort", lambda s, d: baselines.finish_task(baselines.optimised_sort_task(_line(s, d), MAIN, K, M), MAIN, K), _MAIN_SQL)
_add("base_optimised_sort_one_merge", lambda s, d: baselines.finish_task(baselines.optimised_sort_task(_line(s, d), MAIN, K, M, merges=1), MAIN, K), _MAIN_SQL)
_add("base_range_partition", lambda s, d: baselines.range_partition(_line(s, d), MAIN, K), _MAIN_SQL)
_add("base_unfiltered", lambda s, d: baselines.finish_task(baselines.unfiltered(_line(s, d), MAIN, K, M), MAIN, K), _MAIN_SQL)

# motivating queries


def _day(s: SparkSession, d: str) -> DataFrame:
    e = load(s, d, "events")
    return e.where(F.to_date("ts") == e.agg(F.min(F.to_date("ts"))).first()[0])


_add("engaged_sixth", lambda s, d: relops.top_share(_day(s, d), SortSpec.of("value desc", "event_id"), 1 / 6, strategy="sieve", opts=OPTS), "WITH e AS (SELECT * FROM events WHERE CAST(ts AS DATE) = (SELECT min(CAST(ts AS DATE)) FROM events)) SELECT * FROM e ORDER BY value DESC, event_id LIMIT (SELECT CAST(floor(count(*) * (1 / 6.0::DOUBLE)) AS BIGINT) FROM e)")


def _week(s: SparkSession, d: str) -> DataFrame:
    e = load(s, d, "events")
    return e.where(F.col("ts") > e.agg(F.max("ts") - F.expr("INTERVAL 7 DAYS")).first()[0])


_add("recent_tenth", lambda s, d: relops.top_share(_week(s, d), SortSpec.of("value desc", "event_id"), 0.1, strategy="sieve", opts=OPTS), "WITH e AS (SELECT * FROM events WHERE ts > (SELECT max(ts) - INTERVAL 7 DAY FROM events)) SELECT * FROM e ORDER BY value DESC, event_id LIMIT (SELECT CAST(floor(count(*) * 0.1::DOUBLE) AS BIGINT) FROM e)")
_add("best_half", lambda s, d: relops.top_share(load(s, d, "customer"), SortSpec.of("c_acctbal desc", "c_custkey"), 0.5, strategy="sieve", opts=OPTS), "SELECT * FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT (SELECT count(*) // 2 FROM customer)")


def _top_users(s: SparkSession, d: str, kind: str) -> DataFrame:
    counts = load(s, d, "events").where(F.col("event_type") == kind).groupBy("user_id").count()
    return topk(counts, SortSpec.of("count desc", "user_id"), 200, strategy="sieve", opts=Options(mem_rows=60)).select("user_id")


_KINDS = ("purchase", "view")
_add("top_lists_intersection", lambda s, d: relops.intersection([_top_users(s, d, t) for t in _KINDS]), " INTERSECT ".join(f"SELECT user_id FROM (SELECT user_id, count(*) AS c FROM events WHERE event_type = '{t}' GROUP BY user_id ORDER BY c DESC, user_id LIMIT 200)" for t in _KINDS))
_add("active_per_nation", lambda s, d: topk_grouped(load(s, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("orders")).join(load(s, d, "customer"), "c_custkey").select("c_nationkey", "c_custkey", "orders"), SortSpec.of("orders desc", "c_custkey"), 5, ["c_nationkey"]), "SELECT c_nationkey, c_custkey, orders FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY orders DESC, c_custkey) AS rn FROM (SELECT c_nationkey, c_custkey, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL)) WHERE rn <= 5")

# approximate answers: a verdict each


def _verdict(s: SparkSession, ok: bool) -> DataFrame:
    return s.createDataFrame([(bool(ok),)], "ok boolean")


def _approx(check):
    def run(s: SparkSession, d: str) -> DataFrame:
        e, by = load(s, d, "events"), SortSpec.of("value desc", "event_id")
        return _verdict(s, check(e, by))

    return run


def _near(e: DataFrame, by: SortSpec, got: DataFrame, rank: int) -> bool:
    near = topk(e, SortSpec.of("value desc"), rank, strategy="queue", ties="with")
    return got.join(near, "event_id", "left_anti").count() == 0


def _combined(e: DataFrame, by: SortSpec) -> bool:
    got = approx.topk_approx(e, by, 1000, count_tol=0.1, rank_tol=0.2)[0]
    return 900 <= got.count() <= 1100 and _near(e, by, got, 1200)


_add("approx_count", _approx(lambda e, by: 900 <= approx.topk_approx(e, by, 1000, count_tol=0.1)[0].count() <= 1100), "SELECT true AS ok")
_add("approx_selection", _approx(lambda e, by: (got := approx.topk_approx(e, by, 1000, rank_tol=0.2)[0]).count() == 1000 and _near(e, by, got, 1200)), "SELECT true AS ok")
_add("approx_groups", _approx(lambda e, by: (got := approx.topk_approx(e, by, 20, groups=["event_type"], group_fraction=0.5)[0]).select("event_type").distinct().count() >= 0.5 * e.select("event_type").distinct().count() and got.count() > 0), "SELECT true AS ok")
_add("approx_bucket_sizes", _approx(lambda e, by: 800 <= (got := approx.topk_approx(e, by, 1000, bucket_error=0.1, opts=Options(mem_rows=200))[0]).count() <= 1000 and _near(e, by, got, 1000)), "SELECT true AS ok")
_add("approx_combined", _approx(_combined), "SELECT true AS ok")

# arithmetic of ideal runs; fixed values: the published runs

_RUNS = {
    "buckets": (analysis.BUCKETS_GRID, (1000, 66, 44, 39, 37, 35, 35, 35)),
    "output": (analysis.OUTPUT_GRID, (20, 39, 67, 113, 222, 204, 202)),
    "input": (analysis.INPUT_GRID, (6, 7, 9, 13, 19, 24, 28, 35, 39, 44, 50, 55, 60, 66, 71)),
    "input_median": (analysis.INPUT_MEDIAN_GRID, (6, 7, 10, 15, 25, 34, 44, 56, 66, 76, 90, 100, 110, 123, 133)),
}
_UPTO = "WITH l AS (SELECT l_shipdate AS key, sum(count(*)) OVER (ORDER BY l_shipdate) AS upto FROM lineitem GROUP BY l_shipdate), c AS (SELECT count(*) AS total FROM lineitem)"
for _name, (_grid, _runs) in _RUNS.items():
    _values = ", ".join(f"({n}, {k}, {b}, {r})" for (n, k, _, b), r in zip(_grid, _runs, strict=True))
    _sql = f"{_UPTO}, a AS (SELECT *, (total * t.k + t.n - 1) // t.n AS place FROM (VALUES {_values}) t(n, k, buckets, runs), c) SELECT n::BIGINT AS published_n, total::BIGINT AS n, place::BIGINT AS k, buckets::INTEGER AS buckets, runs::INTEGER AS runs, min(key) AS key FROM a JOIN l ON upto >= place GROUP BY ALL"
    _add(f"analysis_{_name}", lambda s, d, g=_grid: analysis.table_summary(load(s, d, "lineitem"), "l_shipdate", g), _sql)
#: The published cutoffs before runs.
_CUTOFFS = ((7, 0.9), (8, 0.72), (9, 0.6), (10, 0.504), (11, 0.45), (12, 0.4), (16, 0.2), (21, 0.1), (27, 0.04), (32, 0.02), (39, 0.0072))
_sql = f"{_UPTO}, a AS (SELECT run, cutoff, (CAST(round(cutoff * 10000) AS BIGINT) * total + 9999) // 10000 AS place FROM (VALUES {', '.join(map(str, _CUTOFFS))}) t(run, cutoff), c) SELECT run::INTEGER AS run, cutoff::DOUBLE AS cutoff, min(key) AS key FROM a JOIN l ON upto >= place GROUP BY ALL"
_add("analysis_trace", lambda s, d: analysis.table_trace(load(s, d, "lineitem"), "l_shipdate", [r for r, _ in _CUTOFFS]), _sql)


def _bucket_cutoff(s: SparkSession, d: str) -> DataFrame:
    """Every 50th key of each order priority is a bucket of 50 rows."""
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    buckets = load(s, d, "orders").withColumn("rn", F.row_number().over(w)).where("rn % 50 = 0")
    by = SortSpec.of("o_totalprice")
    rows = by.with_key(buckets).withColumn("rows", F.lit(50).cast("long"))
    return relational_cutoff(rows, by, 1000).select(F.col("__k0").alias("cutoff"), F.col("covered"))


_add("bucket_cutoff_relational", _bucket_cutoff, "WITH b AS (SELECT o_totalprice AS cutoff, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey) AS rn FROM orders), g AS (SELECT cutoff, count(*) * 50 AS n FROM b WHERE rn % 50 = 0 GROUP BY cutoff) SELECT cutoff, covered::BIGINT AS covered FROM (SELECT cutoff, sum(n) OVER (ORDER BY cutoff) AS covered FROM g) WHERE covered >= 1000 ORDER BY cutoff LIMIT 1")

# surroundings

_TOP = "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 500"
_EXPENSIVE = SortSpec.of("o_totalprice desc", "o_orderkey")


def _expensive(s, d):
    return topk(load(s, d, "orders"), _EXPENSIVE, 500, strategy="sieve", opts=Options(mem_rows=120)).select(F.col("o_orderkey").alias("l_orderkey"))


_add("ops_semi", lambda s, d: relops.within(load(s, d, "lineitem"), _expensive(s, d), ["l_orderkey"]), f"SELECT * FROM lineitem WHERE l_orderkey IN ({_TOP})")
_add("ops_anti", lambda s, d: relops.outside(load(s, d, "lineitem"), _expensive(s, d), ["l_orderkey"]), f"SELECT * FROM lineitem WHERE l_orderkey NOT IN ({_TOP})")
_add("ops_lateral_topk", lambda s, d: topk_per_row(load(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderpriority"), load(s, d, "lineitem"), "l_orderkey", SortSpec(tuple(_order("l_extendedprice desc").keys)), 2).select("l_orderkey", "o_orderpriority", "l_partkey", "l_extendedprice"), f"SELECT l_orderkey, o_orderpriority, l_partkey, l_extendedprice FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_extendedprice DESC, {', '.join(c for c in LINE if c != 'l_extendedprice')}) AS rn FROM lineitem) JOIN orders ON l_orderkey = o_orderkey WHERE rn <= 2")
_add("ops_asof", lambda s, d: relops.as_of(load(s, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), load(s, d, "events").where("event_type = 'view'").select("user_id", "ts", "value"), "user_id", "ts", "ts", ["value"]), "SELECT event_id, user_id, ts, (SELECT max_by(v.value, (v.ts, v.value)) FROM events v WHERE v.event_type = 'view' AND v.user_id = e.user_id AND v.ts <= e.ts) AS last_value FROM events e WHERE event_type = 'purchase'")
_cut = "SELECT event_type, quantile_disc(value, 0.9) AS cut FROM events GROUP BY event_type"
_add("ops_range_join", lambda s, d: load(s, d, "events").join(F.broadcast(load(s, d, "events").groupBy("event_type").agg(F.expr("percentile_disc(0.9) WITHIN GROUP (ORDER BY value)").alias("cut"))), "event_type").where("value >= cut").select("event_id", "event_type", "value", "cut"), f"SELECT event_id, event_type, value, cut FROM events JOIN ({_cut}) USING (event_type) WHERE value >= cut")
_cents = "CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents, count(*) AS n"
for _kind in ("rollup", "cube"):
    _sql = f"SELECT l_returnflag, l_linestatus, {_cents} FROM lineitem GROUP BY {_kind}(l_returnflag, l_linestatus)"
    _add(f"ops_{_kind}", lambda s, d, kind=_kind: getattr(load(s, d, "lineitem"), kind)("l_returnflag", "l_linestatus").agg(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"), F.count("*").alias("n")), _sql)
_SETS = "SELECT l_returnflag, l_linestatus, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents, count(*) AS n FROM {t} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"
_add("ops_grouping_sets", lambda s, d: s.sql(_SETS.format(t="{t}"), t=load(s, d, "lineitem")), _SETS.format(t="lineitem"))
_RANKS = "SELECT p_partkey, rank() OVER w AS rk, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS rn, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS nt FROM {t} WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)"
_add("ops_rank_family", lambda s, d: s.sql(_RANKS.format(t="{t}"), t=load(s, d, "part")).select("p_partkey", *[F.col(c).cast("long").alias(c) for c in ("rk", "dr", "rn", "nt")]), _RANKS.format(t="part"))
_FRAMES = "SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS s3, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS after FROM {t}"
_add("ops_frames", lambda s, d: s.sql(_FRAMES.format(t="{t}"), t=load(s, d, "events")), "SELECT event_id, s3::BIGINT AS s3, before, after FROM (" + _FRAMES.format(t="events") + ")")
_A, _B = "SELECT o_custkey AS c FROM orders WHERE o_totalprice > 200000", "SELECT o_custkey AS c FROM orders WHERE o_orderpriority LIKE '1%'"


def _sides(s, d):
    o = load(s, d, "orders")
    return o.where("o_totalprice > 200000").select(F.col("o_custkey").alias("c")), o.where("o_orderpriority LIKE '1%'").select(F.col("o_custkey").alias("c"))


for _n, _f, _w in (("intersect", "intersect", "INTERSECT"), ("except_all", "exceptAll", "EXCEPT ALL"), ("union", "unionAll", "UNION ALL"), ("intersect_all", "intersectAll", "INTERSECT ALL")):
    _add(f"ops_{_n}", lambda s, d, f=_f: getattr(_sides(s, d)[0], f)(_sides(s, d)[1]), f"({_A}) {_w} ({_B})")
_add("ops_distinct_topk", lambda s, d: topk(load(s, d, "lineitem").select("l_partkey", "l_suppkey").distinct(), SortSpec.of("l_partkey desc", "l_suppkey"), 300, strategy="sieve", opts=Options(mem_rows=100)), "SELECT DISTINCT l_partkey, l_suppkey FROM lineitem ORDER BY l_partkey DESC, l_suppkey LIMIT 300")
_HOST = "regexp_extract(url, '^https?://([^/]+)', 1)"
_add("ops_strings", lambda s, d: load(s, d, "pages").selectExpr(f"{_HOST} AS host", "length(html) AS n").groupBy("host").agg(F.count("*").alias("pages"), F.sum("n").alias("chars")), f"SELECT host, count(*) AS pages, sum(n)::BIGINT AS chars FROM (SELECT {_HOST} AS host, length(html) AS n FROM pages) GROUP BY host")
_add("ops_dates", lambda s, d: load(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.max("o_orderkey").alias("last")), "SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS month, count(*) AS n, max(o_orderkey) AS last FROM orders GROUP BY 1")
_add("ops_arrays", lambda s, d: load(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.floor(F.array_max("embedding").cast("double") * 1000).cast("long").alias("top")), "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS positive, floor(list_max(embedding)::DOUBLE * 1000)::BIGINT AS top FROM embeddings")
_add("ops_json", lambda s, d: load(s, d, "events").groupBy(F.from_json("props", "k long")["k"].alias("k")).agg(F.count("*").alias("n")), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")

# measures and workloads: tables of counts that have no SQL


_MIXED = "((l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 31 + l_linenumber) % 1000 + 1)"
for _name, (_grid, _) in _RUNS.items():
    _grid, _vary = [g for g in _grid if g[0] <= 1_000_000], _name.startswith("input")  # a part of the table stands for fewer rows; there are no more than all
    _size = f"count(*) FILTER ({_MIXED} <= t.n // 1000)" if _vary else "count(*)"
    _values = ", ".join(f"({n}, {k}, {b})" for n, k, _, b in _grid)
    _sql = f"SELECT {_size}::BIGINT AS n, greatest(1, count(*) * t.k // 1000000)::BIGINT AS k, t.buckets::INTEGER AS buckets, true AS near_runs, true AS near_rows FROM lineitem, (VALUES {_values}) t(n, k, buckets) GROUP BY t.n, t.k, t.buckets"
    _add(f"workload_table_{_name}", lambda s, d, g=_grid, v=_vary: workloads.published_example(s, d, g, v), _sql)


def _statements(name: str, f: Callable[[SparkSession, str], DataFrame], said: list[str]) -> None:
    _add(name, f, "SELECT statement, true AS holds FROM (VALUES " + ", ".join(f"('{x}')" for x in said) + ") t(statement)")


_K_SAID = ["in memory nothing spills but the answer", "beyond memory the switch is made at run time", "a full sort writes every row", "no cliff: 10 % more than memory writes under a fourth of the input", "at the published ratio the full sort writes over 10 times as much", "and the sort with one early merge over 4 times", "the gain falls as k grows"]
_statements("workload_vary_k", workloads.verify_output_size, _K_SAID)
_statements("workload_vary_k_powerlaw", lambda s, d: workloads.verify_output_size(s, d, 1.25), _K_SAID)
_KINDS_OF_KEYS = ("uniform", *map(str, workloads.SHAPES), "lognormal")
_statements("workload_vary_input", workloads.verify_input_size, [x for d in _KINDS_OF_KEYS for x in (f"{d}: the gain rises with the input", f"{d}: little is gained where the input is hardly larger than k")] + ["more buckets gain more at every size", "one bucket gains over 5 times", "the gain over all distributions differs by under a tenth", "the gain is over 10 times"])
_statements("workload_vary_buckets", workloads.verify_buckets, ["without buckets every row is written", "each step to more buckets writes fewer rows", "from 50 to 100 buckets under 3 % are gained"])
_statements("workload_adversarial", workloads.verify_adversarial, ["nothing is dropped", "sorted input: little more than k is written"])
_statements("workload_parallel", workloads.verify_parallel, ["tasks of their own keep more rows than one operator", "a common model keeps fewer than tasks of their own", "the cutoff alone lies between"])
# seconds, and so without SQL
_add("workload_cost", workloads.cost)


def _stream_final(s: SparkSession, d: str) -> DataFrame:
    from .session import staging_path
    from .streaming.running import RunningTopK

    by = SortSpec.of("value desc", "event_id")
    running = RunningTopK(s, staging_path(s, "stream"), by, 500, Options(mem_rows=200))
    source = s.readStream.schema(load(s, d, "events").schema).option("pathGlobFilter", "events.parquet").parquet(d)
    source.writeStream.foreachBatch(running).option("checkpointLocation", staging_path(s, "stream-log")).trigger(availableNow=True).start().awaitTermination()
    return running.result()


_add("stream_topk_final", _stream_final, "SELECT * FROM events ORDER BY value DESC, event_id LIMIT 500")


def _window_final(s: SparkSession, d: str) -> DataFrame:
    from .streaming.running import window_topk

    e = load(s, d, "events").withColumn("window", F.window("ts", "6 hours"))
    return window_topk(e, SortSpec.of("value desc", "event_id"), 3).select(F.col("window.start").alias("start"), "event_id", "value")


_add("stream_window_topk", _window_final, "SELECT start, event_id, value FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS start, event_id, value, row_number() OVER (PARTITION BY time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') ORDER BY value DESC, event_id) AS rn FROM events) WHERE rn <= 3")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main query by the sieve, with memory for a sixth of k."""
    return topk(load(spark, sf_dir, "lineitem"), MAIN, 600, strategy="sieve", opts=Options(mem_rows=100))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
