"""The queries of this subpackage's operators on the given tables, and the SQL that some of them can be held against."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat_format, compaction, crf_lang, decontaminate, html_extract, kdtree, licenses, quality, simhash
from .common import shared_folder, table

RANKS = "byte_bpe_50k.tiktoken"


def good() -> Column:
    """Labels of documents to keep."""
    return (F.col("quality") == 1) & (F.col("toxic") == 0)


def held_out() -> Column:
    return F.pmod(F.crc32(F.col("id").cast("string")), F.lit(3)) == 1


def op1_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(table(spark, sf_dir, "pages"))


def op2_chat_preference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations 2m (chosen) and 2m + 1 (rejected) are a pair."""
    conv = F.col("conv_id")
    return chat_format.preference_turns(table(spark, sf_dir, "conversations"), F.floor(conv / 2), F.pmod(conv, F.lit(2)) == 0)


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", (F.col("n_hit") > 0).alias("contaminated"))


def op4_importance_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.resample(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), good())


def op5_simhash_vptree(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"), shingle=4, words=1, radius=4, margin=4)
    return found.select("doc_id", F.lpad(F.lower(F.hex(F.col("fp")[0])), 16, "0").alias("fingerprint"), "component_id")


def op6_size_tiered_compaction(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = compaction.shard_documents(table(spark, sf_dir, "documents"), f"{shared_folder(spark)}/topsieve-shards-{uuid.uuid4().hex}", target_bytes=64 << 20)
    store.sweep()  # nobody else reads or writes this store
    return store.read().select("doc_id", "source", F.octet_length("text").cast("long").alias("n_bytes"), F.md5(F.encode("text", "utf-8")).alias("text_md5"))


def op7_kdtree_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kdtree.top_k(table(spark, sf_dir, "embeddings"), F.pmod(F.col("id"), F.lit(50)) == 0)


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = licenses.scan(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "license.*")
    named = F.transform("notices", lambda m: m["label"])
    best = F.aggregate("notices", F.lit(0.0), lambda a, m: F.greatest(a, m["containment"]))
    return x.select(
        "doc_id", "n_words", "n_base", "first_word", "last_word",
        F.array_join("base_labels", ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_distinct(F.concat("base_labels", named))), ",").alias("labels"),
        F.greatest(best, F.when(F.col("n_base") > 0, 1.0).otherwise(0.0)).alias("score"),
    )


def op9_crf_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = crf_lang.train(docs, where=~held_out())
    found = crf_lang.identify(docs, model).withColumn("id", F.col("doc_id"))
    return found.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "lang_pred", "score")


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from topsieve import _tokenizer_assets

    return bpe.encode_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN, with_ids=False)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_html_extraction, op2_chat_preference, op3_decontamination, op4_importance_resampling, op5_simhash_vptree, op6_size_tiered_compaction, op7_kdtree_topk, op8_license_scan, op9_crf_language, op10_byte_bpe, pipeline]
    return {f.__name__: f for f in own}


_UP = f"'{licenses.UPPER}', '{licenses.LOWER}'"
_WORDS = rf"regexp_extract_all(translate(coalesce(text, ''), {_UP}), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

_OP2 = """
WITH t AS (SELECT conv_id, turn, role, text, floor(conv_id / 2.0)::BIGINT AS pair_id, conv_id % 2 = 0 AS chosen FROM conversations),
side AS (SELECT pair_id, turn, chosen, list_sort(list((role IS NULL)::VARCHAR || (text IS NULL)::VARCHAR || chr(0) || coalesce(role, '') || chr(0) || coalesce(text, ''))) AS said FROM t WHERE pair_id IS NOT NULL AND turn IS NOT NULL GROUP BY ALL),
both_ AS (SELECT pair_id, turn, max(CASE WHEN chosen THEN said END) AS c, max(CASE WHEN NOT chosen THEN said END) AS r FROM side GROUP BY ALL),
first_ AS (SELECT pair_id, min(CASE WHEN c IS DISTINCT FROM r THEN turn END) AS first_difference FROM both_ GROUP BY ALL HAVING count(c) > 0 AND count(r) > 0),
j AS (SELECT t.*, f.first_difference, CASE WHEN f.pair_id IS NULL OR turn IS NULL THEN 'single' WHEN first_difference IS NULL OR turn < first_difference THEN 'prompt' WHEN chosen THEN 'chosen' ELSE 'rejected' END AS part
      FROM t LEFT JOIN first_ f USING (pair_id))
SELECT pair_id, part, conv_id, turn, role, '<|' || coalesce(role, 'user') || '|>' || chr(10) || coalesce(text, '') || '<|end|>' || chr(10) AS rendered,
       (CASE WHEN part IN ('chosen', 'rejected') AND role = 'assistant' THEN 1 ELSE 0 END)::INTEGER AS loss_mask, (CASE WHEN part IN ('chosen', 'rejected') AND role = 'assistant' THEN length(role) + 5 END)::INTEGER AS loss_start, CASE WHEN part <> 'single' THEN first_difference END AS first_difference
FROM j WHERE part <> 'prompt' OR chosen
"""

_OP3 = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
bw AS (SELECT item_id, least(10, len(w)) AS m, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS s, w FROM b WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, m, array_to_string(w[s:s + m - 1], ' ') AS x FROM bw),
place AS (SELECT rid, m, unnest(range(1, len(w) - m + 2)) AS s, w FROM d, (SELECT DISTINCT m FROM win) WHERE len(w) >= m),
hit AS (SELECT rid, item_id, s, m FROM (SELECT rid, m, s, array_to_string(w[s:s + m - 1], ' ') AS x FROM place) JOIN win USING (m, x)),
words AS (SELECT rid, count(DISTINCT p) AS n_hit FROM (SELECT rid, unnest(range(s, s + m)) AS p FROM hit) GROUP BY rid),
items AS (SELECT rid, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS ids FROM (SELECT DISTINCT rid, item_id::VARCHAR AS i FROM hit) GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN words USING (rid) LEFT JOIN items USING (rid)
"""

_OP6 = "SELECT doc_id, source, octet_length(encode(text))::BIGINT AS n_bytes, md5(text) AS text_md5 FROM documents"

_OP7 = """
WITH v AS (SELECT row_number() OVER () AS rid, vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 256)) AS v FROM embeddings
           WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.rid, q.vec_id AS query_id, c.vec_id, list_dot_product(q.v, c.v)::BIGINT AS score FROM v q JOIN v c ON q.rid <> c.rid AND len(q.v) = len(c.v) WHERE q.vec_id % 50 = 0)
SELECT query_id, r::INTEGER AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY rid ORDER BY score DESC, vec_id) AS r FROM s) WHERE r <= 5
"""


def _op8() -> str:
    parts = {x: y for x, y in zip(licenses.PARTS, " " * len(licenses.PARTS), strict=True)}
    values = []
    for label, text in licenses.NOTICES:
        ws = sorted(set("".join(parts.get(c, c.lower()) for c in text).split()))
        values.append(f"('{label}', [{', '.join(repr(w) for w in ws)}])")
    phrase = ", ".join(f"('{label}', [{', '.join(repr(w) for w in p.split())}])" for p, label in licenses.PHRASES.items())
    return f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, text, {_WORDS} AS w FROM documents),
p(label, pw) AS (VALUES {phrase}),
place AS (SELECT rid, label, i FROM (SELECT rid, label, pw, w, unnest(range(0, len(w))) AS i FROM d, p WHERE len(list_intersect(w, pw)) = len(pw)) WHERE w[i + 1:i + len(pw)] = pw),
base AS (SELECT rid, count(*) AS n, min(i) AS a, max(i) AS z, list_sort(list_distinct(list(label))) AS l FROM place GROUP BY rid),
t(label, tw) AS (VALUES {', '.join(values)}),
line AS (SELECT rid, {_WORDS} AS lw FROM (SELECT rid, unnest(string_split(coalesce(text, ''), chr(10))) AS text FROM d)),
m AS (SELECT rid, label, len(list_intersect(tw, lw)) / len(tw) AS c FROM line, t WHERE len(list_intersect(tw, lw)) >= ceil({licenses.THRESHOLD} * len(tw) - 1e-9)),
best AS (SELECT rid, max(c) AS c, list(label) AS l FROM m GROUP BY rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n, 0)::BIGINT AS n_base, a::BIGINT AS first_word, z::BIGINT AS last_word, coalesce(array_to_string(base.l, ','), '') AS base_labels,
       array_to_string(list_sort(list_distinct(list_concat(coalesce(base.l, []), coalesce(best.l, [])))), ',') AS labels,
       greatest(coalesce(best.c, 0), CASE WHEN n > 0 THEN 1.0 ELSE 0.0 END)::DOUBLE AS score
FROM d LEFT JOIN base USING (rid) LEFT JOIN best USING (rid)
"""


def oracle_sql() -> dict[str, str]:
    """HTML extraction, importance resampling, SimHash (XXH64), the random field, byte-level BPE and the pipeline have no SQL; their tests hold them against brute-force versions, held-out labels or exact round trips."""
    return {"op2_chat_preference": _OP2, "op3_decontamination": _OP3, "op6_size_tiered_compaction": _OP6, "op7_kdtree_topk": _OP7, "op8_license_scan": _op8()}
