"""A training corpus from raw documents: five stages, each an operator of topsieve.llm on all that the stage before it kept."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from topsieve.llm import bpe, crf_lang, decontaminate, quality, simhash
from topsieve.llm.common import shared_folder, table
from topsieve.llm.registry import RANKS, good

#: A document whose best language gets less than this share of its words' posteriors is rejected, as are texts without letters.
LEAST_SHARE = 0.35


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents in which the random field finds a language; learns from the documents' own labels."""
    model = crf_lang.train(docs)
    return crf_lang.keep_known(docs, model, LEAST_SHARE)


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents that importance resampling selects; rejects the like of labelled low quality and toxic ones."""
    return quality.select(docs, table(spark, sf_dir, "labels"), good())


def unique(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document, that with the smallest id, of each group of near duplicates (five-word shingles, similarity 0.8 or more)."""
    return simhash.deduplicate(docs)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents without a benchmark passage."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte-level BPE of what is left, with the digests of its ids and of what they decode to."""
    from topsieve import _tokenizer_assets

    return bpe.encode_documents(docs, _tokenizer_assets.path(RANKS), _tokenizer_assets.PATTERN, with_ids=False)


STAGES = [("language", language), ("quality", clean), ("near_duplicates", unique), ("decontamination", uncontaminated), ("byte_bpe", tokens)]

#: The random field, the resampling model, XXH64 and BPE have no SQL. tests/llm holds the near duplicates, the quality model with its selection, and contamination against brute force, BPE
#: against the library's own result, and language and quality against held-out labels; which documents the language stage rejects has no independent result to be held against.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn; what each keeps is written to the shared folder and read again."""
    docs, top = table(spark, sf_dir, "documents"), f"{shared_folder(spark)}/topsieve-pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{top}/{name}")
        docs = spark.read.schema(out.schema).parquet(f"{top}/{name}")
    return docs
