"""The pipeline's stages, each on what the one before it kept."""

import corpus_pipeline
from topsieve.llm import registry
from topsieve.llm.common import table


def test_stages(spark, small):
    folder = small.replace("0.001", "0.01")
    docs, kept = table(spark, folder, "documents"), []
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, folder)
        kept.append(out.count())
        if name != "byte_bpe":
            assert out.columns == columns
            docs = out
    assert kept == sorted(kept, reverse=True) and kept[-1] == kept[-2] > 300
    assert kept[0] >= 0.99 * 1000
    hits = {r["doc_id"] for r in registry.op3_decontamination(spark, folder).where("contaminated").collect()}
    left = {r["doc_id"] for r in docs.select("doc_id").collect()}
    assert not hits & left
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, folder).select("doc_id").collect()} == left


def test_stages_on_nothing(spark, small):
    docs = table(spark, small, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, small).count() == 0
