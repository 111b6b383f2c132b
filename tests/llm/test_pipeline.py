from pyspark.sql import functions as F

import corpus_pipeline
from patternlens.llm.common import documents
from tests.conftest import MEDIUM
from tests.llm.conftest import SCHEMA


def test_stages(spark):
    docs = documents(spark, MEDIUM)
    sizes, columns = [docs.count()], docs.columns
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, MEDIUM).persist()
        sizes.append(docs.count())
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns
        if k == 1:
            assert docs.select(F.lower("text")).distinct().count() >= docs.count() - 2
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "exact_dedup", "near_dedup", "mix", "encode"]
    assert sizes[0] > sizes[1] > sizes[2] > sizes[3] and sizes[4] == sizes[5]
    assert docs.where("NOT whole").count() == 0
    labels = spark.read.parquet(f"{MEDIUM}/labels.parquet").where("quality = 1")
    good = corpus_pipeline.good(spark, documents(spark, MEDIUM), MEDIUM)
    clean = documents(spark, MEDIUM).join(labels, "doc_id")
    assert clean.join(good, "doc_id", "left_semi").count() > 0.97 * clean.count()


def test_empty_input(spark):
    docs = spark.createDataFrame([], SCHEMA)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, MEDIUM)
    assert docs.count() == 0
