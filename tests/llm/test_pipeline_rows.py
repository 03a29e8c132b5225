"""The pipeline on rows that a table should not hold, and on none."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline


@pytest.fixture(scope="module")
def odd(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").withColumn("size", F.lit("own")).withColumn("odd name", F.lit(1))
    first = docs.orderBy("doc_id").limit(20)
    none = lambda text: first.limit(1).withColumn("doc_id", F.lit(None).cast("long")).withColumn("text", text)
    long = first.limit(1).withColumn("doc_id", F.lit(10**12)).withColumn("text", F.concat(F.expr("repeat('plain words of a very long text here. ', 30000)"), "text"))
    return docs.unionByName(first).unionByName(none(F.lit(None).cast("string"))).unionByName(none(F.lit(""))).unionByName(none(F.col("text"))).unionByName(long)


def test_odd_rows_go_through_every_stage(spark, small, odd):
    docs = odd
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, small)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == odd.columns
            docs = spark.createDataFrame(out.collect(), odd.schema)
        else:
            assert out.columns.count("size") == 1 and "odd name" in out.columns
            assert out.count() == docs.count() and out.where("taken is null").count() == 0


def test_no_rows_go_through_every_stage(spark, small, odd):
    docs = spark.createDataFrame([], odd.schema)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, small).count() == 0
