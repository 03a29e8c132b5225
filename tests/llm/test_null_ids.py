"""The filters of the pipeline decide on documents without an id as on any other."""

from collections import Counter

from pyspark.sql import functions as F

from adjwalk.llm import decontaminate, jaccard_join, rule_ensemble

WORDS = [f"w{k}" for k in range(60)]


def texts(df):
    return Counter((r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect())


def test_leaks_without_id_go(spark):
    leak, fine = " ".join(WORDS[:20]), " ".join(WORDS[30:50])
    docs = spark.createDataFrame([(None, leak), (None, fine), (1, leak), (2, fine), (None, None)], "doc_id long, text string")
    bench = spark.createDataFrame([(1, leak)], "item_id long, text string")
    assert texts(decontaminate.clean(docs, bench)) == Counter([(None, fine), (2, fine), (None, None)])


def test_copies_without_id_go(spark):
    a, near, b, blank = " ".join(WORDS[:40]), " ".join([*WORDS[:39], "other"]), " ".join(WORDS[40:]), ""
    docs = spark.createDataFrame([(1, a), (None, a), (None, near), (None, b), (None, b), (None, blank), (None, blank), (None, None)], "doc_id long, text string")
    assert texts(jaccard_join.keep_one(docs)) == Counter([(1, a), (None, b), (None, blank), (None, blank), (None, None)])


def test_poor_documents_without_id_go(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    bad = rule_ensemble.score(docs, labels).where("predicted = 0").select("doc_id").orderBy("doc_id").first()["doc_id"]
    text = docs.where(F.col("doc_id") == bad).first()["text"]
    more = docs.unionByName(docs.where(F.col("doc_id") == bad).withColumn("doc_id", F.lit(None).cast("long")))
    kept = rule_ensemble.keep_good(more, labels)
    assert kept.where("doc_id is null").count() == 0 and kept.where(F.col("text") == text).count() == 0
