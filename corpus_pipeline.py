"""Corpus pipeline: five stages from raw documents to a mixed training corpus.

Each stage reads what the one before wrote. The first four return the columns of documents; the
last adds how often each document that is left goes into the mix. Stages judge rows: null and repeated
ids, null, empty and very long texts and extra columns are as good as any; an empty table gives an empty one.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from adjwalk.llm import decontaminate, jaccard_join, rule_ensemble, source_mix, suffix_dedup
from adjwalk.llm.tables import known_id, shared_folder, table


def drop_poor(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts."""
    return rule_ensemble.keep_good(docs, table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by word five-grams at 0.8."""
    return jaccard_join.keep_one(docs, 5, Fraction(8, 10))


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that an earlier text has are cut out; documents with nothing left go."""
    cut = suffix_dedup.strip_repeats(docs).withColumn("n_chars", F.length("text").cast("long"))
    return cut.where("text is null or trim(text) <> ''")


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without benchmark passages."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row with its words in the mix.

    Rows that share id and length share the least of their plans; a null id is one of its own by its
    text; a column that has the name of one of the plan's makes way for it.
    """
    plan = source_mix.mix(docs.withColumn("doc_id", known_id()))
    made = [c for c in plan.columns if c != "doc_id"]
    one = plan.groupBy(F.col("doc_id").alias("__id"), F.col("size").alias("__size")).agg(F.min(F.struct(*made)).alias("__plan"))
    names = [F.col(f"`{c}`") for c in docs.columns if c not in made]
    sized = docs.withColumn("__id", known_id()).withColumn("__size", source_mix.words(F.col("text")))
    return sized.join(one, ["__id", "__size"], "left").select(*names, "__plan.*")


STAGES = [
    ("quality classifier", drop_poor),
    ("n-gram Jaccard join", drop_near_copies),
    ("suffix-array dedup", cut_repeats),
    ("benchmark decontamination", drop_leaks),
    ("mixing sources to target weights", mix_sources),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for number, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if number + 1 < len(STAGES):
            path = shared_folder(spark, f"stage{number}")
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
