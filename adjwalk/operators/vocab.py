"""Vocabularies and dense integer codes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def build(tokens: DataFrame, *keys: str) -> DataFrame:
    """(unit, n_occ, n_seq): occurrences and sequences of each unit; keys name a sequence.

    Counted in two steps, unit and sequence first, so that a unit found everywhere is summed in
    partial aggregates instead of collected.
    """
    per = tokens.groupBy("unit", *keys).agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("unit").agg(F.sum("n").alias("n_occ"), F.count(F.lit(1)).alias("n_seq"))


def estimate(tokens: DataFrame, rsd: float = 0.02) -> DataFrame:
    return tokens.agg(F.approx_count_distinct("unit", rsd).alias("n_units"))


def number(vocab: DataFrame, buckets: int = 256) -> DataFrame:
    """vocab plus `unit_id`, dense from 0, in order of hash bucket and unit: no global sort.

    Buckets of a hash are numbered each on its own and start where the counts of the ones before
    end; the counts are `buckets` rows.
    """
    keyed = vocab.withColumn("__b", F.pmod(F.xxhash64("unit"), F.lit(buckets)))
    sizes = keyed.groupBy("__b").agg(F.count(F.lit(1)).alias("__n"))
    starts = sizes.select("__b", (F.sum("__n").over(Window.orderBy("__b")) - F.col("__n")).alias("__start"))
    placed = keyed.withColumn("__i", F.row_number().over(Window.partitionBy("__b").orderBy("unit")) - 1)
    return placed.join(F.broadcast(starts), "__b").withColumn("unit_id", (F.col("__start") + F.col("__i")).cast("long")).drop("__b", "__start", "__i")


def encode(edges: DataFrame, numbered: DataFrame) -> DataFrame:
    """edges with ids for units: two joins on edges, which are fewer than tokens."""
    a = numbered.select(F.col("unit").alias("src"), F.col("unit_id").alias("__s"))
    b = numbered.select(F.col("unit").alias("dst"), F.col("unit_id").alias("__d"))
    return edges.join(a, "src").join(b, "dst").drop("src", "dst").withColumnsRenamed({"__s": "src", "__d": "dst"})


def decode(df: DataFrame, numbered: DataFrame, *columns: str) -> DataFrame:
    for c in columns:
        df = df.join(numbered.select(F.col("unit_id").alias(c), F.col("unit").alias("__u")), c).drop(c).withColumnRenamed("__u", c)
    return df
