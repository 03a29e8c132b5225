"""Top lists with ties that any engine breaks alike."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def top(scores: DataFrame, k: int = 10, include_self: bool = False, candidates: DataFrame | None = None) -> DataFrame:
    """scores(target, associate, score) -> with rank up to k: rounded log score falling, then associate.

    candidates(associate): only these are ranked (a frequency floor after scoring is exact).
    Spark prunes each partition to k rows a target before the exchange (WindowGroupLimit).
    """
    kept = scores if include_self else scores.where("target <> associate")
    if candidates is not None:
        kept = kept.join(candidates.select("associate").distinct(), "associate", "left_semi")
    order = Window.partitionBy("target").orderBy(F.desc("ln_score"), "associate")
    kept = kept.where("score > 0").withColumn("ln_score", F.round(F.ln("score"), 6))
    return kept.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("target", "rank", "associate", "ln_score", "score")


def frequent(vocab: DataFrame, min_count: int) -> DataFrame:
    """Candidates of at least min_count occurrences."""
    return vocab.where(F.col("n_occ") >= min_count).select(F.col("unit").alias("associate"))


def missing_seeds(seeds: DataFrame, flows: DataFrame) -> DataFrame:
    """Seeds that no graph knows."""
    return seeds.select("unit").distinct().join(flows.select(F.col("src").alias("unit")).union(flows.select(F.col("dst").alias("unit"))), "unit", "left_anti")
