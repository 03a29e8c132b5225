"""Accuracy and size measures."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def judged(ranked: DataFrame, truth: DataFrame, self_is_relevant: bool = False) -> DataFrame:
    """ranked(target, rank, associate) plus hit (0 or 1) by truth(target, associate, relevant)."""
    good = truth.where("relevant = 1").select("target", "associate", F.lit(1).alias("__hit")).distinct()
    hit = F.coalesce("__hit", F.lit(0))
    if self_is_relevant:
        hit = F.when(F.col("target") == F.col("associate"), 1).otherwise(hit)
    return ranked.join(good, ["target", "associate"], "left").withColumn("hit", hit).drop("__hit")


def precision_at(ranked: DataFrame, truth: DataFrame, queries: DataFrame, ks: Sequence[int] = range(1, 11), **options) -> DataFrame:
    """(k, precision): hits among the first k over k, averaged over queries(target); short lists count as misses."""
    hits = judged(ranked, truth, **options).groupBy("rank").agg(F.sum("hit").alias("h"))
    n = queries.select("target").distinct().agg(F.count(F.lit(1)).alias("n"))
    at = hits.select(F.explode(F.array(*[F.lit(k) for k in ks])).alias("k"), "rank", "h").where("rank <= k").groupBy("k").agg(F.sum("h").alias("h"))
    wanted = n.select("n", F.explode(F.array(*[F.lit(k) for k in ks])).alias("k"))
    return wanted.join(at, "k", "left").select("k", (F.coalesce("h", F.lit(0)) / (F.col("k") * F.col("n"))).alias("precision"))


def mean_average_precision(ranked: DataFrame, truth: DataFrame, queries: DataFrame, cutoff: int = 10, denominator: str = "cutoff", **options) -> DataFrame:
    """(map): precision at each hit, summed and divided by the cutoff, the hits or the known relevant units."""
    order = Window.partitionBy("target").orderBy("rank")
    marked = judged(ranked.where(F.col("rank") <= cutoff), truth, **options).withColumn("so_far", F.sum("hit").over(order))
    per = marked.groupBy("target").agg(F.sum(F.when(F.col("hit") == 1, F.col("so_far") / F.col("rank")).otherwise(0.0)).alias("s"), F.sum("hit").alias("hits"))
    if denominator == "cutoff":
        below = F.lit(float(cutoff))
    elif denominator == "hits":
        below = F.col("hits").cast("double")
    elif denominator == "known":
        known = truth.where("relevant = 1").groupBy("target").agg(F.count_distinct("associate").alias("known"))
        per = per.join(known, "target", "left")
        below = F.least(F.coalesce("known", F.lit(0)), F.lit(cutoff)).cast("double")
    else:
        raise ValueError(f"unknown denominator {denominator!r}")
    ap = F.when(below > 0, F.col("s") / below).otherwise(0.0)
    return queries.select("target").distinct().join(per, "target", "left").agg(F.avg(F.coalesce(ap, F.lit(0.0))).alias("map"))


def choose(items: DataFrame, scores: DataFrame) -> DataFrame:
    """items(item_id, target, choices, answer) plus choice: the best-scored one; ties and all-zero by name."""
    each = items.select("item_id", "target", "answer", F.explode("choices").alias("associate"))
    rated = each.join(scores, ["target", "associate"], "left").withColumn("s", F.when(F.col("score") > 0, F.round(F.ln("score"), 6)))
    order = Window.partitionBy("item_id").orderBy(F.desc_nulls_last("s"), "associate")
    return rated.withColumn("r", F.row_number().over(order)).where("r = 1").select("item_id", "target", "answer", F.col("associate").alias("choice"), F.col("s").isNotNull().alias("answered"))


def choice_accuracy(items: DataFrame, scores: DataFrame) -> DataFrame:
    """(n_items, accuracy, answered): answered is the share of items with any positive score."""
    return choose(items, scores).agg(F.count(F.lit(1)).alias("n_items"), F.avg(F.when(F.col("choice") == F.col("answer"), 1.0).otherwise(0.0)).alias("accuracy"), F.avg(F.col("answered").cast("double")).alias("answered"))


def corpus_profile(tokens: DataFrame, *keys: str) -> DataFrame:
    """(n_docs, n_units, n_tokens) of tokens(keys..., unit)."""
    return tokens.agg(F.count_distinct(*keys).alias("n_docs"), F.count_distinct("unit").alias("n_units"), F.count(F.lit(1)).alias("n_tokens"))
