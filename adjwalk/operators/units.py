"""Units: the elements that sequences are made of (words, phrases, entities)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PLAIN = r"([\p{L}\p{N}]+)"
STOP_MOST = 10_000
INNER = r"([\p{L}\p{N}]+(?:['’-][\p{L}\p{N}]+)*)"


def units(text: Column, lower: bool = True, inner_punct: bool = False) -> Column:
    """Array of the units of a text, in order."""
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(INNER if inner_punct else PLAIN), F.lit(1))


def holds_unit(text: Column, lower: bool = True) -> Column:
    """Whether a text has a unit: of either kind if it has a letter or digit."""
    return (F.lower(text) if lower else text).rlike(r"[\p{L}\p{N}]")


def tokenize(df: DataFrame, text_col: str, *, lower: bool = True, inner_punct: bool = False, stop: DataFrame | None = None, stem: Callable[[Column], Column] | None = None) -> DataFrame:
    """df plus `units`. stop(unit): units left out, at most STOP_MOST; stem: a function of a unit column, built in or a UDF."""
    out = df.withColumn("units", F.coalesce(units(F.col(text_col), lower, inner_punct), F.array().cast("array<string>")))
    if stem is not None:
        out = out.withColumn("units", F.transform("units", stem))
    if stop is not None:
        found = [r["unit"] for r in stop.select("unit").where("unit is not null").distinct().limit(STOP_MOST + 1).collect()]
        if len(found) > STOP_MOST:
            raise ValueError(f"a stop list has at most {STOP_MOST} units")
        out = out.withColumn("units", F.filter("units", lambda u: ~u.isin(found)))  # Spark looks a long list up by hash
    return out


def explode(seqs: DataFrame, *keys: str) -> DataFrame:
    """(keys..., pos from 0, unit) of every unit."""
    return seqs.select(*keys, F.posexplode("units").alias("pos", "unit"))


def phrase_candidates(seqs: DataFrame, min_count: int) -> DataFrame:
    """(first, second, n) of the adjacent pairs seen at least min_count times."""
    n = F.size("units")
    pairs = seqs.where(n > 1).select(F.explode(F.arrays_zip(F.slice("units", 1, n - 1).alias("first"), F.slice("units", 2, n - 1).alias("second"))).alias("p"))
    return pairs.groupBy("p.first", "p.second").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)


def phrases(seqs: DataFrame, min_count: int, *keys: str) -> DataFrame:
    """Sequences in which frequent adjacent pairs are one unit `first_second`, merged from left to right.

    In a run of overlapping frequent pairs every second one is merged, which is what the greedy
    order does; so the merge is two windows over a sequence and needs no loop.
    """
    frequent = phrase_candidates(seqs, min_count).drop("n")
    order = Window.partitionBy(*keys).orderBy("pos")
    tokens = explode(seqs, *keys).withColumn("next", F.lead("unit").over(order))
    marked = tokens.join(frequent.withColumn("hit", F.lit(1)), (F.col("unit") == F.col("first")) & (F.col("next") == F.col("second")), "left").drop("first", "second")
    runs = marked.withColumn("miss", F.sum(F.when(F.col("hit").isNull(), 1).otherwise(0)).over(order))
    within = Window.partitionBy(*keys, "miss", F.col("hit").isNull()).orderBy("pos")
    heads = runs.withColumn("head", F.col("hit").isNotNull() & (F.pmod(F.row_number().over(within), F.lit(2)) == 1))
    heads = heads.withColumn("swallowed", F.coalesce(F.lag("head").over(order), F.lit(False)))
    kept = heads.where(~F.col("swallowed")).withColumn("unit", F.when(F.col("head"), F.concat_ws("_", "unit", "next")).otherwise(F.col("unit")))
    return kept.groupBy(*keys).agg(F.transform(F.sort_array(F.collect_list(F.struct("pos", "unit"))), lambda x: x["unit"]).alias("units"))


def entities(tokens: DataFrame, gazetteer: DataFrame) -> DataFrame:
    """tokens with each unit replaced by the entity that gazetteer(unit, entity) names for it."""
    return tokens.join(gazetteer, "unit", "left").withColumn("unit", F.coalesce("entity", "unit")).drop("entity")
