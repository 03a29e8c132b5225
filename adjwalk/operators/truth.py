"""Planted ground truth for corpora of invented words: variants of a word, and marked successors."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def pick(vocab: DataFrame, n: int, low: int = 60, high: int = 3000) -> DataFrame:
    """n units of middling frequency, in order of a hash: (unit, n_occ)."""
    return vocab.where(F.col("n_occ").between(low, high)).orderBy(F.md5("unit"), "unit").limit(n).select("unit", "n_occ")


def _planted(seqs: DataFrame, bases: DataFrame, change, *keys: str) -> DataFrame:
    """seqs with change(unit, is a base, draw) for each unit: narrow, since the few bases come as one array.

    The draw is a number from the hash of keys and place of the unit.
    """
    few = bases.agg(F.collect_list("unit")).scalar()
    head = F.concat_ws(":", *[F.col(k).cast("string") for k in keys])

    def one(unit, pos):
        hashed = F.md5(F.concat_ws(":", F.col("__head"), pos.cast("string")))
        return change(unit, F.array_contains("__few", unit), F.conv(F.substring(hashed, 1, 6), 16, 10).cast("long"))

    return seqs.withColumn("__few", few).withColumn("__head", head).withColumn("units", F.transform("units", one)).drop("__few", "__head")


def holding(seqs: DataFrame, bases: DataFrame) -> DataFrame:
    """The seqs(units) that hold a base."""
    return seqs.where(F.arrays_overlap("units", bases.agg(F.collect_list("unit")).scalar()))


def variants(seqs: DataFrame, bases: DataFrame, m: int, *keys: str) -> DataFrame:
    """seqs(keys..., units) with each occurrence of a base split by hash into `unit~0` .. `unit~(m-1)`."""
    return _planted(seqs, bases, lambda u, base, draw: F.when(base, F.concat_ws("~", u, F.pmod(draw, F.lit(m)).cast("string"))).otherwise(u), *keys)


def successors(seqs: DataFrame, bases: DataFrame, m: int, *keys: str, before: bool = False) -> DataFrame:
    """seqs(keys..., units) with one of m markers `unit>j` put after (before: `unit<j`) half of the occurrences of each base."""

    def change(u, base, draw):
        tag = F.concat_ws("<" if before else ">", u, F.pmod(F.floor(draw / 2), F.lit(m)).cast("string"))
        return F.when(base & (F.pmod(draw, F.lit(2)) == 0), F.array(tag, u) if before else F.array(u, tag)).otherwise(F.array(u))

    return _planted(seqs, bases, change, *keys).withColumn("units", F.flatten("units"))


def variant_truth(bases: DataFrame, m: int) -> DataFrame:
    """(target, associate, relevant): the other variants of `unit~0`."""
    name = lambda k: F.concat_ws("~", "unit", F.lit(str(k)))
    return bases.select(name(0).alias("target"), F.explode(F.array(*[name(k) for k in range(1, m)])).alias("associate"), F.lit(1).alias("relevant"))


def successor_truth(bases: DataFrame, m: int, before: bool = False) -> DataFrame:
    return bases.select(F.col("unit").alias("target"), F.explode(F.array(*[F.concat_ws("<" if before else ">", "unit", F.lit(str(k))) for k in range(m)])).alias("associate"), F.lit(1).alias("relevant"))


def choice_items(bases: DataFrame, vocab: DataFrame, distractors: int = 3) -> DataFrame:
    """(item_id, target, choices, answer): `unit~0` against its twin and the units nearest in frequency.

    Items are few; each takes its distractors from the frequency bands next to its own, an
    equi-join on the logarithm of the count, so no item meets the whole vocabulary. An item is
    named by its unit.
    """
    band = lambda c: F.floor(F.ln(F.col(c)) * 4)
    wanted = bases.withColumn("half", F.greatest(F.floor(F.col("n_occ") / 2), F.lit(1))).withColumn("item_id", F.col("unit"))
    near = wanted.select("unit", "half", "item_id", F.explode(F.array(band("half") - 1, band("half"), band("half") + 1)).alias("band"))
    others = vocab.join(bases.select("unit"), "unit", "left_anti").select(F.col("unit").alias("other"), F.col("n_occ").alias("n"), band("n_occ").alias("band"))
    order = Window.partitionBy("item_id").orderBy(F.abs(F.col("n") - F.col("half")), F.md5("other"), "other")
    closest = near.join(others, "band").withColumn("r", F.row_number().over(order)).where(F.col("r") <= distractors)
    closest = closest.groupBy("item_id", "unit").agg(F.collect_list("other").alias("picked"))
    answer = F.concat_ws("~", "unit", F.lit("1"))
    choices = F.array_sort(F.array_union("picked", F.array(answer)))
    return closest.select("item_id", F.concat_ws("~", "unit", F.lit("0")).alias("target"), choices.alias("choices"), answer.alias("answer"))


def frequent_items(bases: DataFrame, frequent: DataFrame, distractors: int = 3) -> DataFrame:
    """(item_id, target, choices, answer): `unit~0` against its twin and some of the frequent(unit) units, drawn by hash.

    A score that favours frequent units fails these. frequent is a list of stated length.
    """
    pool = frequent.agg(F.collect_list("unit")).scalar()
    drawn = F.array_sort(F.transform("__pool", lambda x: F.struct(F.md5(F.concat_ws(":", "unit", x)).alias("h"), x.alias("x"))))
    answer = F.concat_ws("~", "unit", F.lit("1"))
    picked = F.transform(F.slice(drawn, 1, distractors), lambda x: x["x"])
    return bases.withColumn("__pool", pool).select(F.col("unit").alias("item_id"), F.concat_ws("~", "unit", F.lit("0")).alias("target"), F.array_sort(F.array_union(picked, F.array(answer))).alias("choices"), answer.alias("answer"))
