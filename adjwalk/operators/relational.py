"""Joins that preparation needs and Spark has no single operator for: intervals and as-of."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def interval_join(left: DataFrame, right: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of rows with one key whose times differ by at most `seconds`; right columns end in `_r`.

    Time is cut into blocks of that width; a row meets its own block and the two next to it, so
    the join is an equi-join on (key, block) and no key becomes a cross product.
    """
    block = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000))
    a = left.withColumn("__b", block(ts))
    b = right.select(*[F.col(c).alias(f"{c}_r") for c in right.columns]).withColumn("__b0", block(f"{ts}_r"))
    b = b.withColumn("__b", F.explode(F.array(F.col("__b0") - 1, F.col("__b0"), F.col("__b0") + 1))).drop("__b0")
    met = a.join(b, (F.col(key) == F.col(f"{key}_r")) & (a["__b"] == b["__b"])).drop("__b")
    gap = F.abs(F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.col(f"{ts}_r").cast("timestamp")))
    return met.where(gap <= seconds * 1_000_000)


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """left plus `value` of the latest right row of its key strictly before its time: one sort, no join."""
    a = left.select("*", F.lit(1).alias("__side"), F.lit(None).cast(right.schema[value].dataType).alias("__v"))
    b = right.select(*[F.col(c) if c in (key, ts) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.lit(0).alias("__side"), F.col(value).alias("__v"))
    earlier = Window.partitionBy(key).orderBy(F.unix_micros(F.col(ts).cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    both = a.unionByName(b).withColumn(f"{value}_before", F.last("__v", ignorenulls=True).over(earlier))
    return both.where("__side = 1").drop("__side", "__v")
