"""Sequences: ordered units, from text or from any ordered table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from adjwalk.operators.units import holds_unit, units

SENTENCE, PARAGRAPH = r"[.!?\n]+", r"\n+"


def from_text(df: DataFrame, *keys: str, by: str = "sentence", text_col: str = "text", **options) -> DataFrame:
    """(keys..., sid, units): sequences with at least one unit; sid numbers the pieces of a text from 0."""
    if by == "document":
        pieces = df.select(*keys, F.lit(0).alias("sid"), F.col(text_col).alias("__piece"))
    elif by in ("sentence", "paragraph"):
        pieces = df.select(*keys, F.posexplode(F.split(text_col, SENTENCE if by == "sentence" else PARAGRAPH)).alias("sid", "__piece"))
    else:
        raise ValueError(f"unknown granularity {by!r}")
    # A condition on the units themselves would be pushed below them, and every piece be read into units twice.
    return pieces.where(holds_unit(F.col("__piece"), options.get("lower", True))).select(*keys, "sid", units(F.col("__piece"), **options).alias("units"))


def from_rows(df: DataFrame, keys: list[str], order_by: list[str], unit_col: str) -> DataFrame:
    """(keys..., units) of an ordered table: one sequence a key, in the given order."""
    return df.groupBy(*keys).agg(F.transform(F.sort_array(F.collect_list(F.struct(*order_by, F.col(unit_col).alias("__unit")))), lambda x: x["__unit"]).alias("units"))


def occurrences(hay: Column, needle: Column) -> Column:
    """Offsets (from 1) at which needle is a contiguous part of hay."""
    last = F.size(hay) - F.size(needle) + 1
    return F.when(last >= 1, F.filter(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda r: F.slice(hay, r, F.size(needle)) == needle)).otherwise(F.array().cast("array<int>"))


def contains(hay: Column, needle: Column) -> Column:
    return F.size(occurrences(hay, needle)) > 0
