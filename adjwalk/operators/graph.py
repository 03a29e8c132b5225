"""Gap graphs: how often one unit stands a fixed distance after another."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def pairs(seqs: DataFrame, gaps: Sequence[int], *keep: str) -> DataFrame:
    """(keep..., gap, src, dst, at) of every pair: pairs never leave their sequence, so this is narrow.

    Places are exploded and the other end is looked up, all in compiled code; no array of pairs is made.
    """
    if any(int(k) != k or k < 1 for k in gaps):
        raise ValueError("gaps are positive integers")
    placed = seqs.select(*keep, F.col("units").alias("__units"), F.posexplode("units").alias("__at", "src"))
    each = placed.select("*", F.explode(F.array(*[F.lit(int(k)) for k in gaps])).alias("gap"))
    there = F.col("__at") + F.col("gap")
    return each.where(there < F.size("__units")).select(*keep, "gap", "src", F.get("__units", there).alias("dst"), (F.col("__at") + 1).alias("at"))


def pairs_from_rows(df: DataFrame, keys: Sequence[str], order_by: Sequence[str], unit_col: str, gaps: Sequence[int]) -> DataFrame:
    """(gap, src, dst) of an ordered table without building its sequences.

    One sort a key serves all gaps and spills like any sort, so a key that holds a third of all rows
    needs no array of them; `sequences.from_rows` and `pairs` give the same for keys of moderate length.
    """
    order = Window.partitionBy(*keys).orderBy(*order_by)
    ahead = df.select(F.col(unit_col).alias("src"), F.array(*[F.struct(F.lit(k).alias("gap"), F.lead(unit_col, k).over(order).alias("dst")) for k in gaps]).alias("ahead"))
    return ahead.select("src", F.explode("ahead").alias("p")).where("p.dst is not null").select("p.gap", "src", "p.dst")


def build(seqs: DataFrame, gaps: Sequence[int] = (1,), weight: str = "occurrences", *keys: str) -> DataFrame:
    """edges(gap, src, dst, w) of seqs(keys..., units).

    weight: occurrences, distinct_fillers (different units in between, the literal set reading)
    or sequence_freq (sequences that hold the pair; keys name a sequence).
    """
    if weight == "occurrences":
        return pairs(seqs, gaps).groupBy("gap", "src", "dst").agg(F.count(F.lit(1)).alias("w"))
    if weight == "distinct_fillers":
        found = pairs(seqs, gaps, "units").withColumn("filler", F.slice("units", F.col("at") + 1, F.col("gap") - 1))
        return found.groupBy("gap", "src", "dst", "filler").agg(F.lit(1).alias("x")).groupBy("gap", "src", "dst").agg(F.count(F.lit(1)).alias("w"))
    if weight == "sequence_freq":
        return pairs(seqs, gaps, *keys).groupBy("gap", "src", "dst", *keys).agg(F.lit(1).alias("x")).groupBy("gap", "src", "dst").agg(F.count(F.lit(1)).alias("w"))
    raise ValueError(f"unknown weight {weight!r}")


def masses(edges: DataFrame) -> DataFrame:
    """(gap, unit, out_w, out_degree, in_w, in_degree); a side without edges is 0 (a dangling unit).

    One aggregation of both ends of every edge, in place of two and a full join.
    """
    ends = edges.select("gap", F.explode(F.array(F.struct(F.col("src").alias("unit"), F.lit(True).alias("out")), F.struct(F.col("dst").alias("unit"), F.lit(False).alias("out")))).alias("e"), "w")
    out, side = F.col("e.out"), lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return ends.groupBy("gap", F.col("e.unit").alias("unit")).agg(side(F.when(out, F.col("w"))).alias("out_w"), F.count_if(out).alias("out_degree"), side(F.when(~out, F.col("w"))).alias("in_w"), F.count_if(~out).alias("in_degree"))


def heavy(edges: DataFrame, least: int) -> DataFrame:
    """Edges of at least this weight: the bound on the frontier of long walks. An approximation; `lost` tells what it leaves out."""
    return edges.where(F.col("w") >= least)


def lost(edges: DataFrame, least: int) -> DataFrame:
    """(gap, dropped_mass): the share of weight below `least`."""
    return edges.groupBy("gap").agg((F.sum(F.when(F.col("w") < least, F.col("w")).otherwise(0)) / F.sum("w")).alias("dropped_mass"))


def transpose(edges: DataFrame) -> DataFrame:
    return edges.select("gap", F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def ego(edges: DataFrame, units: DataFrame, hops: int = 1) -> DataFrame:
    """Edges among the units within `hops` edges, either way, of units(unit)."""
    near = units.select("unit").distinct()
    for _ in range(hops):
        out = edges.join(near, F.col("src") == F.col("unit"), "left_semi").select(F.col("dst").alias("unit"))
        back = edges.join(near, F.col("dst") == F.col("unit"), "left_semi").select(F.col("src").alias("unit"))
        near = near.union(out).union(back).distinct()
    return edges.join(near.withColumnRenamed("unit", "src"), "src", "left_semi").join(near.withColumnRenamed("unit", "dst"), "dst", "left_semi").select("gap", "src", "dst", "w")


def merge(edges: DataFrame, delta: DataFrame) -> DataFrame:
    """Graph of both sequence sets together: counts add up."""
    return edges.unionByName(delta).groupBy("gap", "src", "dst").agg(F.sum("w").alias("w"))


def retract(edges: DataFrame, delta: DataFrame) -> DataFrame:
    """Graph without the sequences of delta; edges that reach 0 go."""
    return merge(edges, delta.withColumn("w", -F.col("w"))).where("w > 0")
