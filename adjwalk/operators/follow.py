"""Follow and precede scores: which units come after (before) a unit, by round trips.

Z(i,j) weighs, over lengths, the chance to go l steps forward from i to j times the chance to go l
steps back from j to i. Both chances are sums over the same l-edge paths, so one propagation
carries the two. Follow normalises Z over what comes after a unit, precede over what comes before;
one hop plan serves both, read along or against the edges.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from adjwalk.operators import ranking, walk
from adjwalk.plans.mix import FOLLOW_ALPHA, FOLLOW_BETA, GapMix, LengthMix

ENDS = {"forward": ("src", "dst"), "backward": ("dst", "src")}


def propagate(flows: DataFrame, seeds: DataFrame | None, length: int, direction: str = "forward") -> DataFrame:
    """(gap, seed, node, f, b): along paths of `length` edges between seed and node, the chances to go forward and back."""
    here, there = ENDS[direction]
    edges = flows.select("gap", F.col(here).alias("node"), F.col(there).alias("__to"), F.col("p_fwd").alias("__f"), F.col("p_bwd").alias("__b"))
    first = edges
    if seeds is not None:
        first = edges.join(seeds.select(F.col("unit").alias("node")).distinct(), "node", "left_semi")
    dist = first.select("gap", F.col("node").alias("seed"), F.col("__to").alias("node"), F.col("__f").alias("f"), F.col("__b").alias("b"))
    for _ in range(length - 1):
        hop = dist.join(edges, ["gap", "node"])
        dist = hop.groupBy("gap", "seed", F.col("__to").alias("node")).agg(F.sum(F.col("f") * F.col("__f")).alias("f"), F.sum(F.col("b") * F.col("__b")).alias("b"))
    return dist


def round_trip(flows: DataFrame, seeds: DataFrame | None, length: int, direction: str = "forward") -> DataFrame:
    """(gap, seed, node, z) of one walk length."""
    return propagate(flows, seeds, length, direction).select("gap", "seed", "node", (F.col("f") * F.col("b")).alias("z"))


def masses(flows: DataFrame, seeds: DataFrame | None, alpha: Mapping[int, float] = FOLLOW_ALPHA, direction: str = "forward") -> DataFrame:
    """(gap, seed, node, z) mixed over lengths."""
    lengths = LengthMix(alpha, least=1)
    out = None
    for length in lengths.live:
        part = round_trip(flows, seeds, length, direction).withColumn("z", F.col("z") * lengths.alpha[length])
        out = part if out is None else out.unionByName(part)
    return out if len(lengths.live) == 1 else out.groupBy("gap", "seed", "node").agg(F.sum("z").alias("z"))


def shares(z: DataFrame, seed: str = "seed") -> DataFrame:
    """z over its sum for each gap and seed: partial sums and an equi-join, so what a hub reaches is never sorted in one task."""
    total = z.groupBy("gap", seed).agg(F.sum("z").alias("__total"))
    return z.join(total, ["gap", seed]).withColumn("z", F.col("z") / F.col("__total")).drop("__total")


def score(flows: DataFrame, seeds: DataFrame | None, alpha: Mapping[int, float] = FOLLOW_ALPHA, beta: Mapping[int, float] = FOLLOW_BETA, direction: str = "forward", normalize: bool = True) -> DataFrame:
    """(target, associate, score); direction forward: what follows, backward: what precedes.

    The normaliser runs over all units, so leaving out the target itself later changes no score;
    a target without edges in a gap graph gets nothing from it.
    """
    gaps = GapMix(beta)
    z = masses(flows.where(F.col("gap").isin(gaps.live)), seeds, alpha, direction)
    if normalize:
        z = shares(z)
    mixed = z.groupBy("seed", "node").agg(F.sum(F.col("z") * gaps.weight(F.col("gap"))).alias("score"))
    return mixed.select(F.col("seed").alias("target"), F.col("node").alias("associate"), "score")


def top(flows: DataFrame, seeds: DataFrame, k: int = 10, include_self: bool = False, candidates: DataFrame | None = None, **options) -> DataFrame:
    return ranking.top(score(flows, seeds, **options), k, include_self, candidates)


def distant(flows: DataFrame, seeds: DataFrame, **options) -> DataFrame:
    """Followers that never stand right after the target."""
    near = flows.where("gap = 1").select(F.col("src").alias("target"), F.col("dst").alias("associate"))
    return score(flows, seeds, **options).join(near, ["target", "associate"], "left_anti")


def mutual(flows: DataFrame, seeds: DataFrame, **options) -> DataFrame:
    """Followers of a target with the lesser of: its share among what follows, the target's among what precedes."""
    ahead = score(flows, seeds, **options)
    nodes = ahead.select(F.col("associate").alias("unit")).distinct()
    back = score(flows, nodes, direction="backward", **options).select(F.col("target").alias("associate"), F.col("associate").alias("target"), F.col("score").alias("__back"))
    return ahead.join(back, ["target", "associate"]).select("target", "associate", F.least("score", "__back").alias("score"))


def one_way(flows: DataFrame, seeds: DataFrame, length: int = 1, beta: Mapping[int, float] = FOLLOW_BETA) -> DataFrame:
    """Baseline: the forward chance alone."""
    gaps = GapMix(beta)
    dist = walk.reach(flows.where(F.col("gap").isin(gaps.live)), seeds, length, "fwd")
    return dist.groupBy("seed", "node").agg(F.sum(F.col("p") * gaps.weight(F.col("gap"))).alias("score")).select(F.col("seed").alias("target"), F.col("node").alias("associate"), "score")
