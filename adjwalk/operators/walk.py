"""Walks on flows: l-step probabilities from and to seeds, whole powers, paths, sampled walkers.

A distribution is (gap, seed, node, p). Walk length is a small constant, so steps are unrolled
into one plan; each is an equi-join on (gap, node) and a map-side combined sum.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

WAYS = {("fwd", "row"): ("src", "dst", "p_fwd"), ("bwd", "row"): ("dst", "src", "p_bwd"), ("fwd", "col"): ("dst", "src", "p_fwd"), ("bwd", "col"): ("src", "dst", "p_bwd")}


def start(flows: DataFrame, seeds: DataFrame) -> DataFrame:
    """The 0-step walk: each seed at itself, in each gap graph."""
    gaps = flows.select("gap").distinct()
    return seeds.select(F.col("unit").alias("seed")).distinct().crossJoin(F.broadcast(gaps)).select("gap", "seed", F.col("seed").alias("node"), F.lit(1.0).alias("p"))


def step(dist: DataFrame, flows: DataFrame, way: str, side: str = "row", min_p: float = 0.0) -> DataFrame:
    """One step of the row vectors (dist times the transition) or of the column vectors (transition times dist).

    min_p drops rows below it: an approximation, whose lost mass `lost_mass` tells.
    """
    here, there, p = WAYS[way, side]
    edges = flows.select("gap", F.col(here).alias("node"), F.col(there).alias("__to"), F.col(p).alias("__q"))
    out = dist.join(edges, ["gap", "node"]).groupBy("gap", "seed", F.col("__to").alias("node")).agg(F.sum(F.col("p") * F.col("__q")).alias("p"))
    return out.where(F.col("p") >= min_p) if min_p else out


def reach(flows: DataFrame, seeds: DataFrame, length: int, way: str, min_p: float = 0.0) -> DataFrame:
    """Probability of being at node after `length` steps from seed."""
    dist = start(flows, seeds)
    for _ in range(length):
        dist = step(dist, flows, way, "row", min_p)
    return dist


def arrive(flows: DataFrame, seeds: DataFrame, length: int, way: str) -> DataFrame:
    """Probability of being at seed after `length` steps from node."""
    dist = start(flows, seeds)
    for _ in range(length):
        dist = step(dist, flows, way, "col")
    return dist


def lost_mass(dist: DataFrame) -> DataFrame:
    return dist.groupBy("gap", "seed").agg((1 - F.sum("p")).alias("dropped_mass"))


def power(flows: DataFrame, length: int, way: str = "fwd") -> DataFrame:
    """All l-step probabilities (gap, seed, node, p), by squaring. Dense for l over 1: for small graphs."""
    here, there, p = WAYS[way, "row"]
    square = flows.select("gap", F.col(here).alias("seed"), F.col(there).alias("node"), F.col(p).alias("p"))

    def times(a: DataFrame, b: DataFrame) -> DataFrame:
        right = b.select("gap", F.col("seed").alias("node"), F.col("node").alias("__to"), F.col("p").alias("__q"))
        return a.join(right, ["gap", "node"]).groupBy("gap", "seed", F.col("__to").alias("node")).agg(F.sum(F.col("p") * F.col("__q")).alias("p"))

    out = None
    while length:
        if length & 1:
            out = square if out is None else times(out, square)
        length >>= 1
        if length:
            square = times(square, square)
    return out


def paths(flows: DataFrame, seeds: DataFrame, length: int, way: str = "fwd", min_p: float = 0.0) -> DataFrame:
    """Every walk of `length` steps from a seed: (gap, seed, path, p)."""
    here, there, q = WAYS[way, "row"]
    edges = flows.select("gap", F.col(here).alias("__at"), F.col(there).alias("__to"), F.col(q).alias("__q"))
    out = start(flows, seeds).select("gap", "seed", F.array("node").alias("path"), "p")
    for _ in range(length):
        out = out.withColumn("__at", F.element_at("path", -1)).join(edges, ["gap", "__at"])
        out = out.select("gap", "seed", F.concat("path", F.array("__to")).alias("path"), (F.col("p") * F.col("__q")).alias("p"))
        if min_p:
            out = out.where(F.col("p") >= min_p)
    return out


def top_paths(flows: DataFrame, seeds: DataFrame, length: int, m: int, way: str = "fwd") -> DataFrame:
    """The m most probable walks of each seed and gap; ties by path."""
    order = Window.partitionBy("gap", "seed").orderBy(F.desc(F.round(F.ln("p"), 9)), F.concat_ws(" ", "path"))
    return paths(flows, seeds, length, way).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= m)


def simulate(flows: DataFrame, seeds: DataFrame, length: int, walkers: int, seed: int = 1, way: str = "fwd") -> DataFrame:
    """Share of `walkers` sampled walks of each seed that end at node.

    Each step draws a number by hash of (walker, step, seed) and looks it up in the cumulated
    probabilities of the node: an equi-join with a range condition. Reruns agree.
    """
    here, there, q = WAYS[way, "row"]
    up = Window.partitionBy("gap", "__at").orderBy("__to")
    edges = flows.select("gap", F.col(here).alias("__at"), F.col(there).alias("__to"), F.col(q).alias("__q")).withColumn("__hi", F.sum("__q").over(up)).withColumn("__lo", F.col("__hi") - F.col("__q"))
    last = F.row_number().over(Window.partitionBy("gap", "__at").orderBy(F.desc("__to"))) == 1
    edges = edges.withColumn("__hi", F.when(last, 2.0).otherwise(F.col("__hi")))
    out = start(flows, seeds).select("gap", "seed", F.col("node").alias("__at"), F.explode(F.sequence(F.lit(1), F.lit(walkers))).alias("walker"))
    for k in range(length):
        draw = F.pmod(F.xxhash64(F.col("seed"), F.col("walker"), F.col("gap"), F.lit(k), F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
        drawn = out.withColumn("__x", draw).join(edges, ["gap", "__at"]).where("__x >= __lo and __x < __hi")
        out = drawn.select("gap", "seed", F.col("__to").alias("__at"), "walker")
    return out.groupBy("gap", "seed", F.col("__at").alias("node")).agg((F.count(F.lit(1)) / walkers).alias("p"))
