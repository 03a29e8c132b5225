"""What the walk scores are compared with: counts, pointwise information, cosine, factorisation, chance."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from adjwalk.sources.io import stored


def stop_units(vocab: DataFrame, top_n: int) -> DataFrame:
    """The most frequent units: a stop list of fixed size."""
    return vocab.orderBy(F.desc("n_occ"), "unit").limit(top_n).select("unit")


def count(flows: DataFrame, seeds: DataFrame, gap: int = 1) -> DataFrame:
    """Raw co-occurrence."""
    of = flows.where(F.col("gap") == gap).join(seeds.select(F.col("unit").alias("src")).distinct(), "src", "left_semi")
    return of.select(F.col("src").alias("target"), F.col("dst").alias("associate"), F.col("w").cast("double").alias("score"))


def pmi(flows: DataFrame, seeds: DataFrame, gap: int = 1) -> DataFrame:
    """Pointwise mutual information of adjacent units, in nats (may be negative)."""
    live = flows.where(F.col("gap") == gap)
    total = live.agg(F.sum("w").alias("__total"))
    of = live.join(seeds.select(F.col("unit").alias("src")).distinct(), "src", "left_semi").crossJoin(F.broadcast(total))
    return of.select(F.col("src").alias("target"), F.col("dst").alias("associate"), F.ln(F.col("w") * F.col("__total") / (F.col("out_w").cast("double") * F.col("in_w"))).alias("score"))


def lift(flows: DataFrame, seeds: DataFrame, gap: int = 1) -> DataFrame:
    """Observed over expected co-occurrence: pointwise information without its logarithm, so that all scores are positive."""
    return pmi(flows, seeds, gap).withColumn("score", F.exp("score"))


def context_cosine(flows: DataFrame, seeds: DataFrame, gap: int = 1) -> DataFrame:
    """Cosine of the follower counts of two units."""
    live = flows.where(F.col("gap") == gap)
    norm = live.groupBy("src").agg(F.sqrt(F.sum(F.col("w").cast("double") * F.col("w"))).alias("n"))
    a = live.join(seeds.select(F.col("unit").alias("src")).distinct(), "src", "left_semi").select(F.col("src").alias("target"), "dst", F.col("w").alias("wa"))
    b = live.select(F.col("src").alias("associate"), "dst", F.col("w").alias("wb"))
    dot = a.join(b, "dst").groupBy("target", "associate").agg(F.sum(F.col("wa").cast("double") * F.col("wb")).alias("d"))
    dot = dot.join(norm.select(F.col("src").alias("target"), F.col("n").alias("na")), "target").join(norm.select(F.col("src").alias("associate"), F.col("n").alias("nb")), "associate")
    return dot.select("target", "associate", (F.col("d") / (F.col("na") * F.col("nb"))).alias("score"))


def random_choice(items: DataFrame) -> DataFrame:
    """A choice by hash: items(item_id, choices) -> item_id, choice."""
    best = F.array_min(F.transform("choices", lambda c: F.struct(F.md5(F.concat_ws(":", F.col("item_id").cast("string"), c)).alias("h"), c.alias("c"))))
    return items.select("item_id", best["c"].alias("choice"))


def factorized(flows: DataFrame, units: DataFrame, rank: int, gap: int = 1, rounds: int = 8, pairs: DataFrame | None = None) -> DataFrame:
    """Cosine of units in a latent space of their follower chances, over a given vocabulary.

    A subspace iteration whose products are joins and sums of the edge table; each basis is stored. What
    comes to the driver is a rank-by-rank matrix a round, to make the next basis orthogonal. With
    full rank the cosines are those of the rows themselves. pairs(target, associate): those to compare;
    without them all pairs are, of at most ALL_PAIRS units.
    """
    import numpy as np

    listed = units.select("unit").distinct()
    live = flows.where(F.col("gap") == gap).join(listed.withColumnRenamed("unit", "src"), "src", "left_semi").join(listed.withColumnRenamed("unit", "dst"), "dst", "left_semi")
    a = stored(live.select("src", "dst", F.col("p_fwd").alias("p")), "matrix")
    cols = [f"v{k}" for k in range(rank)]
    unit_noise = lambda k: F.pmod(F.xxhash64("unit", F.lit(k)), F.lit(1 << 20)) / float(1 << 20) - 0.5
    basis = listed.select(F.col("unit").alias("node"), *[unit_noise(k).alias(c) for k, c in enumerate(cols)])

    def times(matrix: DataFrame, v: DataFrame, here: str, there: str) -> DataFrame:
        return matrix.join(v.withColumnRenamed("node", there), there).groupBy(F.col(here).alias("node")).agg(*[F.sum(F.col("p") * F.col(c)).alias(c) for c in cols])

    def orthogonal(v: DataFrame) -> DataFrame:
        sums = v.agg(*[F.sum(F.col(x) * F.col(y)).alias(f"{x}_{y}") for i, x in enumerate(cols) for y in cols[i:]]).first().asDict()
        gram = np.array([[sums[f"{cols[min(i, j)]}_{cols[max(i, j)]}"] or 0.0 for j in range(rank)] for i in range(rank)])
        values, vectors = np.linalg.eigh(gram)
        keep = values > max(values.max(), 1e-30) * 1e-12
        change = np.where(keep, vectors / np.sqrt(np.where(keep, values, 1.0)), 0.0)
        return v.select("node", *[sum((F.col(x) * float(change[i, k]) for i, x in enumerate(cols)), F.lit(0.0)).alias(c) for k, c in enumerate(cols)])

    for _ in range(rounds):
        basis = stored(orthogonal(times(a, times(a, basis, "src", "dst"), "dst", "src")), "basis")
    rows = times(a, basis, "src", "dst")
    norm = F.sqrt(sum((F.col(c) * F.col(c) for c in cols), F.lit(0.0)))
    rows = rows.withColumn("n", norm).where("n > 0")
    rows = stored(rows.select("node", *[(F.col(c) / F.col("n")).alias(c) for c in cols]), "latent")
    if pairs is None:
        if (n := rows.count()) > ALL_PAIRS:
            raise ValueError(f"{n} units have too many pairs: give those to compare")
        names = rows.select(F.array_sort(F.collect_set("node").over(Window.partitionBy())).alias("all"), F.col("node").alias("target"))
        pairs = names.select("target", F.explode("all").alias("associate"))
    left = rows.withColumnRenamed("node", "target")
    right = rows.select(F.col("node").alias("associate"), *[F.col(c).alias(f"{c}_") for c in cols])
    both = pairs.select("target", "associate").join(left, "target").join(right, "associate")
    return both.select("target", "associate", sum((F.col(c) * F.col(f"{c}_") for c in cols), F.lit(0.0)).alias("score"))


ALL_PAIRS = 1000
