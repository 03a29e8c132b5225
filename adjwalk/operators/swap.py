"""Swap score: how well two units stand in for each other, by closed trips through both contexts.

For walks of length l let M(i,j) be the chance to go l steps forward and l back from i to j, and
N(i,j) that of l back and l forward. A clockwise trip i, right context, j, left context, i has
chance M(i,j) * N(j,i), the other way round N(i,j) * M(j,i); the raw score is their product. It is
divided by (shared right contexts * shared left contexts) ** context_norm, weighed by alpha over
lengths and beta over gaps.

Length 1 has a closed form: with R(i,j) the sum over shared followers w of A(i,w) * A(j,w) / in(w) and
L(i,j) that over shared predecessors u of A(u,i) * A(u,j) / out(u), the raw score is
(R * L) ** 2 / (out(i) * out(j) * in(i) * in(j)). Both joins start at the seeds' own edges, so the
work is what `work` predicts and not the square of the vocabulary. All gaps share one plan.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from adjwalk.operators import ranking, walk
from adjwalk.plans.mix import SWAP_ALPHA, SWAP_BETA, GapMix, LengthMix
from adjwalk.sources.io import shared, stored

KEY = ["gap", "i", "j"]


def sides(flows: DataFrame, seeds: DataFrame | None, pairs: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(gap, i, j, r, n_right, out_i, out_j) and (gap, i, j, l, n_left, in_i, in_j) of pairs that share contexts.

    seeds(unit) are the i of interest (None: all); pairs(i, j) keeps only these pairs.
    """
    right = flows.select("gap", F.col("src").alias("i"), F.col("dst").alias("c"), F.col("w").alias("wi"), F.col("out_w").alias("out_i"))
    left = flows.select("gap", F.col("dst").alias("i"), F.col("src").alias("c"), F.col("w").alias("wi"), F.col("in_w").alias("in_i"))
    if seeds is not None:
        of = seeds.select(F.col("unit").alias("i")).distinct()
        right, left = right.join(of, "i", "left_semi"), left.join(of, "i", "left_semi")
    to_right = flows.select("gap", F.col("src").alias("j"), F.col("dst").alias("c"), F.col("w").alias("wj"), F.col("in_w").alias("mass"), F.col("out_w").alias("out_j"))
    to_left = flows.select("gap", F.col("dst").alias("j"), F.col("src").alias("c"), F.col("w").alias("wj"), F.col("out_w").alias("mass"), F.col("in_w").alias("in_j"))
    if pairs is not None:  # before the joins: no row is made for another associate
        ends = pairs.select("j").distinct()
        to_right, to_left = to_right.join(ends, "j", "left_semi"), to_left.join(ends, "j", "left_semi")
    met_right, met_left = right.join(to_right, ["gap", "c"]), left.join(to_left, ["gap", "c"])
    if pairs is not None:
        met_right, met_left = met_right.join(pairs, ["i", "j"], "left_semi"), met_left.join(pairs, ["i", "j"], "left_semi")
    share = F.sum(F.col("wi") * F.col("wj") / F.col("mass"))
    r = met_right.groupBy(*KEY).agg(share.alias("r"), F.count(F.lit(1)).alias("n_right"), F.first("out_i").alias("out_i"), F.first("out_j").alias("out_j"))
    return r, met_left.groupBy(*KEY).agg(share.alias("l"), F.count(F.lit(1)).alias("n_left"), F.first("in_i").alias("in_i"), F.first("in_j").alias("in_j"))


def circle_1(flows: DataFrame, seeds: DataFrame | None, pairs: DataFrame | None = None) -> DataFrame:
    """(gap, i, j, trip, n_left, n_right) at length 1; pairs that lack a shared side have no row (chance 0)."""
    r, left = sides(flows, seeds, pairs)
    trip = F.pow(F.col("r") * F.col("l"), F.lit(2)) / (F.col("out_i").cast("double") * F.col("out_j") * F.col("in_i") * F.col("in_j"))
    return r.join(left, KEY).select(*KEY, trip.alias("trip"), "n_left", "n_right")


def mixed(circles: DataFrame, beta: Mapping[int, float], context_norm: int = 1) -> DataFrame:
    """(target, associate, score) of circle_1's rows under other gap weights: the trips are made once for all of them."""
    gaps = GapMix(beta)
    part = F.col("trip") / F.pow(F.col("n_left").cast("double") * F.col("n_right"), F.lit(context_norm)) * gaps.weight(F.col("gap"))
    return circles.where(F.col("gap").isin(gaps.live)).groupBy(F.col("i").alias("target"), F.col("j").alias("associate")).agg(F.sum(part).alias("score"))


def _two_legs(flows, seeds, length, first, second, side):
    dist = walk.start(flows, seeds)
    for way in [first] * length + [second] * length:
        dist = walk.step(dist, flows, way, side)
    return dist.select("gap", F.col("seed").alias("i"), F.col("node").alias("j"), "p")


def trips(flows: DataFrame, seeds: DataFrame, length: int) -> DataFrame:
    """(gap, i, j, clockwise, anticlockwise) at any length, seeded.

    M(i,.) and N(i,.) are row vectors; M(.,i) and N(.,i) column vectors, propagated from the seed too.
    """
    m = _two_legs(flows, seeds, length, "fwd", "bwd", "row").withColumnRenamed("p", "m")
    n = _two_legs(flows, seeds, length, "bwd", "fwd", "row").withColumnRenamed("p", "n")
    # A column vector meets the last leg first.
    m_to = _two_legs(flows, seeds, length, "bwd", "fwd", "col").withColumnRenamed("p", "m_to")
    n_to = _two_legs(flows, seeds, length, "fwd", "bwd", "col").withColumnRenamed("p", "n_to")
    both = m.join(n, KEY).join(m_to, KEY).join(n_to, KEY)
    return both.select(*KEY, (F.col("m") * F.col("n_to")).alias("clockwise"), (F.col("n") * F.col("m_to")).alias("anticlockwise"))


def _shared(flows: DataFrame, seeds: DataFrame, length: int, out: tuple[str, str], name: str) -> DataFrame:
    """Contexts that i reaches in `length` steps and j too, as distinct triples; for short walks."""
    here, there = out
    edges = flows.select("gap", F.col(here).alias("a"), F.col(there).alias("b"))
    far = seeds.select(F.col("unit").alias("i")).distinct().crossJoin(F.broadcast(flows.select("gap").distinct())).withColumn("c", F.col("i"))
    for _ in range(length):
        far = far.join(edges.select("gap", F.col("a").alias("c"), F.col("b").alias("__n")), ["gap", "c"]).select("gap", "i", F.col("__n").alias("c")).distinct()
    back = far.withColumn("j", F.col("c"))
    for _ in range(length):
        back = back.join(edges.select("gap", F.col("b").alias("j"), F.col("a").alias("__n")), ["gap", "j"]).select("gap", "i", "c", F.col("__n").alias("j")).distinct()
    return back.groupBy(*KEY).agg(F.count(F.lit(1)).alias(name))


def contexts(flows: DataFrame, seeds: DataFrame, length: int = 1) -> DataFrame:
    """(gap, i, j, n_left, n_right): how many contexts each pair shares on either side."""
    right = _shared(flows, seeds, length, ("src", "dst"), "n_right")
    left = _shared(flows, seeds, length, ("dst", "src"), "n_left")
    return right.join(left, KEY).select(*KEY, "n_left", "n_right")


def circle(flows: DataFrame, seeds: DataFrame, length: int) -> DataFrame:
    """(gap, i, j, trip, n_left, n_right) at any length from 1."""
    found = trips(flows, seeds, length).withColumn("trip", F.col("clockwise") * F.col("anticlockwise"))
    return found.join(contexts(flows, seeds, length), KEY).select(*KEY, "trip", "n_left", "n_right")


def score(flows: DataFrame, seeds: DataFrame | None, alpha: Mapping[int, float] = SWAP_ALPHA, beta: Mapping[int, float] = SWAP_BETA, context_norm: int = 1, pairs: DataFrame | None = None) -> DataFrame:
    """(target, associate, score), mixed over lengths and gaps; symmetric in the two units.

    Length 0 stays where it is: it adds its weight to a unit's score with itself.
    """
    gaps, lengths = GapMix(beta), LengthMix(alpha)
    if context_norm not in (0, 1, 2):
        raise ValueError("context_norm is 0, 1 or 2")
    live = flows.where(F.col("gap").isin(gaps.live))
    parts = []
    for length in lengths.live:
        if length == 0:
            at_home = walk.start(live, seeds if seeds is not None else live.select(F.col("src").alias("unit")).union(live.select(F.col("dst").alias("unit"))))
            part = at_home.select("gap", F.col("seed").alias("i"), F.col("node").alias("j"), F.lit(lengths.alpha[0]).alias("part"))
        else:
            if length > 1 and seeds is None:
                raise ValueError("walks over length 1 need seeds")
            found = circle_1(live, seeds, pairs) if length == 1 else circle(live, seeds, length)
            norm = F.pow(F.col("n_left").cast("double") * F.col("n_right"), F.lit(context_norm))
            part = found.select(*KEY, (F.col("trip") / norm * lengths.alpha[length]).alias("part"))
        parts.append(part if pairs is None or length == 1 else part.join(pairs, ["i", "j"], "left_semi"))
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out.groupBy("i", "j").agg(F.sum(F.col("part") * gaps.weight(F.col("gap"))).alias("score")).select(F.col("i").alias("target"), F.col("j").alias("associate"), "score")


def top(flows: DataFrame, seeds: DataFrame, k: int = 10, include_self: bool = False, candidates: DataFrame | None = None, **options) -> DataFrame:
    return ranking.top(score(flows, seeds, **options), k, include_self, candidates)


def score_pairs(flows: DataFrame, pairs: DataFrame, **options) -> DataFrame:
    """Scores of pairs(target, associate) alone; pairs without a common context have no row."""
    wanted = pairs.select(F.col("target").alias("i"), F.col("associate").alias("j")).distinct()
    return score(flows, wanted.select(F.col("i").alias("unit")), pairs=wanted, **options)


def work(flows: DataFrame, seeds: DataFrame | None = None) -> DataFrame:
    """(gap, rows): rows that the two joins at length 1 make, from degrees alone."""
    of = flows if seeds is None else flows.join(seeds.select(F.col("unit").alias("src")).distinct(), "src", "left_semi")
    into = flows.groupBy("gap", "dst").agg(F.count(F.lit(1)).alias("n"))
    right = of.select("gap", "dst").join(into, ["gap", "dst"]).groupBy("gap").agg(F.sum("n").alias("right_rows"))
    of = flows if seeds is None else flows.join(seeds.select(F.col("unit").alias("dst")).distinct(), "dst", "left_semi")
    out = flows.groupBy("gap", "src").agg(F.count(F.lit(1)).alias("n"))
    left = of.select("gap", "src").join(out, ["gap", "src"]).groupBy("gap").agg(F.sum("n").alias("left_rows"))
    return right.join(left, "gap", "full").select("gap", F.coalesce("right_rows", F.lit(0)).alias("right_rows"), F.coalesce("left_rows", F.lit(0)).alias("left_rows"))


def all_pairs(flows: DataFrame, max_degree: int | None = None, limit: int = 10**11, block: int | None = None, **options) -> DataFrame:
    """Scores of every pair of units (both orders), at length 1.

    The predicted rows are compared with `limit` first. With `block` nothing is refused: the units are
    dealt by hash into as many blocks as have about `block` predicted rows each, and each block is
    scored against all units over all contexts and written; a context that many units share has no
    more than its part of a block in one task. max_degree leaves out contexts with more neighbours: an
    approximation; `dropped` tells the share of edge weight it leaves out.
    """
    kept = flows
    if max_degree is not None:
        out = flows.groupBy("gap", "src").agg(F.count(F.lit(1)).alias("n_out")).where(F.col("n_out") <= max_degree)
        into = flows.groupBy("gap", "dst").agg(F.count(F.lit(1)).alias("n_in")).where(F.col("n_in") <= max_degree)
        kept = flows.join(out, ["gap", "src"], "left_semi").join(into, ["gap", "dst"], "left_semi")
    spark = flows.sparkSession
    if block is not None:
        kept = stored(kept, "flows")
    rows = kept.transform(work).agg(F.sum(F.col("right_rows") + F.col("left_rows"))).first()[0] or 0
    if block is None:
        if rows > limit:
            raise ValueError(f"{rows} rows to join; the limit is {limit}: give seeds, a block, a max_degree or a higher limit")
        return score(kept, None, **options)
    n, path = max(1, -(-rows // block)), shared(spark, "pairs")
    # A unit without edges on one side has no pair.
    units = kept.select(F.col("src").alias("unit")).distinct().withColumn("block", F.pmod(F.xxhash64("unit"), F.lit(n)))
    for k in range(n):
        part = score(kept, units.where(F.col("block") == k).select("unit"), **options)
        part.write.mode("append").parquet(path)
    return spark.read.schema(part.schema).parquet(path)


def dropped(flows: DataFrame, max_degree: int) -> DataFrame:
    out = flows.groupBy("gap", "src").agg(F.count(F.lit(1)).alias("n_out"))
    into = flows.groupBy("gap", "dst").agg(F.count(F.lit(1)).alias("n_in"))
    gone = (F.col("n_out") > max_degree) | (F.col("n_in") > max_degree)
    return flows.join(out, ["gap", "src"]).join(into, ["gap", "dst"]).groupBy("gap").agg((F.sum(F.when(gone, F.col("w")).otherwise(0)) / F.sum("w")).alias("dropped_mass"))
