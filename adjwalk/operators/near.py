"""Scores of few seeds straight from the sequences: only edges that a walk from a seed can take are counted.

`follow` and `swap` start from flows, the counted edges of a whole graph. For few seeds of bounded
frequency that is most of the work: here the masses of units are counted from places in sequences, without
edges; the units next to the seeds are few (a seed has no more neighbours than occurrences), so they are
numbered and broadcast, and a pair is kept only where one end is among them. Kept pairs are counted by
(number, other end) and then dealt once by that other end, on which all sums that follow depend.
Second steps of round trips need no counted pairs: chances are sums over occurrences, so each place looks up
the units that stand a gap before (after) it and adds their chances to its own unit's, for all gaps and seeds at
once; the places also count the unit's mass, so nothing else is joined. Exact: what is left out is in no sum.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from adjwalk.operators import graph
from adjwalk.operators.follow import ENDS
from adjwalk.operators.swap import mixed
from adjwalk.plans.mix import FOLLOW_ALPHA, FOLLOW_BETA, SWAP_BETA, GapMix, LengthMix
from adjwalk.sources.io import stored


def masses(seqs: DataFrame, gaps: Sequence[int]) -> DataFrame:
    """(unit, n_occ, out_w, in_w): how often each unit stands at all, and before and after another at each gap (arrays, as gaps)."""
    at = seqs.select(F.size("units").alias("n"), F.posexplode("units").alias("p", "unit"))
    ahead = [F.count_if(F.col("p") + k < F.col("n")).alias(f"o{k}") for k in gaps]
    behind = [F.count_if(F.col("p") >= k).alias(f"i{k}") for k in gaps]
    counted = at.groupBy("unit").agg(F.count(F.lit(1)).alias("n_occ"), *ahead, *behind)
    return counted.select("unit", "n_occ", F.array(*[f"o{k}" for k in gaps]).alias("out_w"), F.array(*[f"i{k}" for k in gaps]).alias("in_w"))


def _of(array: str, gaps: Sequence[int]) -> Column:
    """The entry of an array of masses for the row's gap."""
    return F.get(array, F.array_position(F.array(*[F.lit(k) for k in gaps]), F.col("gap")).cast("int") - 1)


def _numbered(dist: DataFrame, vocab: DataFrame, gaps: Sequence[int], *more: str) -> DataFrame:
    """dist(gap, node, ...) plus `id` of (gap, node) and the masses of node; stored, small."""
    ends = dist.select("gap", "node", *more).distinct().coalesce(1).withColumn("id", F.monotonically_increasing_id().cast("int"))
    ends = stored(ends, "ends")
    known = vocab.join(F.broadcast(ends.withColumnRenamed("node", "unit")), "unit")
    known = known.select("id", _of("out_w", gaps).alias("near_out"), _of("in_w", gaps).alias("near_in"))
    return stored(dist.join(F.broadcast(ends), ["gap", "node", *more]).join(F.broadcast(known), "id"), "starts")


def _pairs(seqs: DataFrame, gaps: Sequence[int], starts: DataFrame, here: str, there: str) -> DataFrame:
    """(id, node): each occurrence of a pair whose `here` end is numbered."""
    ends = starts.select("id", "gap", F.col("node").alias(here)).distinct()
    return graph.pairs(seqs, gaps).join(F.broadcast(ends), ["gap", here]).select("id", F.col(there).alias("node"))


def _met(pairs: DataFrame, vocab: DataFrame, starts: DataFrame, few: bool = False) -> DataFrame:
    """Counted pairs (w, node, out_w, in_w) with every row of starts that has their id; dealt by node, once, or broadcast where they are few."""
    counted = pairs.groupBy("id", "node").agg(F.count(F.lit(1)).alias("w"))
    ends = vocab.select(F.col("unit").alias("node"), "out_w", "in_w")
    known = ends.join(F.broadcast(counted), "node") if few else counted.join(ends.hint("merge"), "node")
    return known.join(F.broadcast(starts.drop("node")), "id")


def _first(seqs: DataFrame, vocab: DataFrame, seeds: Sequence[str], gaps: Sequence[int], direction: str) -> DataFrame:
    """(gap, seed, node, f1, b1): the seeds' neighbours, no more than the seeds' occurrences; stored."""
    here, there = ENDS[direction]
    spark = seqs.sparkSession
    home = spark.createDataFrame([(k, u, u) for k in gaps for u in seeds], "gap int, node string, seed string")
    starts = _numbered(home, vocab, gaps)
    holding = seqs.where(F.arrays_overlap("units", F.array(*[F.lit(u) for u in seeds]).cast("array<string>")))
    met = _met(_pairs(holding, gaps, starts, here, there), vocab, starts, few=True)
    out, into = (F.col("near_out"), _of("in_w", gaps)) if direction == "forward" else (_of("out_w", gaps), F.col("near_in"))
    return stored(met.groupBy("gap", "seed", "node").agg(F.sum(F.col("w") / out).alias("f1"), F.sum(F.col("w") / into).alias("b1")), "first")


def _second(seqs: DataFrame, vocab: DataFrame, first: DataFrame, seeds: Sequence[str], gaps: Sequence[int], direction: str) -> DataFrame:
    """(node, f2_<k>_<i>, b2_<k>_<i>) for each gap k and seed i, null where no such path leads there; dealt by node."""
    ahead = direction == "forward"
    known = vocab.join(F.broadcast(first.withColumnRenamed("node", "unit")), "unit")
    # A unit at which the walk ends has no mass and meets no place.
    f, b = (F.try_divide("f1", _of("out_w", gaps)), F.col("b1")) if ahead else (F.col("f1"), F.try_divide("b1", _of("in_w", gaps)))
    scaled = known.select("gap", "unit", "seed", f.alias("f"), b.alias("b"))
    names = [f"{c}{i}" for i in range(len(seeds)) for c in "fb"]
    wide = F.array(*[F.max(F.when(F.col("seed") == u, F.col(c))) for u in seeds for c in "fb"])
    ends = stored(scaled.groupBy("gap", "unit").agg(wide.alias("chances")), "ends")  # arrays: the lookups and the sums stay small compiled methods
    placed = seqs.select(F.col("units").alias("__units"), F.posexplode("units").alias("__at", "node"))
    placed = placed.select("node", *[F.get("__units", F.col("__at") + (-k if ahead else k)).alias(f"__mid{k}") for k in gaps])
    for k in gaps:
        end = ends.where(F.col("gap") == k).select(F.col("unit").alias(f"__mid{k}"), F.col("chances").alias(f"__c{k}"))
        placed = placed.join(F.broadcast(end), f"__mid{k}", "left")
    sums = [F.sum(F.get(f"__c{k}", F.lit(at))).alias(f"{name}_{k}") for k in gaps for at, name in enumerate(names)]
    met = placed.groupBy("node").agg(*[F.count(f"__mid{k}").alias(f"mass_{k}") for k in gaps], *sums)
    over = lambda c, k, i: F.try_divide(f"{c}{i}_{k}", f"mass_{k}") if c == ("b" if ahead else "f") else F.col(f"{c}{i}_{k}")
    return met.select("node", *[over(c, k, i).alias(f"{c}2_{k}_{i}") for k in gaps for i in range(len(seeds)) for c in "fb"])


def _rows(wide: DataFrame, seeds: Sequence[str], gaps: Sequence[int]) -> DataFrame:
    """(gap, seed, node, f2, b2) of _second's columns."""
    each = [F.struct(F.lit(int(k)).alias("gap"), F.lit(u).alias("seed"), F.col(f"f2_{k}_{i}").alias("f2"), F.col(f"b2_{k}_{i}").alias("b2")) for k in gaps for i, u in enumerate(seeds)]
    return wide.select("node", F.explode(F.array(*each)).alias("x")).select("x.gap", "x.seed", "node", "x.f2", "x.b2")


SUMS = 64


def _groups(seeds: DataFrame, gaps: Sequence[int]) -> list[list[str]]:
    """The seeds in groups whose second steps take at most SUMS sums a unit."""
    found = sorted(r["unit"] for r in seeds.select("unit").distinct().collect() if r["unit"] is not None)
    size = max(1, SUMS // (2 * len(gaps)))
    return [found[k : k + size] for k in range(0, len(found), size)] or [[]]


def _walks(seqs: DataFrame, vocab: DataFrame, seeds: Sequence[str], gaps: Sequence[int], lengths: Sequence[int], direction: str) -> DataFrame:
    first = _first(seqs, vocab, seeds, gaps, direction)
    if 2 not in lengths or not seeds:
        return first.withColumns({c: F.lit(None).cast("double") for c in ("f2", "b2") if 2 in lengths})
    second = _rows(_second(seqs, vocab, first, seeds, gaps, direction), seeds, gaps)
    if 1 not in lengths:
        return second.where("f2 is not null")
    return second.join(F.broadcast(first), ["gap", "seed", "node"], "left").where("f1 is not null or f2 is not null")


def walks(seqs: DataFrame, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int], lengths: Sequence[int], direction: str = "forward") -> DataFrame:
    """(gap, seed, node, f<l>, b<l>): as follow.propagate for lengths 1 and 2, null where no such path leads there.

    vocab: masses of the same gaps. Longer walks have no bounded frontier; follow.propagate takes them.
    """
    if not set(lengths) <= {1, 2}:
        raise ValueError("lengths are 1 and 2")
    return reduce(DataFrame.unionByName, [_walks(seqs, vocab, group, gaps, lengths, direction) for group in _groups(seeds, gaps)])


def _mixed(found: DataFrame, lengths: LengthMix) -> DataFrame:
    z = sum((F.coalesce(F.col(f"f{n}") * F.col(f"b{n}"), F.lit(0.0)) * lengths.alpha[n] for n in lengths.live), F.lit(0.0))
    return found.select("gap", "seed", "node", z.alias("z"))


def round_trips(seqs: DataFrame, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int], alpha: Mapping[int, float], direction: str = "forward") -> DataFrame:
    """(gap, seed, node, z), as follow.masses."""
    lengths = LengthMix(alpha, least=1)
    return _mixed(walks(seqs, vocab, seeds, gaps, lengths.live, direction), lengths)


def follow(
    seqs: DataFrame, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int], alpha: Mapping[int, float] = FOLLOW_ALPHA, beta: Mapping[int, float] = FOLLOW_BETA, direction: str = "forward", normalize: bool = True
) -> DataFrame:
    """(target, associate, score), as follow.score; gaps are those of vocab, all live."""
    mix, lengths = GapMix(beta), LengthMix(alpha, least=1)
    if not set(lengths.live) <= {1, 2}:
        raise ValueError("lengths are 1 and 2")
    make = _follow_wide if 2 in lengths.live else _follow_near
    return reduce(DataFrame.unionByName, [make(seqs, vocab, group, gaps, lengths, mix, direction, normalize) for group in _groups(seeds, gaps)])


def _follow_near(seqs, vocab, seeds, gaps, lengths, mix, direction, normalize):
    z = _mixed(_walks(seqs, vocab, seeds, gaps, lengths.live, direction), lengths)
    if normalize:
        total = z.groupBy("gap", "seed").agg(F.sum("z").alias("total"))  # a row for each seed and gap
        z = z.join(F.broadcast(total), ["gap", "seed"]).withColumn("z", F.col("z") / F.col("total"))
    return z.groupBy("seed", "node").agg(F.sum(F.col("z") * mix.weight(F.col("gap"))).alias("score")).select(F.col("seed").alias("target"), F.col("node").alias("associate"), "score")


def _follow_wide(seqs, vocab, seeds, gaps, lengths, mix, direction, normalize):
    """With second steps: a unit's masses of all gaps and seeds stand on one row and are mixed there."""
    if not seeds:
        return _follow_near(seqs, vocab, seeds, gaps, lengths, mix, direction, normalize)
    first = _first(seqs, vocab, seeds, gaps, direction)
    wide = _second(seqs, vocab, first, seeds, gaps, direction)
    keys = [(k, i) for k in gaps for i in range(len(seeds))]
    z = {(k, i): F.col(f"f2_{k}_{i}") * F.col(f"b2_{k}_{i}") * lengths.alpha[2] for k, i in keys}
    if 1 in lengths.live:  # every unit has a row of its own, so none of the first steps is left out
        ones = F.array(*[F.max(F.when((F.col("gap") == k) & (F.col("seed") == seeds[i]), F.col("f1") * F.col("b1") * lengths.alpha[1])) for k, i in keys])
        wide = wide.join(F.broadcast(first.groupBy("node").agg(ones.alias("ones"))), "node", "left")
        one = {key: F.get("ones", F.lit(at)) for at, key in enumerate(keys)}
        z = {key: F.coalesce(one[key] + z[key], one[key], z[key]) for key in keys}
    found = wide.select("node", *[z[k, i].alias(f"z_{k}_{i}") for k, i in keys])
    if normalize:
        found = stored(found, "trips")  # Spark makes the exchange below anew for the totals
        found = found.crossJoin(F.broadcast(found.agg(*[F.sum(f"z_{k}_{i}").alias(f"t_{k}_{i}") for k, i in keys])))
    part = lambda k, i: (F.col(f"z_{k}_{i}") / F.col(f"t_{k}_{i}") if normalize else F.col(f"z_{k}_{i}")) * mix.weight(F.lit(int(k)))
    score = lambda i: F.when(F.coalesce(*[F.col(f"z_{k}_{i}") for k in gaps]).isNotNull(), sum((F.coalesce(part(k, i), F.lit(0.0)) for k in gaps), F.lit(0.0)))
    each = [F.struct(F.lit(u).alias("target"), score(i).alias("score")) for i, u in enumerate(seeds)]
    return found.select(F.col("node").alias("associate"), F.explode(F.array(*each)).alias("x")).select("x.target", "associate", "x.score").where("score is not null")


def one_way(seqs: DataFrame, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int], beta: Mapping[int, float] = FOLLOW_BETA) -> DataFrame:
    """(target, associate, score), as follow.one_way at length 1."""
    found = walks(seqs, vocab, seeds, gaps, (1,))
    return found.groupBy("seed", "node").agg(F.sum(F.col("f1") * GapMix(beta).weight(F.col("gap"))).alias("score")).select(F.col("seed").alias("target"), F.col("node").alias("associate"), "score")


def contexts(seqs: DataFrame, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int]) -> DataFrame:
    """(gap, i, j, right, wi, w, near_out, near_in, out_i, in_i, out_j, in_j): a row for each context that seed i shares with j.

    It stands behind both (right) or before both, wi times next to i and w times next to j; near_out and near_in are its masses. Dealt by j.
    """
    each = F.explode(F.array(*[F.lit(k) for k in gaps])).alias("gap")
    home = seeds.select(F.col("unit").alias("node")).distinct().select(each, "node")
    mine = _numbered(home, vocab, gaps)
    edges = []
    for right, (here, there) in ((True, ("src", "dst")), (False, ("dst", "src"))):
        counted = _pairs(seqs, gaps, mine, here, there).groupBy("id", "node").agg(F.count(F.lit(1)).alias("wi"))
        seed = mine.select("id", "gap", F.col("node").alias("i"), F.col("near_out").alias("out_i"), F.col("near_in").alias("in_i"))
        edges.append(counted.join(F.broadcast(seed), "id").select("gap", "node", F.lit(right).alias("right"), "i", "out_i", "in_i", "wi"))
    starts = _numbered(stored(edges[0].unionByName(edges[1]), "contexts"), vocab, gaps, "right")
    pairs = _pairs(seqs, gaps, starts.where("right"), "dst", "src").unionByName(_pairs(seqs, gaps, starts.where("not right"), "src", "dst"))
    met = _met(pairs, vocab, starts).withColumns({"out_j": _of("out_w", gaps), "in_j": _of("in_w", gaps)})
    return met.select("gap", "i", F.col("node").alias("j"), "right", "wi", "w", "near_out", "near_in", "out_i", "in_i", "out_j", "in_j")


def circle(seqs: DataFrame, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int]) -> DataFrame:
    """(gap, i, j, trip, n_left, n_right), as swap.circle_1.

    Both sides go through one deal by j, so they meet without a join.
    """
    right, share = F.col("right"), F.col("wi") * F.col("w")
    sums = contexts(seqs, vocab, seeds, gaps).groupBy("gap", "i", "j").agg(
        F.sum(F.when(right, share / F.col("near_in"))).alias("r"), F.count_if(right).alias("n_right"), F.sum(F.when(~right, share / F.col("near_out"))).alias("l"), F.count_if(~right).alias("n_left"),
        *[F.first(c).alias(c) for c in ("out_i", "in_i", "out_j", "in_j")],
    )
    trip = F.pow(F.col("r") * F.col("l"), F.lit(2)) / (F.col("out_i").cast("double") * F.col("out_j") * F.col("in_i") * F.col("in_j"))
    return sums.where("n_right > 0 and n_left > 0").select("gap", "i", "j", trip.alias("trip"), "n_left", "n_right")


def swap(seqs: DataFrame, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int], beta: Mapping[int, float] = SWAP_BETA, context_norm: int = 1) -> DataFrame:
    """(target, associate, score), as swap.score at length 1."""
    return mixed(circle(seqs, vocab, seeds, gaps), beta, context_norm)


BUSY = 1 << 18


def _sides(seqs: DataFrame, gaps: Sequence[int], most: int) -> DataFrame:
    """(gap, unit, out_w, in_w, out_few, in_few): masses, and whether a unit has at most `most` neighbours on a side.

    Each neighbour sets one of 64 bits: more bits than `most` are surely more neighbours, no more occurrences
    surely not; in between the answer is null.
    """
    at = seqs.select("units", F.posexplode("units").alias("p", "unit"))
    sides, aggs = ((1, "out"), (-1, "in")), []
    for k in gaps:
        for sign, side in sides:
            there = F.get("units", F.col("p") + sign * k)
            bit = F.when(there.isNotNull(), F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.xxhash64(there), F.lit(64)).cast("int")))
            aggs += [F.count(there).alias(f"{side}_w_{k}"), F.bit_count(F.bit_or(bit)).alias(f"{side}_n_{k}")]
    few = lambda side, k: F.when(F.col(f"{side}_w_{k}") <= most, True).when(F.col(f"{side}_n_{k}") > most, False)
    each = [F.struct(F.lit(int(k)).alias("gap"), *[F.col(f"{side}_w_{k}").alias(f"{side}_w") for _, side in sides], *[few(side, k).alias(f"{side}_few") for _, side in sides]) for k in gaps]
    return at.groupBy("unit").agg(*aggs).select("unit", F.explode(F.array(*each)).alias("x")).select("x.gap", "unit", "x.out_w", "x.in_w", "x.out_few", "x.in_few")


def capped(seqs: DataFrame, gaps: Sequence[int], most: int) -> DataFrame:
    """Flows, as transition.flow, of the edges whose src has at most `most` followers and whose dst as many predecessors; masses are those of the whole graph.

    Pairs at the units that surely have more, and stand at least so often that no more than BUSY do, go before they are
    counted; the others are turned away by a join after.
    """
    sides = stored(_sides(seqs, gaps, most), "sides")
    n = sides.groupBy("gap").agg(F.sum("out_w").alias("n")).agg(F.max("n")).first()[0] or 0
    edges = graph.pairs(seqs, gaps).select("gap", "src", "dst")
    kept, known = edges, {}
    for end, side, far in (("src", "out", "dst"), ("dst", "in", "src")):
        mine = sides.select("gap", F.col("unit").alias(end), f"{side}_w", f"{side}_few")
        busy = mine.where(~F.col(f"{side}_few") & (F.col(f"{side}_w") * BUSY >= n)).select("gap", end)
        kept = kept.join(F.broadcast(busy), ["gap", end], "left_anti")
        doubtful = mine.where(F.col(f"{side}_few").isNull()).select("gap", end)
        doubtful = F.broadcast(doubtful) if doubtful.count() <= BUSY else doubtful
        counted = edges.join(F.broadcast(busy), ["gap", end], "left_anti").join(doubtful, ["gap", end], "left_semi").groupBy("gap", end, far).agg(F.lit(1).alias("x")).groupBy("gap", end).agg(F.count(F.lit(1)).alias("n"))
        exact = mine.join(counted.where(F.col("n") <= most).select("gap", end), ["gap", end], "left_semi")
        known[end] = mine.where(f"{side}_few").unionByName(exact).drop(f"{side}_few")
    met = kept.groupBy("gap", "src", "dst").agg(F.count(F.lit(1)).alias("w")).join(known["src"], ["gap", "src"]).join(known["dst"], ["gap", "dst"])
    return met.select("gap", "src", "dst", "w", "out_w", "in_w", (F.col("w") / F.col("out_w")).alias("p_fwd"), (F.col("w") / F.col("in_w")).alias("p_bwd"))
