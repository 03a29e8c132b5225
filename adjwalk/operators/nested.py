"""Swap scores of few seeds in nested corpora, straight from the sequences: no graph of any corpus is made.

As in `near`, only pairs next to a context of a seed are counted. Sequences carry the step at which they join;
each pair is counted once, with one count for each corpus on its row, and all corpora go through the same joins
and sums as columns. Corpus 0 is step 0, corpus m takes the steps from 1 to m. Exact: what is left out is in no sum.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from adjwalk.operators import blocks
from adjwalk.plans.mix import SWAP_BETA, GapMix
from adjwalk.sources.io import stored


def within(corpus: int) -> Column:
    """Whether the row's step is one of a corpus; no corpus holds null."""
    return F.col("step") == 0 if corpus == 0 else F.col("step").between(1, corpus)


def masses(seqs: DataFrame, gaps: Sequence[int], corpora: Sequence[int], only: DataFrame | None = None) -> DataFrame:
    """(unit, n_occ, out_w, in_w) of seqs(step, units): how often each unit stands in documents at all (all steps but 0, null too), and
    before and after another in each corpus at each gap (arrays, as gaps, of arrays, as corpora). only(unit): these units, few.
    """
    at = seqs.select("step", F.size("units").alias("n"), F.posexplode("units").alias("p", "unit"))
    if only is not None:
        at = at.join(F.broadcast(only), "unit", "left_semi")
    ahead = [F.count_if(F.col("p") + k < F.col("n")).alias(f"o{k}") for k in gaps]
    behind = [F.count_if(F.col("p") >= k).alias(f"i{k}") for k in gaps]
    counted = at.groupBy("unit", "step").agg(F.count(F.lit(1)).alias("n_occ"), *ahead, *behind)
    total = lambda c, here: F.sum(F.when(here, F.col(c)).otherwise(0))
    sums = [total(f"{c}{k}", within(m)).alias(f"{c}{k}_{m}") for c in "oi" for k in gaps for m in corpora]
    wide = counted.groupBy("unit").agg(total("n_occ", F.col("step").isNull() | (F.col("step") > 0)).alias("n_occ"), *sums)
    arrays = {name: F.array(*[F.array(*[f"{c}{k}_{m}" for m in corpora]) for k in gaps]) for name, c in (("out_w", "o"), ("in_w", "i"))}
    return wide.select("unit", "n_occ", *[a.alias(name) for name, a in arrays.items()])


def paired(vocab: DataFrame, corpora: Sequence[int]) -> DataFrame:
    """(corpus): those that have a pair of units at some gap. vocab: masses."""
    places = F.explode(F.arrays_zip(F.array(*[F.lit(m) for m in corpora]).alias("corpus"), F.col("w"))).alias("x")
    return vocab.select(F.explode("out_w").alias("w")).select(places).where("x.w > 0").select("x.corpus").distinct()


def _of(array: str, gaps: Sequence[int]) -> Column:
    """The masses of an array of masses at the row's gap."""
    return F.get(array, F.array_position(F.array(*[F.lit(k) for k in gaps]), F.col("gap")).cast("int") - 1)


def _slots(gaps: Sequence[int]) -> list[tuple[int, bool]]:
    return [(k, right) for k in gaps for right in (True, False)]


def _marked(units: DataFrame, unit: str, sign: int) -> tuple[DataFrame, DataFrame]:
    """units(gap, right, unit) plus `id`, and (unit, slots): id and distance of what is looked up beside a unit, sign * gap places after it where right and before it where not; stored, small."""
    known = stored(units.select("gap", "right", unit).distinct().coalesce(1).withColumn("id", F.monotonically_increasing_id().cast("int")), "ends")
    away = F.when(F.col("right"), F.col("gap")).otherwise(-F.col("gap")) * sign
    return known, known.groupBy(F.col(unit).alias("unit")).agg(F.collect_list(F.struct("id", away.alias("away"))).alias("slots"))


def _beside(seqs: DataFrame, marks: DataFrame, corpora: Sequence[int], names: DataFrame | None = None) -> DataFrame:
    """(id, node, w0, w1, ...): how often node stands where a slot of a marked unit says, in each corpus; names(unit): one of the two is among these, few.

    Each place looks its own unit up once for all gaps and sides.
    """
    at = seqs.select("step", F.col("units").alias("__units"), F.posexplode("units").alias("__at", "unit")).join(F.broadcast(marks), "unit")
    each = at.select("step", "unit", "__units", "__at", F.explode("slots").alias("s"))
    found = each.select("step", "unit", "s.id", F.get("__units", F.col("__at") + F.col("s.away")).alias("node")).where("node is not null")
    if names is not None:
        known = lambda c, flag: F.broadcast(names.select(F.col("unit").alias(c), F.lit(True).alias(flag)))
        found = found.join(known("unit", "__a"), "unit", "left").join(known("node", "__b"), "node", "left").where("__a or __b")
    return found.groupBy("id", "node").agg(*[F.count_if(within(m)).alias(f"w{n}") for n, m in enumerate(corpora)])


class Planted(NamedTuple):
    """Sequences seqs(step, units) as they stand, those of them that hold a base with the names that its occurrences get there, and both lists, few."""

    seqs: DataFrame
    touched: DataFrame
    bases: DataFrame
    names: DataFrame

    def beside(self, marks: DataFrame, corpora: Sequence[int]) -> DataFrame:
        """Pairs of old units are counted where they stand; pairs with a new name are those of the touched sequences alone."""
        old = _beside(self.seqs, marks, corpora).join(F.broadcast(self.bases.select(F.col("unit").alias("node"))), "node", "left_anti")
        return old.select("id", "node", *[f"w{n}" for n in range(len(corpora))]).unionByName(_beside(self.touched, marks, corpora, self.names))


def _slotted(units: DataFrame, gaps: Sequence[int], unit: str) -> DataFrame:
    slots = F.array(*[F.struct(F.lit(int(k)).alias("gap"), F.lit(right).alias("right")) for k, right in _slots(gaps)])
    return units.select(F.col("unit").alias(unit)).distinct().select(unit, F.explode(slots).alias("s")).select("s.gap", "s.right", unit)


def _contexts(planted: Planted, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int], corpora: Sequence[int]) -> DataFrame:
    """(gap, right, i, c, t0, t1, ...): the contexts c behind (right) or before seed i, and how often over the mass of c in each corpus; stored, small."""
    known, marks = _marked(_slotted(seeds, gaps, "i"), "i", 1)
    found = stored(_beside(planted.touched, marks, corpora).withColumnRenamed("node", "c").join(F.broadcast(known), "id"), "contexts")
    mass = vocab.join(F.broadcast(found.select(F.col("c").alias("unit")).distinct()), "unit").select(F.col("unit").alias("c"), "out_w", "in_w")
    met = F.broadcast(found).join(mass, "c").withColumn("mass", F.when(F.col("right"), _of("in_w", gaps)).otherwise(_of("out_w", gaps)))
    share = [F.try_divide(f"w{n}", F.get("mass", F.lit(n))).alias(f"t{n}") for n in range(len(corpora))]
    return stored(met.select("gap", "right", "i", "c", *[F.coalesce(x, F.lit(0.0)).alias(f"t{n}") for n, x in enumerate(share)]), "shares")


def of_pairs(
    planted: Planted, vocab: DataFrame, pairs: DataFrame, gaps: Sequence[int], corpora: Sequence[int], beta: Mapping[int, float] = SWAP_BETA, context_norm: int = 1
) -> DataFrame:
    """(corpus, target, associate, score) of pairs(i, j), few, whose i are new names, as experiments.swap_scores of grown flows: nothing but the edges of their ends is counted.

    vocab: masses of the same gaps and corpora.
    """
    here, sums = range(len(corpora)), []
    shares = _contexts(planted, vocab, pairs.select(F.col("i").alias("unit")), gaps, corpora)
    ends = pairs.select(F.col("j").alias("unit")).distinct()
    known, marks = _marked(_slotted(ends, gaps, "j"), "j", 1)
    counted = stored(planted.beside(marks, corpora).withColumnRenamed("node", "c").join(F.broadcast(known), "id"), "pairs")
    met = counted.join(F.broadcast(pairs.select("i", "j").distinct()), "j").join(F.broadcast(shares), ["gap", "right", "i", "c"])
    for side, of in (("r", F.col("right")), ("l", ~F.col("right"))):
        for n in here:
            share = F.col(f"t{n}") * F.col(f"w{n}")
            sums += [F.sum(F.when(of, share).otherwise(0.0)).alias(f"{side}{n}"), F.count_if(of & (share > 0)).alias(f"n{side}{n}")]
    few = stored(vocab.join(F.broadcast(pairs.select(F.explode(F.array("i", "j")).alias("unit")).distinct()), "unit", "left_semi"), "few")
    mass = lambda c: F.broadcast(few.select(F.col("unit").alias(c), F.col("out_w").alias(f"out_{c}"), F.col("in_w").alias(f"in_{c}")))
    both = met.groupBy("gap", "i", "j").agg(*sums).join(mass("i"), "i").join(mass("j"), "j").withColumns({c: _of(c, gaps) for c in ("out_i", "in_i", "out_j", "in_j")})
    each = []
    for n, m in enumerate(corpora):
        places = F.get("out_i", F.lit(n)).cast("double") * F.get("out_j", F.lit(n)) * F.get("in_i", F.lit(n)) * F.get("in_j", F.lit(n))
        trip = F.try_divide(F.pow(F.col(f"r{n}") * F.col(f"l{n}"), F.lit(2)), places)
        part = trip / F.pow(F.col(f"nl{n}").cast("double") * F.col(f"nr{n}"), F.lit(context_norm)) * GapMix(beta).weight(F.col("gap"))
        each.append(F.when((F.col(f"nr{n}") > 0) & (F.col(f"nl{n}") > 0), F.struct(F.lit(m).alias("corpus"), part.alias("part"))))
    found = both.select("i", "j", F.explode(F.array(*each)).alias("x")).where("x is not null")
    return found.groupBy("x.corpus", F.col("i").alias("target"), F.col("j").alias("associate")).agg(F.sum("x.part").alias("score"))


def top(
    planted: Planted, vocab: DataFrame, seeds: DataFrame, gaps: Sequence[int], corpora: Sequence[int], beta: Mapping[int, float] = SWAP_BETA, context_norm: int = 1, k: int = 10
) -> DataFrame:
    """(corpus, target, associate, score): the scores of all units, as experiments.swap_scores of grown flows, of which each task gives its k + 1 best of a corpus and seed (new names).

    Every context of a unit and its masses go to one task, in order of the units' hashes, whose sums are made in blocks of arrays.
    """
    shares = _contexts(planted, vocab, seeds, gaps, corpora)
    known, marks = _marked(shares, "c", -1)
    names = sorted(r["unit"] for r in seeds.select("unit").distinct().collect())
    starts = shares.join(F.broadcast(known), ["gap", "right", "c"]).select("id", "gap", "right", "i", *[f"t{n}" for n in range(len(corpora))]).orderBy("id").collect()
    own = {r["unit"]: (r["out_w"], r["in_w"]) for r in vocab.join(F.broadcast(seeds.select("unit").distinct()), "unit", "left_semi").collect()}
    counted = stored(planted.beside(marks, corpora), "pairs")
    slots = F.array(*[F.struct(F.lit(-1 - n).alias("id"), F.get("out_w" if right else "in_w", F.lit(n // 2)).alias("w")) for n, (_, right) in enumerate(_slots(gaps))])
    mass = vocab.select(F.col("unit").alias("node"), F.explode(slots).alias("s")).select("s.id", "node", *[F.get("s.w", F.lit(n)).alias(f"w{n}") for n in range(len(corpora))])
    dealt = counted.unionByName(mass).withColumn("h", F.xxhash64("node")).repartition("h").sortWithinPartitions("h")  # a single number: Spark sorts it by its digits
    table = blocks.Shares([tuple(r) for r in starts], names, own, tuple(gaps), tuple(corpora), dict(GapMix(beta).beta), context_norm, k + 1)
    return dealt.mapInArrow(table.best, "corpus int, target string, associate string, score double")
