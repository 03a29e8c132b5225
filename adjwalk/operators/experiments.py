"""Experiments over several corpora in one plan: the corpus is folded into the gap of the edge table.

Every operator on flows treats graphs of different `gap` as separate, so graphs of seven corpora
times K gaps go through one plan, and no experiment loops over corpora.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from adjwalk.operators import follow, graph, swap, transition

FOLD = 100
STEPS = (1, 5, 9, 13, 17, 20)  # sources in the nested subsets


def step_of(index: Column, steps: Sequence[int] = STEPS) -> Column:
    """The smallest nested subset that holds a source: subset m takes sources numbered below m; null: none does."""
    return F.array_min(F.filter(F.array(*[F.lit(m) for m in steps]), lambda m: index < m))


def grown(seqs: DataFrame, gaps: Sequence[int], corpora: Sequence[int] = (0, *STEPS)) -> DataFrame:
    """Flows, gap = corpus * 100 + gap, of seqs(step, units): corpus 0 has step 0, corpus m all steps from 1 to m.

    Graphs add up, so every pair is counted once, in its own step, and the counts are summed along the steps.
    """
    if max(gaps) >= FOLD:
        raise ValueError(f"gaps stay below {FOLD}")
    steps = [s for s in (0, *STEPS) if s <= max(corpora)]
    counted = graph.pairs(seqs, gaps, "step").groupBy("gap", "src", "dst").agg(*[F.count_if(F.col("step") == s).alias(f"n{s}") for s in steps])
    total = lambda m: sum((F.col(f"n{s}") for s in steps if 0 < s <= m), F.lit(0).cast("long")) if m else F.col("n0")
    each = F.array(*[F.struct((F.lit(m * FOLD) + F.col("gap")).alias("gap"), total(m).alias("w")) for m in corpora])
    edges = counted.select("src", "dst", F.explode(F.filter(each, lambda e: e["w"] > 0)).alias("e")).select("e.gap", "src", "dst", "e.w")
    return transition.flow(edges)


def _mixed(parts: DataFrame, beta: Mapping[int, float], value) -> DataFrame:
    weight = F.element_at(F.create_map(*[F.lit(x) for k, v in beta.items() for x in (k, v)]), (F.col("gap") % FOLD).cast("int"))
    corpus = F.floor(F.col("gap") / FOLD).cast("int").alias("corpus")
    return parts.groupBy(corpus, F.col("target"), F.col("associate")).agg(F.sum(value * weight).alias("score"))


def swap_scores(flows_: DataFrame, seeds: DataFrame, beta: Mapping[int, float], context_norm: int = 1, pairs: DataFrame | None = None) -> DataFrame:
    """(corpus, target, associate, score)."""
    found = swap.circle_1(flows_, seeds, pairs).withColumnsRenamed({"i": "target", "j": "associate"})
    return _mixed(found, beta, F.col("trip") / F.pow(F.col("n_left").cast("double") * F.col("n_right"), F.lit(context_norm)))


def follow_scores(flows_: DataFrame, seeds: DataFrame, alpha: Mapping[int, float], beta: Mapping[int, float], direction: str = "forward") -> DataFrame:
    z = follow.masses(flows_, seeds, alpha, direction).withColumnsRenamed({"seed": "target", "node": "associate"})
    return _mixed(follow.shares(z, "target"), beta, F.col("z"))


def ranked(scores: DataFrame, k: int = 10) -> DataFrame:
    """Top k of each corpus and target without the target itself."""
    order = Window.partitionBy("corpus", "target").orderBy(F.desc("ln_score"), "associate")
    kept = scores.where("score > 0 and target <> associate").withColumn("ln_score", F.round(F.ln("score"), 6))
    return kept.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def evaluate(found: DataFrame, truth: DataFrame, n_queries: int, cutoff: int = 10) -> DataFrame:
    """(corpus, metric, value): Pre@1..cutoff and MAP (average precision over the cutoff) of ranked lists."""
    hits = found.join(truth.select("target", "associate", F.lit(1).alias("hit")).distinct(), ["target", "associate"], "left").withColumn("hit", F.coalesce("hit", F.lit(0)))
    so_far = F.sum("hit").over(Window.partitionBy("corpus", "target").orderBy("rank"))
    hits = hits.withColumn("so_far", so_far)
    parts = [F.sum(F.when(F.col("rank") <= k, F.col("hit")).otherwise(0)) / float(k * n_queries) for k in range(1, cutoff + 1)]
    parts.append(F.sum(F.when(F.col("hit") == 1, F.col("so_far") / F.col("rank")).otherwise(0.0)) / float(cutoff * n_queries))
    names = [f"Pre@{k}" for k in range(1, cutoff + 1)] + ["MAP"]
    wide = hits.groupBy("corpus").agg(*[p.alias(f"v{i}") for i, p in enumerate(parts)])
    return wide.select("corpus", F.explode(F.array(*[F.struct(F.lit(n).alias("metric"), F.round(f"v{i}", 6).alias("value")) for i, n in enumerate(names)])).alias("x")).select("corpus", "x.metric", "x.value")


def choices(scores: DataFrame, corpora: DataFrame, items: DataFrame) -> DataFrame:
    """(corpus, n_items, accuracy, answered) of multiple-choice items over scores(corpus, target, associate) of corpora(corpus)."""
    each = items.select("item_id", "target", "answer", F.explode("choices").alias("associate")).crossJoin(F.broadcast(corpora))
    rated = each.join(scores, ["corpus", "target", "associate"], "left").withColumn("s", F.when(F.col("score") > 0, F.round(F.ln("score"), 6)))
    order = Window.partitionBy("corpus", "item_id").orderBy(F.desc_nulls_last("s"), "associate")
    best = rated.withColumn("r", F.row_number().over(order)).where("r = 1")
    right = F.avg(F.when(F.col("associate") == F.col("answer"), 1.0).otherwise(0.0))
    return best.groupBy("corpus").agg(F.count(F.lit(1)).alias("n_items"), F.round(right, 6).alias("accuracy"), F.round(F.avg(F.col("s").isNotNull().cast("double")), 6).alias("answered"))
