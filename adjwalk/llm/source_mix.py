"""Operator 6 [native]: mixing sources to target weights by entropy balancing.

Targets. Sources weigh by the repeating list `weights` in code-point order (null last) and share
`budget` times all words; a target stops at `cap` times its source's words and the excess is
shared again by weight. That filling has a closed form: with sources in order of cap over weight,
the level is the greatest, over k, of what the budget leaves after k full sources, per weight left.

Rates. Entropy balancing chooses document rates nearest to 1 (relative entropy, every word
counting once) whose words meet the targets. Its dual is convex with one multiplier a source and
a diagonal Hessian, so all Newton steps run in parallel as one expression over the aggregated
words of each source; the rates are the exponentials of the multipliers.

Copies. Every document gets the whole part of its rate; the words still missing go out as one
more copy in the order of a hash of doc_id, the last one in part, so each source meets its target
to the word. Prefix sums run over `hash buckets` of each source and inside a bucket, never over a
whole source.

DataFrame functions only. Edge cases: a null or empty text has size 0 and is taken 0 times; a
source without words has target 0; a null source is a source of its own; repeated rows are taken
as rows of their own; an empty table gives no rows; extra columns play no part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from adjwalk.llm.tables import cut, table

WEIGHTS, BUDGET, CAP, STEPS = (5, 2, 1), 1.5, 2.0, 64
WORD = r"[^\x20\x09-\x0D]+"


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sources: DataFrame, weights=WEIGHTS, budget: float = BUDGET, cap: float = CAP) -> DataFrame:
    """sources(source, source_size) -> with target. One row a source, so the global order is small."""
    place = Window.orderBy(F.col("source").asc_nulls_last())
    weighed = sources.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(place) - 1) % len(weights) + 1).cast("int")))
    weighed = weighed.withColumn("most", F.col("source_size") * F.lit(float(cap)))
    order = Window.orderBy(F.col("most") / F.col("weight"), F.col("source").asc_nulls_last())
    everything = Window.partitionBy(F.lit(1))
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    level = (
        weighed.withColumn("full", F.coalesce(F.sum("most").over(before), F.lit(0.0)))
        .withColumn("left", F.sum("weight").over(order.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
        .withColumn("pool", F.sum("source_size").over(everything) * F.lit(float(budget)))
        .withColumn("level", F.max((F.col("pool") - F.col("full")) / F.col("left")).over(everything))
    )
    return level.select("source", "source_size", F.least("most", F.col("weight") * F.col("level")).alias("target"))


def rates(sources: DataFrame, steps: int = STEPS) -> DataFrame:
    """Adds rate: the exponential of each source's multiplier after `steps` Newton steps on the dual."""
    gradient = lambda m: F.col("source_size") * F.exp(m) - F.col("target")
    hessian = lambda m: F.col("source_size") * F.exp(m)
    multiplier = F.aggregate(F.sequence(F.lit(1), F.lit(steps)), F.lit(0.0), lambda m, _: m - gradient(m) / hessian(m))
    return sources.withColumn("rate", F.when((F.col("source_size") > 0) & (F.col("target") > 0), F.exp(multiplier)).otherwise(0.0))


def mix(docs: DataFrame, weights=WEIGHTS, budget: float = BUDGET, cap: float = CAP) -> DataFrame:
    """docs(doc_id, text, source) -> doc_id, size, source_size, target, taken, copies, part."""
    key = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    sizes = cut(docs.select("doc_id", "source", words(F.col("text")).alias("size")))
    sizes = sizes.withColumn("key", key).withColumn("bucket", F.substring("key", 1, 3))
    buckets = cut(sizes.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size")))
    plan = rates(targets(buckets.groupBy("source").agg(F.sum("bucket_size").alias("source_size")), weights, budget, cap))
    plan = plan.withColumn("whole", F.floor(F.col("rate") + 1e-9)).withColumn("missing", F.greatest(F.lit(0), F.round("target").cast("long") - F.col("whole") * F.col("source_size")))
    # One row a source, but nothing bounds the sources: Spark chooses the join by the measured size.
    placed = buckets.join(plan, buckets["source"].eqNullSafe(plan["source"])).drop(plan["source"])
    earlier = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    placed = placed.withColumn("spent", F.coalesce(F.sum("bucket_size").over(earlier), F.lit(0))).drop("bucket_size")
    rows = sizes.join(placed.withColumnRenamed("bucket", "b").withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s")) & (F.col("bucket") == F.col("b")))
    within = Window.partitionBy("s", "b").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("before", F.col("spent") + F.coalesce(F.sum("size").over(within), F.lit(0)))
    extra = F.least(F.col("size"), F.greatest(F.lit(0), F.col("missing") - F.col("before")))
    rows = rows.withColumn("extra", extra.cast("long"))
    return rows.select(
        "doc_id",
        "size",
        "source_size",
        "target",
        (F.col("whole") * F.col("size") + F.col("extra")).cast("long").alias("taken"),
        (F.col("whole") + F.when((F.col("extra") == F.col("size")) & (F.col("size") > 0), 1).otherwise(0)).cast("long").alias("copies"),
        F.when(F.col("extra") < F.col("size"), F.col("extra")).otherwise(0).cast("long").alias("part"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, md5(coalesce(CAST(doc_id AS VARCHAR), '')) AS k,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size
  FROM documents
), s AS (
  SELECT source, CAST(sum(size) AS DOUBLE) AS n FROM d GROUP BY source
), w AS (
  SELECT source, n, 2.0 * n AS most,
         CAST([5, 2, 1][CAST((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1 AS BIGINT)] AS DOUBLE) AS weight
  FROM s
), f AS (
  SELECT *, coalesce(sum(most) OVER (ORDER BY most / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS filled,
         sum(weight) OVER (ORDER BY most / weight, source ASC NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest,
         sum(n) OVER () * 1.5 AS pool
  FROM w
), t AS (
  SELECT source, n, least(most, weight * max((pool - filled) / rest) OVER ()) AS target FROM f
), p AS (
  SELECT *, CAST(CASE WHEN n > 0 THEN floor(target / n + 1e-9) ELSE 0 END AS BIGINT) AS whole FROM t
), q AS (
  SELECT d.*, p.n, p.target, p.whole, greatest(0, CAST(round(p.target) AS BIGINT) - p.whole * CAST(p.n AS BIGINT)) AS missing,
         CAST(coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY k, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS spent
  FROM d JOIN p ON d.source IS NOT DISTINCT FROM p.source
), e AS (
  SELECT *, least(size, greatest(0, missing - spent)) AS extra FROM q
)
SELECT doc_id, size, CAST(n AS BIGINT) AS source_size, target,
       CAST(whole * size + extra AS BIGINT) AS taken,
       CAST(whole + CASE WHEN extra = size AND size > 0 THEN 1 ELSE 0 END AS BIGINT) AS copies,
       CAST(CASE WHEN extra < size THEN extra ELSE 0 END AS BIGINT) AS part
FROM e
"""
