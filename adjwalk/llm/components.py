"""Connected components of an edge DataFrame by alternating large and small stars.

Every round is joins and map-side combined minima; the edge set is cut in the shared folder
after each round, and nothing but two numbers per round reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from adjwalk.llm.tables import cut


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def neighbourhoods(edges: DataFrame) -> DataFrame:
    """edges(u, v) -> (node, component): the least of a node and its neighbours. Nodes with one value are connected; the converse may fail."""
    both = edges.select("u", "v").union(edges.select("v", "u")).where("u <> v")
    return both.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("m")).select("node", F.least("node", "m").alias("component"))


def extend(found: DataFrame, more: DataFrame) -> DataFrame:
    """Components found(node, component) of a graph after the edges more(u, v): only components are linked anew."""
    a, b = found.select(F.col("node").alias("u"), F.col("component").alias("cu")), found.select(F.col("node").alias("v"), F.col("component").alias("cv"))
    ends = more.join(a, "u", "left").join(b, "v", "left").select("u", "v", F.coalesce("cu", "u").alias("cu"), F.coalesce("cv", "v").alias("cv"))
    merged = components(ends.select(F.col("cu").alias("u"), F.col("cv").alias("v")))
    nodes = found.union(ends.select("u", "cu")).union(ends.select("v", "cv")).distinct()
    return nodes.join(merged.select(F.col("component").alias("__c"), F.col("node").alias("component")), "component", "left").select("node", F.coalesce("__c", "component").alias("component"))


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """edges(u, v) -> (node, component): every node of an edge with the least node that it reaches.

    Self loops, repeated and null-ended edges are ignored (a node with only those has no row);
    an empty edge set gives no rows.
    """
    e = cut(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    state = _state(e)
    if not state[0]:
        return e.select(F.col("u").alias("node"), F.col("v").alias("component"))
    for _ in range(rounds):
        both = e.union(e.select(F.col("v"), F.col("u")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v")))
        e = cut(small.distinct())
        now = _state(e)
        if now == state:
            break
        state = now
    else:
        raise RuntimeError("components did not settle")
    roots = e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)
