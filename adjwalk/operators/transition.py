"""Flows: both transition probabilities of every edge, on one row."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

COLUMNS = ("gap", "src", "dst", "w", "out_w", "in_w", "p_fwd", "p_bwd")


def flow(edges: DataFrame, norm: str = "weight", gamma: float = 1.0) -> DataFrame:
    """edges -> (gap, src, dst, w, out_w, in_w, p_fwd, p_bwd).

    p_fwd is the chance to go from src to dst along the edge, p_bwd from dst to src against it.
    norm: weight, uniform (each neighbour alike) or power (weights to the power gamma). A unit
    without edges on one side has no row there: the walk ends.
    The sums are partial aggregates; the joins that bring them back are ordinary equi-joins that
    AQE splits on hubs.
    """
    if norm == "uniform":
        edges = edges.withColumn("w", F.lit(1.0))
    elif norm == "power":
        edges = edges.withColumn("w", F.pow("w", F.lit(gamma)))
    elif norm != "weight":
        raise ValueError(f"unknown norm {norm!r}")
    out = edges.groupBy("gap", "src").agg(F.sum("w").alias("out_w"))
    into = edges.groupBy("gap", "dst").agg(F.sum("w").alias("in_w"))
    both = edges.join(out, ["gap", "src"]).join(into, ["gap", "dst"])
    return both.select("gap", "src", "dst", "w", "out_w", "in_w", (F.col("w") / F.col("out_w")).alias("p_fwd"), (F.col("w") / F.col("in_w")).alias("p_bwd"))


def entropy(flows: DataFrame) -> DataFrame:
    """Entropy of each unit's forward step, in nats."""
    return flows.groupBy("gap", "src").agg((-F.sum(F.col("p_fwd") * F.ln("p_fwd"))).alias("entropy"))
