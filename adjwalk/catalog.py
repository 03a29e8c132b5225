"""All registered queries of the library's own operators, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from adjwalk import registry
from adjwalk.workloads import graphs, measures, relational, scores, streams, walks  # noqa: F401  they register


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return registry.QUERIES["swap_top10"](spark, sf_dir)


def queries() -> dict:
    return dict(registry.QUERIES)


def oracle_sql() -> dict:
    return dict(registry.ORACLES)
