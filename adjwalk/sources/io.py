"""Scans with fixed schemas, and the edge store.

The edge store is partitioned by gap and, as a table, bucketed and sorted by one end, so the joins
of a walk read co-partitioned data and a lookup of seeds reads few row groups.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


def shared(spark: SparkSession, purpose: str) -> str:
    """A new folder that driver and executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/adjwalk-{purpose}-{uuid.uuid4().hex}"


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Write df in a format and scan it again with the same schema."""
    spark, path = df.sparkSession, shared(df.sparkSession, kind)
    if kind == "text":
        df.write.text(path)
        return spark.read.text(path)
    options = {"header": "true", "quote": '"', "escape": '"', "nullValue": "\\N", "emptyValue": '""', "timestampNTZFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"} if kind == "csv" else {}
    df.write.format(kind).options(**options).save(path)
    return spark.read.format(kind).schema(df.schema).options(**options).load(path)


@contextmanager
def released(spark: SparkSession) -> Iterator[None]:
    """Queries run in here give back the disk of their exchanges at their end, not when the driver happens to collect its garbage."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def stored(df: DataFrame, purpose: str) -> DataFrame:
    """df written once as a table in the shared folder: what several branches of a plan read is made once."""
    path = shared(df.sparkSession, purpose)
    with released(df.sparkSession):
        df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_edges(edges: DataFrame, path: str) -> None:
    edges.write.partitionBy("gap").parquet(path)


def read_edges(spark: SparkSession, path: str, unit: T.DataType | None = None) -> DataFrame:
    kind = unit or T.StringType()
    schema = T.StructType([T.StructField("src", kind), T.StructField("dst", kind), T.StructField("w", T.LongType()), T.StructField("gap", T.IntegerType())])
    return spark.read.schema(schema).parquet(path).select("gap", "src", "dst", "w")


def save_buckets(edges: DataFrame, name: str, by: str = "src", buckets: int = 16) -> DataFrame:
    """Edges as a table bucketed and sorted by one end."""
    edges.write.mode("overwrite").format("parquet").bucketBy(buckets, by).sortBy(by).option("path", shared(edges.sparkSession, name)).saveAsTable(name)
    return edges.sparkSession.table(name)
