"""Run a streaming plan over a table to its end and read what it wrote."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from adjwalk.sources.io import shared


def source(spark: SparkSession, sf_dir: str, name: str, schema: T.StructType | None = None) -> DataFrame:
    """The table as a stream, its files in turn."""
    path = f"{sf_dir}/{name}.parquet"
    schema = schema or spark.read.parquet(path).schema
    # A single file is watched through its folder.
    return spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("maxFilesPerTrigger", 4).option("recursiveFileLookup", "true").parquet(path)


def in_time(spark: SparkSession, sf_dir: str, name: str, schema: T.StructType, plan, by: str = "ts", slices: int = 4, flush: DataFrame | None = None) -> DataFrame:
    """Everything that an append plan(stream) writes when the table is fed in time order, as a table.

    Files of a stored table are in no order, and one that comes after the watermark has passed its rows
    would lose them. So the table is dealt into slices of `by`, and each slice is one micro-batch of
    one stream that keeps its state and watermark. flush: rows of the table's schema, later than all of it, as
    a last batch that takes the watermark past the end.
    """
    rows = spark.read.schema(schema).parquet(f"{sf_dir}/{name}.parquet")
    folder, out, progress = (shared(spark, x) for x in ("slices", "stream", "progress"))
    at = F.unix_micros(F.col(by).cast("timestamp"))
    cuts = sorted(set(rows.select(at.cast("double").alias("at")).approxQuantile("at", [k / slices for k in range(1, slices)], 0.01)))
    # Rows without a time come first, as they sort.
    sliced = rows.withColumn("__slice", sum((F.coalesce(at >= c, F.lit(False)).cast("int") for c in cuts), F.lit(0)))
    sliced.write.partitionBy("__slice").parquet(f"{folder}/all")
    stored = spark.read.schema(T.StructType([*schema.fields, T.StructField("__slice", T.IntegerType())])).parquet(f"{folder}/all")
    batches = [stored.where(F.col("__slice") == k).drop("__slice") for k in range(len(cuts) + 1)]
    # The folder is there before the stream starts.
    rows.limit(0).write.parquet(f"{folder}/fed")
    for batch in [*batches, *([] if flush is None else [flush])]:
        batch.write.mode("append").parquet(f"{folder}/fed")
        stream = plan(spark.readStream.schema(schema).parquet(f"{folder}/fed"))
        run = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", progress).outputMode("append").trigger(availableNow=True).start()
        run.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything that an append stream writes, as a table."""
    spark, path = stream.sparkSession, shared(stream.sparkSession, "stream")
    run = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", shared(spark, "progress")).outputMode(mode).trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def add_up(stream: DataFrame, count, name: str = "edges") -> DataFrame:
    """Sums over all batches of count(batch), whose last column is a number: each batch writes what it adds, once.

    No batch rewrites what others counted; a repeated batch overwrites its own folder. Reading sums the
    additions, which is the merge of graphs.
    """
    spark, path, made = stream.sparkSession, shared(stream.sparkSession, name), []

    def put(batch: DataFrame, number: int) -> None:
        added = count(batch)
        added.write.mode("overwrite").parquet(f"{path}/batch={number}")
        made[:] = [added.schema]

    run = stream.writeStream.foreachBatch(put).option("checkpointLocation", shared(spark, "progress")).trigger(availableNow=True).start()
    run.awaitTermination()
    schema = made[0] if made else count(spark.createDataFrame([], stream.schema)).schema
    found = spark.read.schema(schema).parquet(path) if made else spark.createDataFrame([], schema)
    *keys, value = schema.names
    return found.groupBy(*keys).agg(F.sum(value).cast(schema[value].dataType).alias(value))


def keep_counts(counts: DataFrame, name: str = "edges") -> DataFrame:
    """The last state of a running aggregate: each batch's whole result replaces the one before."""
    spark, path = counts.sparkSession, shared(counts.sparkSession, name)
    written: list[str] = []

    def put(batch: DataFrame, number: int) -> None:
        target = f"{path}/{number}"
        batch.write.mode("overwrite").parquet(target)
        written.append(target)

    run = counts.writeStream.foreachBatch(put).option("checkpointLocation", shared(spark, "progress")).outputMode("complete").trigger(availableNow=True).start()
    run.awaitTermination()
    if not written:
        return spark.createDataFrame([], counts.schema)
    return spark.read.schema(counts.schema).parquet(written[-1])
