"""Reading the given tables and finding the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from adjwalk.sources.io import released

BATCH = 8 << 20


def bound_batches(spark: SparkSession) -> None:
    """Arrow batches of at most BATCH bytes: rows hold whole texts, and each is copied several times on its way.

    A runtime setting of the session, lowered where it is larger and left so, because queries are
    run after they are made.
    """
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(name, "64m")
    unit = {"b": 1, "k": 1 << 10, "m": 1 << 20, "g": 1 << 30}
    size = int(now[:-1]) * unit[now[-1].lower()] if not now.lstrip("-").isdigit() else int(now)
    if size <= 0 or size > BATCH:
        spark.conf.set(name, f"{BATCH}b")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    bound_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


NO_ID = 1 << 62


def known_id() -> Column:
    """doc_id, or where it is null a stand-in above all given ids, from a hash of the text."""
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID) + F.xxhash64("text").bitwiseAND((1 << 61) - 1))


def known_ids(docs: DataFrame) -> DataFrame:
    """(doc_id, text) with a stand-in for each null id."""
    return docs.select(known_id().alias("doc_id"), "text")


MAP = 24


def sieve(rows: DataFrame, keys: DataFrame, *on: str) -> DataFrame:
    """rows with `__maybe`, which is false only where no row of keys has the same values of `on`.

    A map of the keys' hashes is broadcast: at most 2**(MAP - 6) words, however many the keys are;
    a fuller map lets more through. What it turns away needs no exchange.
    """
    bit = F.xxhash64(*on).bitwiseAND((1 << MAP) - 1)
    at, place = F.shiftright(bit, 6), bit.bitwiseAND(63).cast("int")
    words = keys.groupBy(at.alias("__at")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), place)).alias("__word"))
    met = rows.join(F.broadcast(words), at == F.col("__at"), "left")
    hit = F.call_function("shiftright", F.col("__word"), place).bitwiseAND(1) == 1
    return met.withColumn("__maybe", F.coalesce(hit, F.lit(False))).drop("__at", "__word")


KEY = ["__id", "__text"]


def keyed(docs: DataFrame) -> DataFrame:
    """docs with a key that rows of one id (or stand-in) and one text alone share."""
    return docs.withColumn("__id", known_id()).withColumn("__text", F.xxhash64("text"))


def given_id(column: str) -> Column:
    return F.when(F.col(column) < NO_ID, F.col(column))


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; a temporary one is set only where none is (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = current.get() if current.isDefined() else tempfile.mkdtemp(prefix="adjwalk-")
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(found)
    return found


def shared_folder(spark: SparkSession, purpose: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{purpose}-{uuid.uuid4().hex}"


def cut(df: DataFrame, purpose: str = "cut") -> DataFrame:
    """Write df as a table in the shared folder and read it again: a lost executor never needs its lineage."""
    bound_batches(df.sparkSession)
    path = shared_folder(df.sparkSession, purpose)
    with released(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def width(spark: SparkSession) -> int:
    """Partitions for an explicit deal by key: the session's own shuffle width."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
