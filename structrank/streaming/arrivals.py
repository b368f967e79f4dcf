"""Arriving documents as streams: counts, duplicates, joins with tables, and a summary kept up batch by batch.

Sources are the Parquet tables read as streams with ``availableNow``; each run has a folder of its own beside the checkpoints,
which all executors share.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structrank.config import IndexConfig
from structrank.functions import paths as P
from structrank.session import checkpoint_dir


def _stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def _run(spark: SparkSession, df: DataFrame, mode: str = "append") -> str:
    """Runs a stream to its end into a Parquet folder and returns it."""
    at = f"{checkpoint_dir(spark)}/streams/{uuid.uuid4().hex}"
    q = df.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return f"{at}/out"


def _batches(spark: SparkSession, df: DataFrame, handle, mode: str = "update") -> None:
    at = f"{checkpoint_dir(spark)}/streams/{uuid.uuid4().hex}/state"
    df.writeStream.foreachBatch(handle).option("checkpointLocation", at).outputMode(mode).trigger(availableNow=True).start().awaitTermination()


def daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each type a day; the last state of each window, written by each batch and read back by its newest batch."""
    e = _stream(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", "1 hour")
    counts = e.groupBy("event_type", F.window("at", "1 day").alias("w")).agg(F.count("*").alias("n"))
    at = f"{checkpoint_dir(spark)}/streams/{uuid.uuid4().hex}/out"
    _batches(spark, counts, lambda df, i: df.withColumn("batch", F.lit(i)).write.mode("append").parquet(at))
    last = spark.read.parquet(at).groupBy("event_type", "w.start").agg(F.max_by("n", "batch").alias("n"))
    return last.select("event_type", F.col("start").cast("timestamp_ntz").alias("day"), "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event once though every one arrives twice."""
    e = _stream(spark, sf_dir, "events").withColumn("at", F.col("ts").cast("timestamp"))
    twice = e.select("event_id", "at", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy")).withWatermark("at", "10 minutes")
    return spark.read.parquet(_run(spark, twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id")))


def with_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events joined to the table of customers as they arrive."""
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return spark.read.parquet(_run(spark, _stream(spark, sf_dir, "events").join(c, "user_id").select("event_id", "segment")))


def summary(spark: SparkSession, sf_dir: str, cfg: IndexConfig = IndexConfig()) -> DataFrame:
    """(bit, cnt): the counting filter of the event types' paths, as deltas that batches append and a reader sums."""
    paths = _stream(spark, sf_dir, "events").select(F.concat(F.lit("event/"), F.regexp_replace(F.lower("event_type"), "[^a-z0-9]", "_")).alias("path"))
    at = f"{checkpoint_dir(spark)}/streams/{uuid.uuid4().hex}/deltas"

    def add(df: DataFrame, i: int) -> None:
        bits = df.select(F.explode(P.bits(F.col("path"), cfg.bits, cfg.hashes)).alias("bit"))
        bits.groupBy("bit").agg(F.count("*").alias("cnt")).withColumn("batch", F.lit(i)).write.mode("append").parquet(at)

    _batches(spark, paths, add, "append")
    return spark.read.parquet(at).groupBy("bit").agg(F.sum("cnt").alias("cnt"))
