"""Cutting lineage: frames computed once and kept in the folder that executors share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def checkpoint_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder. One of our own only in local mode, where there are no other machines; a cluster must name one."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        at = spark.conf.get("spark.checkpoint.dir", None)
        if not at and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        sc.setCheckpointDir(at or "/tmp/checkpoints")
    return sc.getCheckpointDir()


def saved(df: DataFrame, files: int | None = None) -> DataFrame:
    """``df`` computed once; ``files`` joins its partitions, for frames known to be small."""
    checkpoint_dir(df.sparkSession)
    return (df if files is None else df.coalesce(files)).checkpoint()


def small(df: DataFrame, rows: int = 200_000) -> DataFrame:
    """``df`` computed once, and broadcast only if it has at most so many rows; else the planner's join stands."""
    df = saved(df)
    return F.broadcast(df) if df.count() <= rows else df
