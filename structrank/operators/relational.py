"""Joins that Spark lacks as operators: ranges by bins, as-of, intervals, containment of tree nodes, and salted equi-joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.functions.paths import hash31


def range_join(left: DataFrame, right: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """Rows of ``left`` whose ``value`` lies in [low, high) of ``right``: both sides are dealt into bins of ``width`` and joined on them."""
    a = left.withColumn("__bin", F.floor(F.col(value) / width))
    b = right.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, "__bin").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("__bin")


def interval_join(left: DataFrame, right: DataFrame, key: str, a: tuple[str, str], b: tuple[str, str], width: float) -> DataFrame:
    """Rows of one key whose half-open intervals overlap; each pair is found in the first bin that both touch."""
    bins = lambda lo, hi: F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))
    x = left.withColumn("__bin", F.explode(bins(*a)))
    y = right.withColumn("__bin", F.explode(bins(*b)))
    hit = (F.col(a[0]) < F.col(b[1])) & (F.col(b[0]) < F.col(a[1])) & (F.col("__bin") == F.floor(F.greatest(a[0], b[0]) / width))
    return x.join(y, [key, "__bin"]).where(hit).drop("__bin")


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, values: list[str]) -> DataFrame:
    """Each row of ``left`` with the last row of ``right`` of its key at or before its time: one sort of the union, no range join."""
    v = F.struct(*values).alias("__v")
    both = left.withColumns({"__v": F.lit(None).cast(right.select(v).schema["__v"].dataType), "__side": F.lit(1)}).unionByName(
        right.select(key, at, v, F.lit(0).alias("__side")), allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("__l", F.last("__v", ignorenulls=True).over(w)).where("__side = 1")
    return out.select(*left.columns, *[F.col(f"__l.{c}").alias(f"{c}_as_of") for c in values])


def descendants(nodes: DataFrame, doc: str = "doc_key", path: str = "path") -> DataFrame:
    """(doc, ancestor, descendant) by root paths: every proper prefix of a node's path is an ancestor's, so it is an equi-join."""
    labels = F.split(path, "/")
    up = F.transform(F.sequence(F.lit(1), F.size(labels) - 1), lambda i: F.array_join(F.slice(labels, F.lit(1), i), "/"))
    each = nodes.where(F.size(labels) > 1).select(doc, F.col(path).alias("descendant"), F.explode(up).alias("ancestor"))
    return each.join(nodes.select(doc, F.col(path).alias("ancestor")).distinct(), [doc, "ancestor"], "left_semi").select(doc, "ancestor", "descendant").distinct()


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 8) -> DataFrame:
    """An inner equi-join where a hot key of ``left`` is dealt over ``salts`` tasks; ``right`` is repeated so often."""
    a = left.withColumn("__salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return a.join(b, [key, "__salt"]).drop("__salt")


def top_per_group(df: DataFrame, group: list[str], order: list, k: int) -> DataFrame:
    return df.withColumn("__r", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col("__r") <= k).drop("__r")


def stratified(df: DataFrame, key: Column, stratum: Column, shares: dict[str, float], rest: float = 0.0) -> DataFrame:
    """A share of each stratum's rows, picked by a hash of the key, so that every run and engine picks the same."""
    share = F.lit(rest)
    for name, value in shares.items():
        share = F.when(stratum == name, F.lit(value)).otherwise(share)
    return df.where(hash31(key) < share * 2**31)
