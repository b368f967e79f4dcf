"""Connected components of undirected links, by alternating star contractions; no edge or label leaves the executors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structrank.llm.common import saved


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): each node that has a link to another, with the smallest node reachable.

    Every round joins larger neighbours to a node's smallest one (first all of them, then the smaller ones), until each
    component is one star around its smallest node. A hub's minimum is pre-aggregated; its edges are joined to it in a
    join that adaptive execution can split. Rounds grow with the logarithm of the size, and each is checkpointed.
    """
    edges = links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u != v").distinct()
    edges = saved(edges)
    while True:
        # stars around smallest nodes: every larger node has one edge, and none is the smaller end of another
        ends = edges.select(F.col("u").alias("x"), F.lit(1).alias("larger")).union(edges.select("v", F.lit(0)))
        per = ends.groupBy("x").agg(F.sum("larger").alias("n"), F.min("larger").alias("least"))
        if not per.where("n > 1 or (n = 1 and least = 0)").limit(1).count():
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(edges.select("v", "v").distinct())
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        own = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(own, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = saved(small.union(own.select("u", F.col("m").alias("v"))).distinct())
