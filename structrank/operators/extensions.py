"""Beyond structure: content beside paths, and what a topology of the clusters' network adds to the bytes sent."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def terms(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(key, term, weight): tf-idf of a text column's words, weights of a document scaled to length 1."""
    tf = docs.select(key, F.explode(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), "[^\\p{L}\\p{N}]+")).alias("term")).where("term <> ''").groupBy(key, "term").agg(F.count("*").alias("tf"))
    n = docs.select(key).distinct().agg(F.count("*").alias("n"))
    df = tf.groupBy("term").agg(F.count("*").alias("df"))
    w = tf.join(df, "term").crossJoin(F.broadcast(n)).select(key, "term", (F.col("tf") * F.log((F.col("n") + 1) / F.col("df"))).alias("w"))
    norm = w.groupBy(key).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return w.join(norm, key).select(key, "term", (F.col("w") / F.col("norm")).alias("weight"))


def content_similarity(weights: DataFrame, key: str, words: list[str]) -> DataFrame:
    """(key, sim): cosine of each document with a bag of query words."""
    return weights.where(F.col("term").isin([w.lower() for w in words])).groupBy(key).agg((F.sum("weight") / F.sqrt(F.lit(float(max(1, len(set(words))))))).alias("sim"))


def combined(structure: DataFrame, content: DataFrame, key: str, share: float = 0.5) -> DataFrame:
    """(key, dist): structure(key, dist) and content(key, sim) weighed; a document without the words has content distance 1."""
    far = 1 - F.coalesce("sim", F.lit(0.0))
    return structure.join(content, key, "left").select(key, ((1 - share) * F.col("dist") + share * far).alias("dist"))


def hops(clusters: Column, topology: str) -> Column:
    """Mean links that a message between two clusters passes: all linked (1), a ring, a star, or a hypercube-like overlay (log2 / 2)."""
    n = clusters.cast("double")
    if topology == "full":
        return F.lit(1.0)
    if topology == "ring":
        return F.greatest(F.lit(1.0), n / 4)
    if topology == "star":
        return F.greatest(F.lit(1.0), 2 - 2 / n)
    if topology == "cube":
        return F.greatest(F.lit(1.0), F.log2(n) / 2)
    raise ValueError(topology)
