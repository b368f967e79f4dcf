"""Exact evaluation of path expressions on root paths, as regular expressions over distinct paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structrank.functions import paths as P
from structrank.functions.grammar import parse, split_twig
from structrank.operators.summary import Index
from structrank.session import small


def queries(spark, texts: list[str]) -> DataFrame:
    """(query_id, text, steps) of path expressions."""
    rows = [(i, t, [tuple(s) for s in parse(t)]) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, f"query_id long, text string, steps array<{P.STEP}>")


def matching_paths(doc_paths: DataFrame, forms: DataFrame, steps: str = "steps") -> DataFrame:
    """forms joined to the distinct root paths that they match; only then are documents looked at."""
    distinct = doc_paths.select("path").distinct()
    return forms.withColumn("re", P.pattern(F.col(steps))).join(distinct, F.rlike(F.col("path"), F.col("re"))).drop("re")


#: Forms that are tested on each root path where it is; more of them are tested on the distinct root paths first.
FEW_FORMS = 16


def _tested(doc_paths: DataFrame, forms: DataFrame) -> DataFrame:
    """doc_paths with the query_id of each form that a root path matches: one pass over the documents for a few forms, whose patterns are
    compiled once; more are joined through the distinct root paths, which reads the documents twice. The results are the same."""
    forms = forms.select("query_id", "steps")
    few = forms.withColumn("re", P.pattern(F.col("steps"))).select("query_id", "re").distinct().limit(FEW_FORMS + 1).collect()
    if not few:
        return doc_paths.join(forms.select("query_id"), F.lit(False))
    if len(few) <= FEW_FORMS:
        kind = forms.schema["query_id"].dataType
        ids = F.array(*[F.when(F.rlike(F.col("path"), F.lit(r["re"])), F.lit(r["query_id"]).cast(kind)) for r in few])
        return doc_paths.where(F.rlike(F.col("path"), F.lit("|".join(f"(?:{r['re']})" for r in few)))).withColumn("query_id", F.explode(F.array_distinct(F.array_compact(ids))))
    return doc_paths.join(small(matching_paths(doc_paths, forms).select("query_id", "path").distinct()), "path")


def evaluate(doc_paths: DataFrame, forms: DataFrame) -> DataFrame:
    """(query_id, doc_key, category, fragments): the documents that match, with the number of nodes that do."""
    return _tested(doc_paths, forms).groupBy("query_id", "doc_key", "category").agg(F.sum("freq").alias("fragments"))


def matches(doc_paths: DataFrame, forms: DataFrame) -> DataFrame:
    """(query_id, doc_key): whether a document matches at all."""
    return evaluate(doc_paths, forms).select("query_id", "doc_key")


def twig(doc_paths: DataFrame, text: str) -> DataFrame:
    """doc_key of the documents in which all linear pieces of a branching pattern match."""
    pieces = split_twig(text)
    hit = matches(doc_paths, queries(doc_paths.sparkSession, pieces))
    return hit.groupBy("doc_key").agg(F.count_distinct("query_id").alias("n")).where(F.col("n") == len(pieces)).select("doc_key")


def filtered(doc_paths: DataFrame, gate: DataFrame, forms: DataFrame) -> DataFrame:
    """evaluate, but only for (query_id, doc_key) pairs that a summary lets pass: gate(query_id, owner, est)."""
    may = gate.where("est > 0").select("query_id", F.col("owner").alias("doc_key"))
    return _tested(doc_paths, forms).join(may, ["query_id", "doc_key"], "left_semi").groupBy("query_id", "doc_key", "category").agg(F.sum("freq").alias("fragments"))


def twig_estimate(index: Index, text: str, spark) -> DataFrame:
    """(owner, est): the least estimate among the linear pieces of a branching pattern, each split at wildcards and inner ``//``."""
    from structrank.operators import relax as R

    q = queries(spark, split_twig(text)).select("query_id", "steps")
    est = R.estimated(q, R.lattice(q).where("units = 0"), index)
    return est.groupBy("owner").agg(F.min("est").alias("est"))
