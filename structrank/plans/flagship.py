"""One query from text to ranked results: the entry point's example."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structrank.config import IndexConfig
from structrank.operators import match as M
from structrank.operators import relax as R
from structrank.operators import summary as S
from structrank.session import small
from structrank.sources import trees


def flagship(spark: SparkSession, sf_dir: str, text: str = "//body/nav/foo/li", k: int = 20) -> DataFrame:
    """(rank, doc_key, form, units, dist): the k pages nearest to a path expression. The summary orders the edited forms and drops those
    without results; the forms kept are matched exactly, each page counts with the cheapest."""
    from pyspark.sql import Window

    from structrank.functions.paths import text as written

    p = trees.paths(spark, sf_dir, "page")
    index = S.build(S.path_counts(p, F.lit("pages"), 3), IndexConfig())
    q = M.queries(spark, [text])
    est = R.estimated(q, R.lattice(q), index).where("est > 0")
    hit = M.matching_paths(p, est.select("query_id", "form", "units", "n"), "form")
    best = p.join(small(hit), "path").groupBy("doc_key").agg(F.min(F.struct("units", written(F.col("form")).alias("form"), "n")).alias("b"))
    top = best.orderBy("b.units", "b.form", "doc_key").limit(k)
    w = Window.orderBy("b.units", "b.form", "doc_key")  # k rows
    return top.select(F.row_number().over(w).alias("rank"), "doc_key", F.col("b.form").alias("form"), F.col("b.units").alias("units"), (F.col("b.units") / F.col("b.n")).alias("dist"))
