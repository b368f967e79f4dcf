"""A training corpus from ``documents``: stages of the operators in structrank.llm, each on all that the one before it kept."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from structrank.llm import decontaminate, langid, packing, secrets, trie_join
from structrank.llm.common import checkpoint_dir


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that the language model rejects: null, empty and letterless texts, guesses, and texts whose n-grams are strange to
    their language. Repeated rows share their fate; null ids do not matter; the columns are those of ``docs``; an empty table stays empty."""
    return langid.keep(docs, langid.fit(docs))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by a Jaccard similarity of 0.8 or more of their shingles of five words: one of the smallest id.

    Exactly repeated rows are one; rows without words or without an id stay; texts of any length are taken whole."""
    return trie_join.one_of_each(docs, words=5, percent=80)


def benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a window of ten words of a benchmark item (or a whole shorter item). Null and empty texts stay, as does all
    where the benchmark is empty; repeated rows share their fate."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), mode="documents")


def secrets_out(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces secrets, and what is linked to them, in the texts, and sets n_chars anew there; no row is dropped. Null and empty texts have
    none; repeated rows get equal texts."""
    return secrets.redact(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each piece of each document stands in which training sequence. Null and empty texts hold their end token; repeated rows and
    null ids are packed each for itself; an empty table gives no rows."""
    return packing.pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("benchmark_leaks", benchmark_leaks),
    ("secrets", secrets_out),
    ("packing", packed),
]

#: Language identification and the places of equal pieces are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def _remove(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what each returns is written and read again, in the folder that executors share. A stage's table is
    removed once the next one is written."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    at, before = f"{checkpoint_dir(spark)}/corpus_pipeline/{uuid.uuid4().hex}", None
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{at}/{name}")
        docs = spark.read.parquet(f"{at}/{name}")
        if before:
            _remove(spark, before)
        before = f"{at}/{name}"
    return STAGES[-1][1](spark, docs, sf_dir)
