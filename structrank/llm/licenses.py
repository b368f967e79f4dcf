"""License scan with DataFrame functions only: ordered signature rules behind a keyword prefilter.

A text is first tested for a few gate words, then for the rules' keywords, word by word, as what stands between words may be
any white space or comment marks; only (text, rule) pairs whose keyword occurs are matched, through a broadcast join with the rule table (its size is fixed by the code). A detection is dropped when it
lies inside one of higher priority, or of the same priority that starts no later and ends no earlier (ties: the earlier rule).
"""

from __future__ import annotations

import re
from collections.abc import Iterable
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.llm.common import key_columns
from structrank.llm.decontaminate import words_of
from structrank.llm.license_rules import GATES, rules
from structrank.llm.spans import places

# The base phrases and their labels.
PHRASES = (("mit", ("mit", "license")), ("apache", ("apache", "license")), ("gpl", ("general", "public", "license")))
#: Separators of words before A-Z are lowered.
RAW_GAP = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
LEVELS = (2, 3, 4)


def _words(keywords: Iterable[str]) -> list[tuple[str, list[str]]]:
    return [(k, re.split("[ ,]+", k)) for k in sorted(set(keywords))]


def gated(low: Column) -> Column:
    """Whether a lowered text holds all words of some gate."""
    # a lambda binds the lowered text, which a plain condition would make anew for each gate
    return F.exists(F.array(low), lambda x: reduce(lambda a, b: a | b, [reduce(lambda a, b: a & b, [x.contains(w) for w in ws]) for _, ws in _words(GATES)]))


def held(low: Column, keywords: Iterable[str]) -> Column:
    """The keywords of which a lowered text holds all words."""
    table = F.array(*[F.struct(F.lit(k).alias("k"), F.array(*map(F.lit, ws)).alias("w")) for k, ws in _words(keywords)])
    return F.transform(F.filter(table, lambda x: F.forall(x["w"], lambda w: low.contains(w))), lambda x: x["k"])


def detect(docs: DataFrame) -> DataFrame:
    """(k1, k2, rule, label, priority, confidence, s, e): the detections that stay, of each distinct row."""
    spark = docs.sparkSession
    k1, k2 = key_columns(F.col("doc_id"), F.col("text"))
    low = F.lower("text")
    passed = docs.where(gated(low)).select(k1.alias("k1"), k2.alias("k2"), F.col("text"), low.alias("low"))
    table = rules()
    ruleset = F.broadcast(spark.createDataFrame(table, "rule int, label string, keyword string, pattern string, priority int, confidence double"))
    pairs = passed.select("k1", "k2", "text", F.explode(held(F.col("low"), [r.keyword for r in table])).alias("keyword")).join(ruleset, "keyword")
    found = pairs.select("k1", "k2", "rule", "label", "priority", "confidence", F.explode(places(F.col("text"), F.col("pattern"))).alias("p"))
    found = found.select("k1", "k2", "rule", "label", "priority", "confidence", "p.s", "p.e").dropDuplicates(["k1", "k2", "rule", "s"])
    before = Window.partitionBy("k1", "k2").orderBy("s", F.desc("e"), F.desc("priority"), "rule").rowsBetween(Window.unboundedPreceding, -1)
    over = F.coalesce(*[F.when(F.col("priority") == p, F.max(F.when(F.col("priority") >= p, F.col("e"))).over(before)) for p in LEVELS])
    return found.withColumn("over", over).where("over is null or over < e").drop("over")


def _phrase_places(w: Column, phrase: tuple[str, ...]) -> Column:
    n = F.size(w) - len(phrase)
    at = F.when(n >= 0, F.sequence(F.lit(0), n)).otherwise(F.expr("cast(array() as array<int>)"))

    def here(i: Column) -> Column:
        test = w[i] == phrase[0]
        for k, word in enumerate(phrase[1:], 1):
            test = test & (w[i + k] == word)
        return test

    return F.filter(at, here)


def report(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score for each row.

    Null and empty texts have no words and no labels, score 0; repeated rows get equal results; the score is the best
    confidence among what stays (a base phrase counts 0.9).
    """
    k1, k2 = key_columns(F.col("doc_id"), F.col("text"))
    t = F.coalesce(F.col("text"), F.lit(""))
    w = F.when(F.lower(t).contains("license"), words_of(t)).otherwise(F.expr("cast(array() as array<string>)"))
    rows = docs.select("doc_id", k1.alias("k1"), k2.alias("k2"), F.size(F.filter(F.split(t, RAW_GAP), lambda x: x != "")).cast("long").alias("n_words"), w.alias("w"))
    rows = rows.select("doc_id", "k1", "k2", "n_words", *[_phrase_places(F.col("w"), p).alias(label) for label, p in PHRASES])
    every = F.concat(*[F.col(label) for label, _ in PHRASES])
    base = F.filter(F.array(*[F.when(F.size(label) > 0, F.lit(label)) for label, _ in PHRASES]), lambda x: x.isNotNull())
    rows = rows.select(
        "doc_id", "k1", "k2", "n_words", F.size(every).cast("long").alias("n_base"), F.array_min(every).cast("long").alias("first_word"), F.array_max(every).cast("long").alias("last_word"), F.sort_array(base).alias("base"),
    )
    own = detect(docs).groupBy("k1", "k2").agg(F.collect_set("label").alias("own"), F.max("confidence").alias("best"))
    none = F.expr("cast(array() as array<string>)")
    return rows.join(own, ["k1", "k2"], "left").select(
        "doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base", ",").alias("base_labels"),
        F.array_join(F.sort_array(F.array_union("base", F.coalesce("own", none))), ",").alias("labels"),
        F.greatest(F.coalesce("best", F.lit(0.0)), F.when(F.col("n_base") > 0, 0.9).otherwise(0.0)).alias("score"),
    )
