"""Benchmark decontamination with DataFrame functions only: a broadcast hash set of the benchmark's word windows.

1. Benchmark texts become windows of ``window`` words (an item with fewer words is one window).
2. Short grams of those windows form a literal hash set that is shipped with the plan (``OptimizeIn`` turns it into an
   ``InSet``). A stride is chosen so that every window of a document must hold one probed gram; documents without a hit are done.
3. Only then all windows of the document are hashed and probed, hits are exploded, and each hit is verified word by word
   against the benchmark's windows. Nothing but hits leaves the row, so the shuffle follows the leaks and not the corpus.

The hash set is checked against ``max_grams``; a larger benchmark goes through a shuffled join of window hashes instead.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from structrank.llm.common import fresh, key_columns, saved

#: Word separators once A-Z are lowered: every ASCII character but digits and letters.
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
UPPER, LOWERED = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def words_of(text: Column) -> Column:
    """The lowered words of a text. ``lower`` is used where the text is ASCII (then it equals A-Z only), else ``translate``."""
    ascii_only = F.length(text) == F.octet_length(text)
    low = F.when(ascii_only, F.lower(text)).otherwise(F.translate(text, UPPER, LOWERED))
    return F.filter(F.split(F.coalesce(low, F.lit("")), NOT_WORD), lambda w: w != "")


def _gram(words: Column, at: Column, n: Column | int) -> Column:
    return F.xxhash64(F.slice(words, at, n))


def benchmark_windows(benchmark: DataFrame, window: int = 10) -> DataFrame:
    """(item, len, h, words): each window of each item, once; items without words have none."""
    items = benchmark.select(F.col("item_id").cast("string").alias("item"), words_of(F.col("text")).alias("w")).where(F.size("w") > 0)
    m = F.least(F.size("w"), F.lit(window))
    return (
        items.select("item", m.alias("len"), "w", F.explode(F.sequence(F.lit(1), F.size("w") - m + 1)).alias("i"))
        .select("item", "len", F.slice("w", F.col("i"), F.col("len")).alias("words"))
        .distinct()
        .select("item", "len", F.xxhash64("words").alias("h"), "words")
    )


def hits(docs: DataFrame, benchmark: DataFrame, window: int = 10, max_grams: int = 200_000) -> DataFrame:
    """One row per document row: (doc_id, k1, k2, n_words, found), found: array of (at, len, h, words) that probed positive."""
    wins = benchmark_windows(benchmark, window)
    shape = wins.groupBy("len").count().collect()  # at most ``window`` rows
    lens = sorted(r["len"] for r in shape)
    k1, k2 = key_columns(F.col("doc_id"), F.col("text"))
    rows = docs.select(F.col("doc_id"), k1.alias("k1"), k2.alias("k2"), words_of(F.col("text")).alias("w"))
    none = F.expr("cast(array() as array<struct<at:int,len:int,h:bigint,words:array<string>>>)")
    if not lens:
        return rows.select("doc_id", "k1", "k2", F.size("w").cast("long").alias("n_words"), none.alias("found"))
    q = -(-lens[0] // 2)
    stride = lens[0] - q + 1
    n = F.size("w")

    def probes(known=None) -> Column:
        """Windows of every length at every position that the set (if there is one) knows."""
        def of(m: int) -> Column:
            at = F.when(n >= m, F.sequence(F.lit(1), n - m + 1)).otherwise(F.expr("cast(array() as array<int>)"))
            at = at if known is None else F.filter(at, lambda i: _gram(F.col("w"), i, m).isin(known[m]))
            return F.transform(at, lambda i: F.struct(i.alias("at"), F.lit(m).alias("len"), _gram(F.col("w"), i, m).alias("h"), F.slice("w", i, m).alias("words")))

        return F.concat(*map(of, lens)) if len(lens) > 1 else of(lens[0])

    total = sum(r["count"] for r in shape)
    if total * window <= max_grams:
        known = {m: [] for m in lens}
        for r in wins.select("len", "h").distinct().collect():  # bounded: total was checked
            known[r["len"]].append(r["h"])
        grams = [r[0] for r in wins.select(F.explode(F.transform(F.sequence(F.lit(1), F.col("len") - q + 1), lambda i: _gram(F.col("words"), i, q)))).distinct().collect()]
        suspect = (n >= q) & F.exists(F.sequence(F.lit(1), F.greatest(n - q + 1, F.lit(1)), F.lit(stride)), lambda i: _gram(F.col("w"), i, q).isin(grams))
        return rows.select("doc_id", "k1", "k2", n.cast("long").alias("n_words"), F.when(suspect, probes(known)).otherwise(none).alias("found"))
    # without a set at hand: places and hashes leave the rows, and the words of what is found are taken from them again
    place = lambda x: F.struct(x["at"].alias("at"), x["len"].alias("len"), x["h"].alias("h"))
    seen = rows.select("k1", "k2", F.explode(F.transform(probes(), place)).alias("f"))
    some = seen.join(wins.select(F.col("h").alias("bh")).distinct(), F.col("f.h") == F.col("bh"), "left_semi").groupBy("k1", "k2").agg(F.collect_set("f").alias("f"))
    worded = F.transform("f", lambda x: F.struct(x["at"].alias("at"), x["len"].alias("len"), x["h"].alias("h"), F.slice("w", x["at"], x["len"]).alias("words")))
    return rows.join(some, ["k1", "k2"], "left").select("doc_id", "k1", "k2", n.cast("long").alias("n_words"), F.coalesce(worded, none).alias("found"))


def scan(docs: DataFrame, benchmark: DataFrame, window: int = 10, max_grams: int = 200_000) -> DataFrame:
    """(doc_id, k1, k2, n_words, n_hit, n_items, items_sha256, spans) for each row of ``docs``.

    spans: merged runs (first word, end) of hit words. Null and empty texts have no words and no hits; repeated rows get
    the same result each; ids and items may be null (a null item_id is left out of the digest). Very long texts are
    handled like others: the row's words are its only state.
    """
    found = saved(hits(docs, benchmark, window, max_grams))
    verified = (
        found.where(F.size("found") > 0)
        .select("k1", "k2", F.explode("found").alias("f"))
        .dropDuplicates(["k1", "k2", "f"])
        .select("k1", "k2", F.col("f.at").alias("at"), F.col("f.len").alias("len"), F.col("f.h").alias("h"), F.col("f.words").alias("words"))
    )
    wins = benchmark_windows(benchmark, window)
    distinct = wins.select("h", "words").distinct()
    true = saved(verified.join(distinct, ["h", "words"], "left_semi"))
    merged = F.aggregate(
        F.array_sort(F.collect_list(F.struct((F.col("at") - 1).alias("a"), (F.col("at") - 1 + F.col("len")).alias("b")))),
        F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).alias("end")),
        lambda acc, x: F.struct((acc["n"] + F.greatest(F.lit(0), x["b"] - F.greatest(acc["end"], x["a"]))).cast("long").alias("n"), F.greatest(acc["end"], x["b"]).alias("end")),
    )
    runs = F.array_sort(F.collect_list(F.struct((F.col("at") - 1).alias("a"), (F.col("at") - 1 + F.col("len")).alias("b"))))
    cover = true.groupBy("k1", "k2").agg(merged["n"].alias("n_hit"), runs.alias("spans"))
    items = (
        true.select("k1", "k2", "h", "words").distinct().join(wins, ["h", "words"]).select("k1", "k2", "item").where("item is not null").distinct()
        .groupBy("k1", "k2").agg(F.count("*").alias("n_items"), F.array_join(F.sort_array(F.collect_list("item")), ",").alias("items"))
    )
    return (
        found.select("doc_id", "k1", "k2", "n_words")
        .join(cover, ["k1", "k2"], "left")
        .join(items, ["k1", "k2"], "left")
        .select(
            "doc_id", "k1", "k2", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
            F.sha2(F.coalesce("items", F.lit("")), 256).alias("items_sha256"), "spans",
        )
    )


def report(docs: DataFrame, benchmark: DataFrame, window: int = 10) -> DataFrame:
    return scan(docs, benchmark, window).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", (F.col("n_hit") > 0).alias("contaminated"))


def clean(docs: DataFrame, benchmark: DataFrame, window: int = 10, mode: str = "documents") -> DataFrame:
    """``docs`` without leaks. mode 'documents' drops each document with a hit; 'spans' cuts the hit words (with the
    separators that follow each) out of the text and keeps the rest; columns are those of ``docs``. Null and empty texts stay;
    repeated rows share their fate; null ids do not matter; an empty table or benchmark changes nothing.
    """
    if mode not in ("documents", "spans"):
        raise ValueError(mode)
    a, b, s = fresh(docs, "__k1"), fresh(docs, "__k2"), fresh(docs, "__spans")
    k1, k2 = key_columns(F.col("doc_id"), F.col("text"))
    bad = scan(docs, benchmark, window).where("n_hit > 0").select(F.col("k1").alias(a), F.col("k2").alias(b), F.col("spans").alias(s)).dropDuplicates([a, b])
    keyed = docs.withColumns({a: k1, b: k2})
    if mode == "documents":
        return keyed.join(bad, [a, b], "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
    # word i of the text is the i-th match of the word pattern; each piece is a word with the separators after it
    parts = F.regexp_extract_all(F.col("text"), F.lit(r"^[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+|[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*"), F.lit(0))
    lead = F.when(F.col("text").rlike(r"^[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"), F.lit(0)).otherwise(F.lit(1))
    kept = F.filter(parts, lambda p, i: ~F.coalesce(F.exists(F.col(s), lambda r: (i - lead >= r["a"]) & (i - lead < r["b"])), F.lit(False)))
    out = F.when(F.col(s).isNull(), F.col("text")).otherwise(F.array_join(kept, ""))
    return keyed.join(bad, [a, b], "left").withColumn("text", out).select(*[F.col(f"`{c}`") for c in docs.columns])
