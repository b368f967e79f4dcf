"""The queries of this subpackage, over the whole tables of a folder, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_secret_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets of every text, and weak parts linked to complementary ones. Null is empty; empty texts have no spans; repeated rows and null ids
    get a row each; positions are code points, in texts of any length; an empty table gives no rows."""
    from structrank.llm import secrets

    return secrets.report(_table(spark, sf_dir, "documents"))


def op2_prefix_tree_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents whose 4-word shingle sets overlap by 85 % or more. Null, empty and blank texts are their own component; repeated
    rows get equal results; a row without doc_id gets its class' component or null; an empty table gives no rows."""
    from structrank.llm import trie_join

    return trie_join.report(_table(spark, sf_dir, "documents"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Word-piece counts of every text by a public vocabulary. Null is empty and has no tokens; repeated rows and null ids get a row each; an
    empty table gives no rows."""
    from structrank.llm import word_pieces

    return word_pieces.count_tokens(_table(spark, sf_dir, "documents"))


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where every piece of every document stands. Null and empty texts hold their end token; texts beyond the greatest capacity are cut;
    repeated rows are packed each for itself; null ids are kept; an empty table gives no rows."""
    from structrank.llm import packing

    return packing.pack(_table(spark, sf_dir, "documents"))


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is left of every text without strings of 400 bytes that occur anywhere else. Null is empty; repeated rows count as occurrences;
    null ids are kept; an empty table gives no rows."""
    from structrank.llm import substrings

    return substrings.report(_table(spark, sf_dir, "documents"))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every text by a model of the rows that are not held out. Null and letterless texts are ``und`` with score 0; equal texts get
    equal results; null ids count as training rows; an empty table gives no rows."""
    from structrank.llm import langid

    docs = _table(spark, sf_dir, "documents")
    return langid.predict(docs, langid.fit(docs))


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of every text that lie in windows of benchmark items. Null has no words; repeated rows and null ids get a row each; items without
    words are no windows; an empty table gives no rows, an empty benchmark no hits."""
    from structrank.llm import decontaminate

    return decontaminate.report(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op8_transport_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text as a transport stream, read back. Null is empty (64 bytes of padding); repeated rows and null ids get a row each; an empty table
    gives no rows."""
    from structrank.llm import transport

    return transport.report(_table(spark, sf_dir, "documents"))


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License phrases and detections of every text. Null and empty texts have none; repeated rows and null ids get a row each; an empty table gives
    no rows."""
    from structrank.llm import licenses

    return licenses.report(_table(spark, sf_dir, "documents"))


def op10_bloom_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scores of every text by a unigram base and a Bloom-filter model. Null and empty texts are one end token; repeated rows get equal results; a
    null id counts as a training row; an empty table gives no rows."""
    from structrank.llm import bloom_lm

    return bloom_lm.score(_table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_secret_links, op2_prefix_tree_join, op3_token_counts, op4_best_fit_packing, op5_suffix_dedup, op6_language_id, op7_decontaminate, op8_transport_streams, op9_license_scan, op10_bloom_language_model)}


_WORDS = r"regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP7_SQL = f"""
with dw as (select doc_id, row_number() over () as r, coalesce({_WORDS}, []) as w from documents),
bw as (select item_id, {_WORDS} as w from benchmark),
bwin as (select distinct item_id, array_to_string(w[i + 1 : i + least(len(w), 10)], ' ') as g, least(len(w), 10) as m
         from (select item_id, w, unnest(range(len(w) - least(len(w), 10) + 1)) as i from bw where len(w) > 0)),
lens as (select distinct m from bwin),
dwin as (select r, i, m, array_to_string(w[i + 1 : i + m], ' ') as g
         from (select r, w, m, unnest(range(len(w) - m + 1)) as i from dw, lens where len(w) >= m)),
hit as (select d.r, d.i, d.m, b.item_id from dwin d join bwin b on d.g = b.g and d.m = b.m),
words as (select r, count(distinct p) as n from (select r, unnest(range(i, i + m)) as p from (select distinct r, i, m from hit)) group by r),
items as (select r, count(*) as n, string_agg(item, ',' order by item) as s from (select distinct r, item_id::varchar as item from hit) group by r)
select d.doc_id, len(d.w)::bigint as n_words, coalesce(words.n, 0)::bigint as n_hit, coalesce(items.n, 0)::bigint as n_items,
       sha256(coalesce(items.s, '')) as items_sha256, coalesce(words.n, 0) > 0 as contaminated
from dw d left join words using (r) left join items using (r)
"""


OP2_SQL = r"""
with recursive dw as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
sh as materialized (select doc_id, unnest(list_distinct(case when len(w) = 0 then [] when len(w) < 4 then [array_to_string(w, ' ')]
  else list_transform(range(len(w) - 3), lambda i: array_to_string(w[i + 1 : i + 4], ' ')) end)) as s from dw),
size as (select doc_id, count(*) as n from sh group by 1),
co as materialized (select a.doc_id as a, b.doc_id as b, count(*) as c from sh a join sh b on a.s = b.s and a.doc_id < b.doc_id group by 1, 2),
link as materialized (select a, b from co join size x on x.doc_id = a join size y on y.doc_id = b where 100 * c >= 85 * (x.n + y.n - c)),
step as (select a, b from link union all select b, a from link),
reach(x, y) as (select doc_id, doc_id from dw union select r.x, s.b from reach r join step s on s.a = r.y)
select d.doc_id, coalesce(size.n, 0)::bigint as n_shingles, m.c as component_id
from dw d left join size using (doc_id) join (select x, min(y) as c from reach group by x) m on m.x = d.doc_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_prefix_tree_join": OP2_SQL, "op7_decontaminate": OP7_SQL}
