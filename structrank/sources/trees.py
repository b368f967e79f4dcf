"""Tree documents from web pages and from tables, as label paths.

A document's tree is kept as its root paths with their node counts: (doc_key, category, ord, path, freq). ``ord`` orders
the documents of a category. Everything is an expression over the base tables, so columns are pruned and no Python runs.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import count

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from structrank.session import saved

CATEGORIES = ("page", "article", "passage", "dialogue", "order", "customer", "supplier", "session")
# Elements without content, and the pattern of an opening or closing tag's name.
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr")
TAG = r"<(/?[a-zA-Z][a-zA-Z0-9]*)"
ROW = "doc_key string, category string, ord long, path string, freq long"


def label(value: Column) -> Column:
    """A value as a label: lower case, other than letters and digits as underscores."""
    return F.regexp_replace(F.lower(value), "[^a-z0-9]", "_")


#: XML: what holds no elements, and a tag with its attributes; a tag that ends with a slash is its own end.
NO_XML = r"(?s)<!--.*?-->|<!\[CDATA\[.*?\]\]>|<\?.*?\?>|<![^>\[]*(?:\[[^\]]*\])?[^>]*>"
XML_TAG = r"""<(/?[A-Za-z_][\w.:-]*(?:\s+[\w.:-]+\s*=\s*(?:"[^"]*"|'[^']*'))*\s*/?)>"""


def xml_paths(xml: Column) -> Column:
    """array<string>: the root path of each element of a well-formed XML document, in document order; names keep their case. Null is empty."""
    tags = F.regexp_extract_all(F.regexp_replace(F.coalesce(xml, F.lit("")), NO_XML, ""), F.lit(XML_TAG), F.lit(1))
    empty = F.expr("cast(array() as array<string>)")

    def step(acc: Column, tag: Column) -> Column:
        stack, name = acc["stack"], F.regexp_extract(tag, r"^([^\s/]+)", 1)
        here = F.concat(stack, F.array(name))
        close = tag.startswith("/")
        return F.struct(
            F.when(close, F.slice(stack, F.lit(1), F.greatest(F.size(stack) - 1, F.lit(0)))).when(tag.endswith("/"), stack).otherwise(here).alias("stack"),
            F.when(close, acc["out"]).otherwise(F.concat(acc["out"], F.array(F.array_join(here, "/")))).alias("out"),
        )

    return F.aggregate(tags, F.struct(empty.alias("stack"), empty.alias("out")), step)["out"]


def xml_files(spark: SparkSession, path: str) -> DataFrame:
    """Root paths of XML files, a document each: (doc_key, category, ord, path, freq)."""
    files = spark.read.text(path, wholetext=True).select(F.element_at(F.split(F.col("_metadata.file_path"), "/"), -1).alias("doc_key"), F.explode(xml_paths(F.col("value"))).alias("path"))
    return files.groupBy("doc_key", F.lit("xml").alias("category"), F.xxhash64("doc_key").alias("ord"), "path").agg(F.count("*").alias("freq"))


def html_paths(html: Column) -> Column:
    """array<string>: the root path of each element in document order. A stack is folded over the tags: closing tags pop to
    their last opening one or are ignored, void elements are never pushed."""
    tags = F.transform(F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit(TAG), F.lit(1)), F.lower)
    empty = F.expr("cast(array() as array<string>)")

    def step(acc: Column, tag: Column) -> Column:
        stack, out = acc["stack"], acc["out"]
        close = tag.startswith("/")
        name = F.substring(tag, 2, 100)
        at = F.size(stack) - F.array_position(F.reverse(stack), name) + 1  # of the last opening one
        here = F.concat(stack, F.array(tag))
        return F.struct(
            F.when(~close & tag.isin(*VOID), stack).when(~close, here).when(F.array_contains(stack, name), F.slice(stack, F.lit(1), (at - 1).cast("int"))).otherwise(stack).alias("stack"),
            F.when(close, out).otherwise(F.concat(out, F.array(F.array_join(here, "/")))).alias("out"),
        )

    return F.aggregate(tags, F.struct(empty.alias("stack"), empty.alias("out")), step)["out"]


def page_nodes(pages: DataFrame) -> DataFrame:
    """(doc_key, node_id, parent_id, depth, tag, path): an element's parent is the last one before it with its path's prefix."""
    each = pages.select(F.concat(F.lit("page:"), F.col("page_id")).alias("doc_key"), html_paths(F.col("html")).alias("p"))
    at = each.select("doc_key", "p", F.posexplode("p").alias("node_id", "path"))
    parent = F.regexp_replace("path", "/?[^/]+$", "")
    before = F.slice(F.col("p"), F.lit(1), F.col("node_id"))
    up = F.col("node_id") - F.array_position(F.reverse(before), parent)
    return at.select("doc_key", F.col("node_id").cast("long"), F.when(parent != "", up).cast("long").alias("parent_id"), F.size(F.split("path", "/")).alias("depth"), F.element_at(F.split("path", "/"), -1).alias("tag"), "path")


def _rows(df: DataFrame, category: str, key: Column, order: Column, paths: list[tuple[Column, Column]]) -> DataFrame:
    """One row for each (path, count) of each row of ``df`` with a count over 0, where the row is: nothing is shuffled."""
    pairs = F.array(*[F.struct(p.alias("path"), n.cast("long").alias("freq")) for p, n in paths])
    out = df.select(F.concat(F.lit(category + ":"), key).alias("doc_key"), F.lit(category).alias("category"), order.cast("long").alias("ord"), F.explode(pairs).alias("x"))
    return out.select("doc_key", "category", "ord", "x.path", "x.freq").where("freq > 0")


def _trees(df: DataFrame, category: str, key: Column, order: Column, paths: list[tuple[Column, Column]], *more: str) -> DataFrame:
    """``_rows`` with the pairs of a document in one row, those without a count too."""
    pairs = F.array(*[F.struct(p.alias("path"), n.cast("long").alias("freq")) for p, n in paths])
    return df.select(F.concat(F.lit(category + ":"), key).alias("doc_key"), F.lit(category).alias("category"), order.cast("long").alias("ord"), pairs.alias("nodes"), *more)


def _summed(rows: DataFrame, root: str) -> DataFrame:
    """Rows of several parts of a document as one, whose root counts once."""
    n = rows.groupBy("doc_key", "category", "ord", "path").agg(F.sum("freq").alias("freq"))
    return n.withColumn("freq", F.when(F.col("path") == root, F.lit(1).cast("long")).otherwise(F.col("freq")))


def _lines(text: Column) -> Column:
    return F.size(F.split(text, "\n"))


def paths(spark: SparkSession, sf_dir: str, category: str, first: int | None = None) -> DataFrame:
    """The root paths of one category's documents, or of its ``first`` ones by number: those are chosen in the base tables' key
    columns, and nothing else is read of the others."""
    return _category(spark, sf_dir, category, first, _rows)


#: Categories whose documents come as one row of their base tables.
_IN_A_ROW = ("article", "passage", "order", "customer")


def documents(spark: SparkSession, sf_dir: str, category: str, first: int | None = None) -> DataFrame:
    """(doc_key, category, ord, nodes): ``paths`` with a document's (path, freq) in one row, in an order that equal trees share;
    nodes without a count may stand among them."""
    if category in _IN_A_ROW:
        return _category(spark, sf_dir, category, first, _trees)
    if category in ("supplier", "session"):
        return _nested(_category(spark, sf_dir, category, first, None), category)
    return paths(spark, sf_dir, category, first).groupBy("doc_key", "category", "ord").agg(F.sort_array(F.collect_list(F.struct("path", "freq"))).alias("nodes"))


def _nested(df: DataFrame, category: str) -> DataFrame:
    """Trees of df(doc_key, ord, nodes, kinds): the nodes that all have, then a few for each of its kinds in their order."""
    each = F.transform(F.sort_array("kinds"), lambda x: F.array(*[F.struct(F.concat(F.lit(before), x["kind"], F.lit(after)).alias("path"), x[n].cast("long").alias("freq")) for before, after, n in _KINDS[category]]))
    none = F.expr("cast(array() as array<struct<path: string, freq: bigint>>)")
    return df.select("doc_key", F.lit(category).alias("category"), "ord", F.concat("nodes", F.coalesce(F.flatten(each), none)).alias("nodes"))


#: Nodes of a kind: what stands before and after it in the path, and their count.
_KINDS = {
    "supplier": (("party/offers/parts/", "", "n"),),
    "session": (("session/event/", "", "n"), ("session/event/", "/props", "n"), ("session/event/", "/props/k", "k")),
}


def _category(spark: SparkSession, sf_dir: str, category: str, first: int | None, rows) -> DataFrame:
    t = lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet")
    one, p = F.lit(1), lambda *parts: F.concat(*[F.lit(x) if isinstance(x, str) else x for x in parts])

    def chosen(df: DataFrame, key: Column, of: DataFrame | None = None, of_key: Column | None = None) -> DataFrame:
        if first is None:
            return df
        ids = (df if of is None else of).select((key if of_key is None else of_key).alias("__id")).distinct().orderBy("__id").limit(first)
        return df.withColumn("__key", key).join(F.broadcast(ids), F.col("__key") == F.col("__id"), "left_semi").drop("__key")  # at most ``first`` ids

    if category == "page":
        pages = t("pages").select("page_id", "html")
        each = chosen(pages, F.col("page_id"), pages.where(F.rlike(F.col("html"), F.lit("<[a-zA-Z]")))).select("page_id", F.explode(html_paths(F.col("html"))).alias("path"))
        return each.groupBy(F.concat(F.lit("page:"), "page_id").alias("doc_key"), F.lit("page").alias("category"), F.col("page_id").alias("ord"), "path").agg(F.count("*").alias("freq"))
    if category == "article":
        d = chosen(t("documents").select("doc_id", "lang", "text"), F.col("doc_id")).select("doc_id", "lang", _lines(F.col("text")).alias("n")).join(chosen(t("labels"), F.col("doc_id"), t("documents")), "doc_id", "left")
        review = F.col("quality").isNotNull().cast("int")
        return rows(d, category, F.col("doc_id"), F.col("doc_id"), [
            (p("article"), one), (p("article/meta"), one), (p("article/meta/lang"), one), (p("article/meta/lang/", label(F.col("lang"))), one), (p("article/meta/source"), one),
            (p("article/content"), one), (p("article/content/body"), one), (p("article/content/body/para"), F.col("n")),
            (p("article/review"), review), (p("article/review/", F.when(F.col("quality") == 1, "good").otherwise("poor")), review), (p("article/review/toxic"), F.coalesce("toxic", F.lit(0))),
        ])
    if category == "passage":
        return rows(chosen(t("benchmark"), F.col("item_id")), category, F.col("item_id"), F.col("item_id"), [
            (p("passage"), one), (p("passage/meta"), one), (p("passage/meta/item"), one), (p("passage/content"), one), (p("passage/content/body"), one), (p("passage/content/body/para"), _lines(F.col("text"))),
        ])
    if category == "dialogue":
        turns = chosen(t("conversations"), F.col("conv_id")).groupBy("conv_id", label(F.col("role")).alias("role")).agg(F.count("*").alias("n"), F.sum(_lines(F.col("text"))).alias("lines"))
        return _summed(_rows(turns, category, F.col("conv_id"), F.col("conv_id"), [(p("dialogue"), one), (p("dialogue/turn"), F.col("n")), (p("dialogue/turn/", F.col("role")), F.col("n")), (p("dialogue/turn/", F.col("role"), "/para"), F.col("lines"))]), "dialogue")
    if category == "order":
        counted = {"returned": ("l_returnflag", "R"), "accepted": ("l_returnflag", "A"), "ship_O": ("l_linestatus", "O"), "ship_F": ("l_linestatus", "F")}
        kept = chosen(t("lineitem").select("l_orderkey", "l_returnflag", "l_linestatus"), F.col("l_orderkey"), t("orders"), F.col("o_orderkey"))
        lines = kept.groupBy("l_orderkey").agg(F.count("*").alias("n"), *[F.count_if(F.col(c) == x).alias(name) for name, (c, x) in counted.items()])
        o = chosen(t("orders").select("o_orderkey", "o_orderstatus", "o_orderpriority"), F.col("o_orderkey")).join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left").na.fill(0)
        return rows(o, category, F.col("o_orderkey"), F.col("o_orderkey"), [
            (p("order"), one), (p("order/status"), one), (p("order/status/", label(F.col("o_orderstatus"))), one), (p("order/priority"), one), (p("order/priority/p", F.substring("o_orderpriority", 1, 1)), one),
            (p("order/items"), (F.col("n") > 0).cast("int")), (p("order/items/item"), F.col("n")), (p("order/items/item/returned"), F.col("returned")), (p("order/items/item/accepted"), F.col("accepted")), (p("order/items/item/none"), F.col("n") - F.col("returned") - F.col("accepted")),
            (p("order/items/item/ship"), F.col("n")), *[(p("order/items/item/ship/", s.lower()), F.col(f"ship_{s}")) for s in ("O", "F")],
        ])
    if category in ("customer", "supplier"):
        a = category[0]
        who = t(category).select(F.col(f"{a}_{'cust' if a == 'c' else 'supp'}key").alias("id"), F.col(f"{a}_nationkey").alias("nk"), F.col(f"{a}_acctbal").alias("bal"), *([F.col("c_mktsegment").alias("seg")] if a == "c" else []))
        who = chosen(who, F.col("id")).join(t("nation"), F.col("nk") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
        common = [
            (p("party"), one), (p("party/name"), one), (p("party/account"), one), (p("party/account/", F.when(F.col("bal") < 0, "debit").otherwise("credit")), one),
            (p("party/address"), one), (p("party/address/nation"), one), (p("party/address/nation/region"), one), (p("party/address/nation/region/", label(F.col("r_name"))), one),
        ]
        if a == "c":
            return rows(who, category, F.col("id"), F.col("id"), [*common, (p("party/segment"), one), (p("party/segment/", label(F.col("seg"))), one)])
        # dealt by part, so that a part's suppliers become distinct where its kind is
        sold = chosen(t("lineitem").select("l_suppkey", "l_partkey"), F.col("l_suppkey"), t("supplier"), F.col("s_suppkey")).repartition("l_partkey").distinct()
        part = t("part").select("p_partkey", label(F.col("p_type")).alias("kind"))
        offers = sold.join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_suppkey", "kind").agg(F.count("*").alias("n"))
        # a supplier's kinds of parts are few (labels), so they stand in its row
        has = offers.groupBy("l_suppkey").agg(F.sum("n").alias("n"), F.collect_list(F.struct("kind", "n")).alias("kinds"))
        s = who.join(has, F.col("id") == F.col("l_suppkey"), "left").na.fill(0, ["n"])
        own = [*common, (p("party/offers"), (F.col("n") > 0).cast("int")), (p("party/offers/parts"), F.col("n"))]
        if rows is None:
            return _trees(s, category, F.col("id"), F.col("id"), own, "kinds")
        base = _rows(s, category, F.col("id"), F.col("id"), own)
        kinds = s.select("id", F.explode("kinds").alias("x")).select("id", "x.kind", "x.n")
        return base.union(_rows(kinds, category, F.col("id"), F.col("id"), [(p("party/offers/parts/", F.col("kind")), F.col("n"))]))
    if category == "session":
        number = F.col("user_id") * 100_000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01"))
        e = chosen(t("events"), number).select("user_id", F.to_date("ts").alias("day"), label(F.col("event_type")).alias("kind"), F.get_json_object("props", "$.k").isNotNull().cast("int").alias("k"))
        if rows is None:  # a session's events meet once
            e = e.repartition("user_id", "day")
        per = e.groupBy("user_id", "day", "kind").agg(F.count("*").alias("n"), F.sum("k").alias("k"))
        key, order = F.concat(F.col("user_id").cast("string"), F.lit(":"), F.col("day").cast("string")), F.col("user_id") * 100_000 + F.datediff("day", F.lit("1970-01-01"))
        if rows is None:
            whole = per.groupBy("user_id", "day").agg(F.sum("n").alias("n"), F.collect_list(F.struct("kind", "n", "k")).alias("kinds"))
            return _trees(whole, category, key, order, [(p("session"), one), (p("session/event"), F.col("n"))], "kinds")
        return _summed(_rows(per, category, key, order, [(p("session"), one), (p("session/event"), F.col("n")), (p("session/event/", F.col("kind")), F.col("n")), (p("session/event/", F.col("kind"), "/props"), F.col("n")), (p("session/event/", F.col("kind"), "/props/k"), F.col("k"))]), "session")
    raise ValueError(category)


def all_paths(spark: SparkSession, sf_dir: str, categories: tuple[str, ...] = CATEGORIES) -> DataFrame:
    out = paths(spark, sf_dir, categories[0])
    for c in categories[1:]:
        out = out.unionByName(paths(spark, sf_dir, c))
    return out


def collection(spark: SparkSession, sf_dir: str, n: int = 500, categories: tuple[str, ...] = CATEGORIES) -> DataFrame:
    """Root paths of the first ``n / 8`` documents of each category (fewer where it has fewer), for experiments whose number of
    documents varies; its cost follows ``n``."""
    each = max(1, n // len(categories))
    out = paths(spark, sf_dir, categories[0], each)
    for c in categories[1:]:
        out = out.unionByName(paths(spark, sf_dir, c, each))
    return out


@dataclass
class Forest:
    """Documents and their different trees. docs(doc_key, category, ord, tree) is a plan, not kept; trees(tree, category, n, nodes) has
    a row for each different tree of a category, with its number of documents: what depends on a tree alone is done once for it.
    held(owner, tree, n): documents of each tree under owners that were named when the trees were found; seed: of the trees' names."""

    docs: DataFrame
    trees: DataFrame
    held: DataFrame | None = None
    seed: int = 0

    def rows(self) -> DataFrame:
        """(tree, category, n, path, freq): the nodes of each different tree."""
        return self.trees.select("tree", "category", "n", F.explode("nodes").alias("x")).select("tree", "category", "n", "x.path", "x.freq").where("freq > 0")

    def whole(self) -> DataFrame:
        """(path, freq) over all documents."""
        return self.rows().select("path", (F.col("freq") * F.col("n")).alias("freq"))


def _named(each: DataFrame, seed: int) -> DataFrame:
    return each.withColumn("tree", F.xxhash64(F.lit(seed), "category", "nodes"))


def _documents(spark: SparkSession, sf_dir: str, first: int | None, categories: tuple[str, ...]) -> DataFrame:
    each = documents(spark, sf_dir, categories[0], first)
    for c in categories[1:]:
        each = each.unionByName(documents(spark, sf_dir, c, first))
    return each


def first_documents(spark: SparkSession, sf_dir: str, first: int, seed: int = 0, categories: tuple[str, ...] = CATEGORIES) -> DataFrame:
    """(doc_key, category, ord, tree): the ``first`` documents of each category, with the names that a forest of that seed gives their trees."""
    return _named(_documents(spark, sf_dir, first, categories), seed).select("doc_key", "category", "ord", "tree")


def forest(spark: SparkSession, sf_dir: str, first: int | None = None, categories: tuple[str, ...] = CATEGORIES, owners: Column | None = None) -> Forest:
    """All documents, or the ``first`` of each category, by their different trees; with ``owners``, an array by doc_key and category of few
    different values, they are counted under these owners in the same pass. Trees are compared whole and named by a hash; should two
    have one name, they are named anew."""
    each = _documents(spark, sf_dir, first, categories)
    for seed in count():
        docs = _named(each, seed)
        marked = docs if owners is None else docs.withColumn("owners", owners)
        trees = held = saved(marked.groupBy("tree", "category", "nodes", *([] if owners is None else ["owners"])).agg(F.count("*").alias("n")))
        if owners is not None:
            trees = saved(held.groupBy("tree", "category", "nodes").agg(F.sum("n").alias("n")))
        if trees.groupBy("tree").count().where("count > 1").isEmpty():
            return Forest(docs.select("doc_key", "category", "ord", "tree"), trees, None if owners is None else held.select(F.explode("owners").alias("owner"), "tree", "n"), seed)
    raise AssertionError
