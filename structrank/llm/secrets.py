"""Secret scans with multipart credential linking, with DataFrame functions only.

Strong patterns (``assign``, ``access``, ``hex``) count wherever they stand. Weak ones do not prove anything alone: a
user or key name (``ident``), a long opaque string (``opaque``), an address (``endpoint``). They are reported only when
a complementary part stands near them in the same scope: the parts are interval-joined on (row, scope, bin), where a
scope is a block of text between blank lines and a bin is ``reach`` code points wide.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.llm.common import fresh, key_columns, saved
from structrank.llm.spans import places

# The base patterns, their least lengths and their order.
ASSIGN = r"((?i:password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
KINDS = ("assign", "access", "hex", "ident", "opaque", "endpoint")
# Patterns of the weak parts.
IDENT = r"(?i:\b(?:client_?id|access_?key_?id|key_?id|account_?id|user_?name|login))[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9@._-]{3,}"
OPAQUE = r"[A-Za-z0-9+/]{32,}={0,2}"
ENDPOINT = r"(?:https?|postgres|mysql|mongodb|redis|amqp)://[^\s\"'<>]{3,}"
SCOPE = r"\n[\x20\t\r]*\n\s*"
#: Which parts complete each other: identifier with secret, endpoint with secret.
ROLE = {"access": "who", "ident": "who", "assign": "secret", "hex": "secret", "opaque": "secret", "endpoint": "where"}
PART = "array<struct<s:int,k:int,e:int>>"


def _tag(found: Column, kind: str) -> Column:
    return F.transform(found, lambda x: F.struct(x["s"].alias("s"), F.lit(KINDS.index(kind)).alias("k"), x["e"].alias("e")))


def _joined(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", names[x["k"]], x["s"], x["e"])), ",")


def parts(docs: DataFrame) -> DataFrame:
    """(doc_id, k1, k2, base, weak, scopes): arrays of (s, k, e) by start, then kind; scopes: ends of blank-line gaps."""
    t = F.coalesce(F.col("text"), F.lit(""))
    k1, k2 = key_columns(F.col("doc_id"), F.col("text"))
    assign = F.filter(places(t, ASSIGN, 2), lambda x: F.length(x["v"]) >= 6)
    rows = docs.select(
        F.col("doc_id"), F.col("text"), k1.alias("k1"), k2.alias("k2"),
        F.array_sort(F.concat(_tag(assign, "assign"), _tag(places(t, ACCESS), "access"), _tag(places(t, HEX), "hex"))).cast(PART).alias("base"),
        places(t, OPAQUE).alias("opaque"),
    )
    # a weak part needs a secret beside it, so a text without one (strong or opaque) is not read again
    secret = (F.size("base") > 0) | (F.size("opaque") > 0)
    weak = F.concat(_tag(places(t, IDENT), "ident"), _tag(F.col("opaque"), "opaque"), _tag(places(t, ENDPOINT), "endpoint"))
    # an opaque string that overlaps a base span is that span
    alone = F.filter(weak, lambda x: (x["k"] != KINDS.index("opaque")) | ~F.exists(F.col("base"), lambda b: (b["s"] < x["e"]) & (x["s"] < b["e"])))
    return rows.select(
        "doc_id", "k1", "k2", "base",
        F.when(secret, F.array_sort(alone)).otherwise(F.expr(f"cast(array() as {PART})")).cast(PART).alias("weak"),
        F.when(secret, F.transform(places(t, SCOPE), lambda x: x["e"])).otherwise(F.expr("cast(array() as array<int>)")).alias("scopes"),
    )


def link(found: DataFrame, reach: int = 200) -> DataFrame:
    """(k1, k2, linked): the weak parts of each row that a complementary part confirms, by start, then kind."""
    rows = found.where(F.size("weak") > 0).dropDuplicates(["k1", "k2"])
    all_parts = F.concat("base", "weak", F.transform("scopes", lambda e: F.struct(e.alias("s"), F.lit(-1).alias("k"), e.alias("e"))))
    each = rows.select("k1", "k2", F.explode(all_parts).alias("p")).select("k1", "k2", "p.s", "p.k", "p.e")
    w = Window.partitionBy("k1", "k2").orderBy("s", "k").rowsBetween(Window.unboundedPreceding, 0)
    scoped = each.withColumn("scope", F.sum((F.col("k") < 0).cast("int")).over(w)).where("k >= 0")
    role = F.element_at(F.array(*[F.lit(ROLE[k]) for k in KINDS]), F.col("k") + 1)
    scoped = scoped.withColumn("role", role)
    bins = lambda a, b: F.explode(F.sequence(F.floor(a / reach), F.floor(b / reach))).alias("bin")
    left = scoped.where("role = 'secret'").select("k1", "k2", "scope", F.col("s").alias("ls"), F.col("k").alias("lk"), F.col("e").alias("le"), bins(F.col("s"), F.col("e")))
    right = scoped.where("role != 'secret'").select("k1", "k2", "scope", F.col("s").alias("rs"), F.col("k").alias("rk"), F.col("e").alias("re"), bins(F.greatest(F.col("s") - reach, F.lit(0)), F.col("e") + reach))
    near = left.join(right, ["k1", "k2", "scope", "bin"]).where(F.greatest("ls", "rs") - F.least("le", "re") <= reach)
    ends = near.select("k1", "k2", F.explode(F.array(F.struct(F.col("ls").alias("s"), F.col("lk").alias("k"), F.col("le").alias("e")), F.struct(F.col("rs").alias("s"), F.col("rk").alias("k"), F.col("re").alias("e")))).alias("p"))
    strong = [KINDS.index(k) for k in ("assign", "access", "hex")]
    return ends.where(~F.col("p.k").isin(strong)).groupBy("k1", "k2").agg(F.array_sort(F.collect_set("p")).alias("linked"))


def scan(docs: DataFrame, reach: int = 200) -> DataFrame:
    """(doc_id, k1, k2, base, linked, all): one row per document row; spans as arrays of (s, k, e).

    Null and empty texts have no spans; repeated rows get equal results; a null doc_id is kept as it is.
    """
    found = saved(parts(docs))
    none = F.expr(f"cast(array() as {PART})")
    return found.join(link(found, reach), ["k1", "k2"], "left").select("doc_id", "k1", "k2", "base", F.coalesce("linked", none).alias("linked"), F.array_sort(F.concat("base", F.coalesce("linked", none))).alias("all"))


def report(docs: DataFrame, reach: int = 200) -> DataFrame:
    n = lambda kind: F.size(F.filter("base", lambda x: x["k"] == KINDS.index(kind))).cast("long").alias(f"n_{kind}")
    return scan(docs, reach).select("doc_id", n("assign"), n("access"), n("hex"), F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(F.col("all")).alias("spans"))


def redact(docs: DataFrame, reach: int = 200, mark: str = "[secret]") -> DataFrame:
    """``docs`` with every span of the scan replaced by ``mark`` (overlapping spans by one), n_chars set anew where it
    exists; columns, and texts without spans, stay as they are.
    """
    a, b, s = fresh(docs, "__k1"), fresh(docs, "__k2"), fresh(docs, "__spans")
    k1, k2 = key_columns(F.col("doc_id"), F.col("text"))
    hit = scan(docs, reach).where(F.size("all") > 0).select(F.col("k1").alias(a), F.col("k2").alias(b), F.col("all").alias(s)).dropDuplicates([a, b])
    cut = F.aggregate(
        F.col(s),
        F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<string>)").alias("out")),
        lambda acc, x: F.struct(
            F.greatest(acc["at"], x["e"]).alias("at"),
            F.when(x["s"] < acc["at"], acc["out"]).otherwise(F.concat(acc["out"], F.array(F.substring("text", acc["at"] + 1, x["s"] - acc["at"]), F.lit(mark)))).alias("out"),
        ),
    )
    text = F.when(F.col(s).isNull(), F.col("text")).otherwise(F.concat(F.array_join(cut["out"], ""), F.substring(F.col("text"), cut["at"] + 1, F.length("text"))))
    out = docs.withColumns({a: k1, b: k2}).join(hit, [a, b], "left").withColumn("text", text)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col(s).isNull(), F.col("n_chars")).otherwise(F.length("text")).cast(docs.schema["n_chars"].dataType))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns])
