"""Queries of the methods, with their SQL where it exists: trees (p_), exact matching (x_), relaxation (q_), summaries (s_), clusters (c_),
top-k (t_) and workloads (w_)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structrank.config import ClusterConfig, IndexConfig, RelaxConfig
from structrank.functions import paths as P
from structrank.operators import cluster as C
from structrank.operators import match as M
from structrank.operators import relax as R
from structrank.operators import summary as S
from structrank.operators import topk as T
from structrank.plans import oracle as O
from structrank.plans import workloads as W
from structrank.plans.setup import Setup
from structrank.session import saved
from structrank.sources import trees

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            SQL[name or f.__name__] = sql
        return f

    return add


def _r(c, name: str):
    return F.round(c, 6).alias(name)


# -- trees ----------------------------------------------------------------------------------------------------------------


@query(O.sql(O.PAGES, out="select doc_key, node_id, len(string_split(path, '/'))::int as depth, string_split(path, '/')[-1] as tag, path from page_nodes"))
def p_nodes_page(spark, d):
    return trees.page_nodes(spark.read.parquet(f"{d}/pages.parquet")).drop("parent_id")


@query(O.sql(O.PAGES, out="select c.doc_key, c.node_id, max(p.node_id) as parent_id from page_nodes c join page_nodes p on p.doc_key = c.doc_key and p.node_id < c.node_id and p.path = regexp_replace(c.path, '/[^/]+$', '') and c.path like '%/%' group by all"))
def p_parents(spark, d):
    return trees.page_nodes(spark.read.parquet(f"{d}/pages.parquet")).where("parent_id is not null").select("doc_key", "node_id", "parent_id")


@query("select 'x' || n_nationkey as doc_key, unnest(['nation', 'nation/name', 'nation/in', 'nation/in/region']) as path, unnest([1, 1, 1, 2])::bigint as freq from nation")
def p_xml(spark, d):
    """XML documents made of the table of nations, with comments, attributes and elements that end in their own tag."""
    n = spark.read.parquet(f"{d}/nation.parquet")
    xml = F.concat(F.lit('<?xml version="1.0"?><!-- <no> --><nation key="'), F.col("n_nationkey"), F.lit('" note="a > b"><name>'), F.col("n_name"), F.lit("<![CDATA[<no/>]]></name><in><region key='"), F.col("n_regionkey"), F.lit("'/><region /></in></nation>"))
    each = n.select(F.concat(F.lit("x"), "n_nationkey").alias("doc_key"), F.explode(trees.xml_paths(xml)).alias("path"))
    return each.groupBy("doc_key", "path").agg(F.count("*").alias("freq"))


def _category(c: str):
    @query(O.sql(O.doc_paths((c,)), out="select doc_key, ord, path, freq from dp_all"), f"p_paths_{c}")
    def one(spark, d):
        return trees.paths(spark, d, c).select("doc_key", "ord", "path", "freq")


for _c in trees.CATEGORIES:
    _category(_c)


@query(O.sql(O.doc_paths(), out="select category, count(distinct doc_key) as docs, sum(freq)::bigint as nodes, count(distinct path) as paths, max(len(string_split(path, '/')))::int as depth from dp_all group by category"))
def p_category_profile(spark, d):
    return trees.all_paths(spark, d).groupBy("category").agg(F.count_distinct("doc_key").alias("docs"), F.sum("freq").alias("nodes"), F.count_distinct("path").alias("paths"), F.max(F.size(F.split("path", "/"))).alias("depth"))


_CAT_OWN = "own as (select distinct doc_key, category as owner from dp)"


@query(O.sql(O.everything(), _CAT_OWN, O.counts(), out="select owner, level, path, freq, docs from cnt"))
def p_path_counts(spark, d):
    """Exact counts of label paths of every category, and of the documents that have them."""
    return S.path_documents(trees.all_paths(spark, d), F.col("category"), 3)


@query(O.sql(O.everything(), "own as (select distinct doc_key, doc_key as owner from dp)", O.counts(), out="select owner, level, path, freq from cnt"))
def p_subpaths(spark, d):
    """Label paths of every document."""
    return S.document_counts(trees.all_paths(spark, d), 3).select("owner", "level", "path", "freq")


# -- exact matching ---------------------------------------------------------------------------------------------------------


def _match(name: str, text: str, regex: str):
    @query(O.sql(O.doc_paths(), out=f"select doc_key, category, sum(freq)::bigint as fragments from dp_all where regexp_matches(path, '{regex}') group by all"), name)
    def one(spark, d):
        return M.evaluate(trees.all_paths(spark, d), M.queries(spark, [text])).select("doc_key", "category", "fragments")


_match("x_child_path", "//content/body/para", "(^|/)content/body/para$")
_match("x_descendant", "//order//returned", "(^|/)order/(.+/)?returned$")
_match("x_wildcard", "//party/*/nation", "(^|/)party/[^/]+/nation$")


@query(O.sql(O.doc_paths(("order",)), out="select doc_key from dp_all group by doc_key having bool_or(path = 'order/status/f') and bool_or(regexp_matches(path, '(^|/)items/(.+/)?returned$')) and bool_or(path like '%/priority/p1')"))
def x_twig(spark, d):
    return M.twig(trees.paths(spark, d, "order"), "//order[status/f][items//returned]/priority/p1")


@query(O.sql(O.doc_paths(("order",)), out="select distinct doc_key from dp_all where doc_key not in (select doc_key from dp_all where path like '%items/item')"))
def x_docs_anti(spark, d):
    p = trees.paths(spark, d, "order")
    return p.select("doc_key").distinct().join(M.matches(p, M.queries(spark, ["//items/item"])), "doc_key", "left_anti")


@query(O.sql(O.doc_paths(("session",)), out="select distinct doc_key from dp_all where path like 'session/event/%/props/k'"))
def x_docs_semi(spark, d):
    p = trees.paths(spark, d, "session")
    return p.select("doc_key").distinct().join(M.matches(p, M.queries(spark, ["//session/event/*/props/k"])), "doc_key", "left_semi")


@query(O.sql(O.everything(), out="select q as query_id, doc_key, sum(freq)::bigint as fragments from dp, (values (0, '(^|/)body/para$'), (1, '(^|/)item/(.+/)?o$')) v(q, re) where regexp_matches(path, re) group by all"))
def x_gated(spark, d):
    """Matching behind each document's own summary, which never loses a result; documents with the very same tree have the very same
    summary, so it is asked once for each different tree."""
    s = Setup(spark, d, cfg=IndexConfig(bits=256))
    alike = saved(C.like(s.paths).select("doc_key", "like"))
    idx = C.document_index(C.one_of_each(s.paths, alike), s.cfg)
    q = M.queries(spark, ["//body/para", "//item//o"])
    forms = R.lattice(q.select("query_id", "steps")).where("units = 0")
    est = R.estimated(q.select("query_id", "steps"), forms, idx).select("query_id", F.col("owner").alias("like"), "est")
    gate = alike.join(est, "like").select("query_id", F.col("doc_key").alias("owner"), "est")
    return M.filtered(s.paths, gate, q).select("query_id", "doc_key", "fragments")


# -- relaxation -------------------------------------------------------------------------------------------------------------

_LAT = (O.everything(), O.QUERIES, O.LATTICE)


def _steps(spark, d):
    return Setup(spark, d)


@query(O.sql(O.everything(), O.QUERIES, out="select query_id, (query_id % 3)::int as variant, '//' || array_to_string(t, '/') as text from qs"))
def q_query_set(spark, d):
    return _steps(spark, d).queries.select("query_id", "variant", P.text(F.col("steps")).alias("text"))


@query(O.sql(*_LAT, out=f"select l.query_id, {O.FORM} as form, l.units from lat l join qs q using (query_id)"))
def q_lattice(spark, d):
    return _steps(spark, d).forms.select("query_id", P.text(F.col("form")).alias("form"), "units")


def _edit(name: str, pick: str, f):
    @query(O.sql(*_LAT, out=f"select l.query_id, {O.FORM} as form from lat l join qs q using (query_id) where l.units = 1 and {pick}"), name)
    def one(spark, d):
        s = _steps(spark, d).queries
        return f(s).select("query_id", P.text(F.col("form")).alias("form"))


_edit("q_drop_last", "l.j = l.n - 1", lambda s: s.where(F.size("steps") > 1).select("query_id", P.drop_last(F.col("steps")).alias("form")))
_edit("q_wild_tag", "l.w > 0", lambda s: s.select("query_id", "steps", F.explode(F.sequence(F.lit(1), F.size("steps"))).alias("i")).select("query_id", P.wild_tag(F.col("steps"), F.col("i")).alias("form")))
_edit("q_loosen_axis", "l.d > 0", lambda s: s.select("query_id", "steps", F.explode(F.sequence(F.lit(2), F.size("steps"))).alias("i")).select("query_id", P.loosen_axis(F.col("steps"), F.col("i")).alias("form")))


@query(O.sql(O.everything(), O.QUERIES, out="select query_id, array_to_string(list_concat(list_append(list_append(t[1:2], '*'), '*'), t[3:len(t)]), '/') as padded from qs"))
def q_pad(spark, d):
    tags = F.transform("steps", lambda s: s["tag"])
    return _steps(spark, d).queries.select("query_id", F.array_join(P.pad(tags, F.lit(2), F.lit(2)), "/").alias("padded"))


@query(O.sql(O.everything(), O.QUERIES, out="""select a.query_id as a, b.query_id as b, round((greatest(len(a.t), len(b.t)) - (select count(*) from range(least(len(a.t), len(b.t))) r(i) where a.t[i + 1] = b.t[i + 1])) / greatest(len(a.t), len(b.t))::double, 6) as dist from qs a, qs b"""))
def q_distance_matrix(spark, d):
    q = _steps(spark, d).queries.select("query_id", F.transform("steps", lambda s: s["tag"]).alias("t"))
    return q.select(F.col("query_id").alias("a"), F.col("t").alias("ta")).crossJoin(F.broadcast(q.select(F.col("query_id").alias("b"), F.col("t").alias("tb")))).select("a", "b", _r(P.path_distance(F.col("ta"), F.col("tb")), "dist"))


@query(O.sql(*_LAT, out="select query_id, units, count(*) as forms, round(max(units) / max(n)::double, 6) as dist from lat group by query_id, units"))
def q_costs(spark, d):
    return _steps(spark, d).forms.groupBy("query_id", "units").agg(F.count("*").alias("forms"), _r(F.max("units") / F.max("n"), "dist"))


_EST8 = (O.everything(), O.placed((8,)), O.counts(), O.summary(), O.QUERIES, O.LATTICE, O.RUNS, O.estimates())


def _est8(spark, d):
    s = Setup(spark, d)
    idx = s.index(s.placed((8,)))
    return s, idx, R.estimated(s.queries, s.forms, idx)


@query(O.sql(*_EST8, f"""f as (select l.*, {O.FORM} as form from ef l join qs q using (query_id) where l.est > 0),
g as (select *, row_number() over w as step, max(est) over w as have, coalesce(max(est) over (partition by query_id, owner order by units, est desc, form rows between unbounded preceding and 1 preceding), 0) as before from f window w as (partition by query_id, owner order by units, est desc, form))""", out="select query_id, owner, step::int as step, form, units, round(units / n::double, 6) as dist, round(est, 6) as est, round(have, 6) as have from g where before < 20"))
def q_best_first(spark, d):
    _, _, est = _est8(spark, d)
    return R.best_first(est.withColumn("est", F.round("est", 9)), RelaxConfig()).select("query_id", "owner", "step", "form", "units", _r(F.col("dist"), "dist"), _r(F.col("est"), "est"), _r(F.col("have"), "have"))


@query(O.sql(*_EST8, out="select owner, units, count(*) as forms, sum((est > 0)::int)::bigint as found, round(sum(est), 4) as total from ef group by all"))
def q_estimated_forms(spark, d):
    return _est8(spark, d)[2].groupBy("owner", "units").agg(F.count("*").alias("forms"), F.sum((F.col("est") > 0).cast("int")).alias("found"), F.round(F.sum("est"), 4).alias("total"))


@query("select 0::bigint as violations")
def q_monotone_violations(spark, d):
    """Edits under which an estimate falls, over all lattices: there must be none."""
    _, _, est = _est8(spark, d)
    e = saved(est.select("query_id", "owner", "n", "j", "w", "d", "est"))
    bit = F.explode(F.sequence(F.lit(0), F.col("j") - 1)).alias("i")
    one = F.call_function("shiftleft", F.lit(1), F.col("i"))
    up = e.select("*", bit)
    moves = up.where(F.col("w").bitwiseAND(one) == 0).select("query_id", "owner", "j", F.col("w").bitwiseOR(one).alias("w"), "d", F.col("est").alias("before")).union(up.where((F.col("i") > 0) & (F.col("d").bitwiseAND(one) == 0)).select("query_id", "owner", "j", "w", F.col("d").bitwiseOR(one).alias("d"), "est"))
    return moves.join(e, ["query_id", "owner", "j", "w", "d"]).where("est < before - 1e-9").agg(F.count("*").alias("violations"))


@query()
def q_greedy(spark, d):
    return R.greedy(_est8(spark, d)[2], RelaxConfig(max_dist=None))


@query()
def q_greedy_backtrack(spark, d):
    s, idx, _ = _est8(spark, d)
    return R.greedy(R.estimated(s.queries, R.lattice(s.queries, 2), idx), RelaxConfig(axis_cost=2))


@query()
def q_walks_m3(spark, d):
    return R.walks(_est8(spark, d)[2], RelaxConfig(walks=3))


@query()
def q_walks_m4(spark, d):
    return R.walks(_est8(spark, d)[2], RelaxConfig(walks=4))


_EARLY = """ends as (select query_id, owner, max(units) as deepest from ef group by all),
own1 as (select query_id, owner, case when count(*) >= 20 then max(units) end as full_, max(case when pos = 5 then units end) as told from ls group by all),
enough as (select query_id, min(told) as bound from (select *, count(*) over (partition by query_id order by told, owner rows unbounded preceding) as c from own1 where told is not null) where c * 5 >= 20 group by query_id)"""


@query(O.sql(*_EST8, O.lists(), _EARLY, out=f"select e.query_id, e.owner, coalesce(full_, deepest)::int as last_full, least(coalesce(full_, deepest), coalesce(bound, full_, deepest))::int as last_early from (select {O.CID} as query_id, owner, deepest from ends) e left join own1 using (query_id, owner) left join enough using (query_id)"))
def q_early_stop(spark, d):
    s = Setup(spark, d)
    return R.early_stop(s.estimated(s.index(s.placed((8,)))), 20, 4)


@query(O.sql(*_LAT, out=f"select l.query_id, {O.FORM} as form, l.units from lat l join qs q using (query_id) where l.units <= 3"))
def q_expanded(spark, d):
    """The lattice's forms of up to three units, found edit by edit, as for queries that are too long for the whole lattice."""
    return R.expanded(_steps(spark, d).queries, 3).select("query_id", P.text(F.col("form")).alias("form"), "units")


# -- summaries ----------------------------------------------------------------------------------------------------------------


_CAT = ("own as (select distinct doc_key, category as owner from dp)", O.counts())


def _cat_index(spark, d, kind="level_freq", cfg=IndexConfig()):
    i = S.build(saved(S.path_counts(trees.all_paths(spark, d), F.col("category"), cfg.levels), 4), cfg, kind)
    return S.Index(kind, cfg, saved(i.filters, 4), saved(i.vals, 1), i.counts, saved(i.totals, 1))


@query(O.sql(O.everything(), f"b as (select distinct path, unnest({O.bits('path', 1024)}) as bit from dp)", out="select path, bit::int as bit from b"))
def s_bloom_bits(spark, d):
    return trees.all_paths(spark, d).select("path").distinct().select("path", F.explode(P.bits(F.col("path"), 1024, 4)).alias("bit"))


@query(O.sql(O.everything(), *_CAT, f"b as (select owner, level, path, unnest({O.bits('path', 1024)}) as bit from cnt)", out="select owner, level, bit::int as bit, count(*) as cnt from b group by all"))
def s_counting_bits(spark, d):
    i = _cat_index(spark, d)
    return i.filters.groupBy("owner", "level", "bit").agg(F.sum("cnt").alias("cnt"))


@query(O.sql(O.everything(), *_CAT, f"b as (select distinct owner, level, unnest({O.bits('path', 1024)}) as bit from cnt)", out="select owner, level, bit::int as bit from b"))
def s_level_bloom(spark, d):
    return S.level_filters(_cat_index(spark, d).counts, IndexConfig())


def _kind(kind: str):
    name = {"level_freq": "s_level_freq", "freq": "s_freq_bloom", "freq_level": "s_freq_level"}[kind]

    @query(O.sql(O.everything(), *_CAT, O.summary(kind), out="select owner, level::int as level, bucket, unnest(b)::int as bit from filt"), name)
    def filters(spark, d):
        return _cat_index(spark, d, kind).filters.select("owner", "level", "bucket", "bit")

    @query(O.sql(O.everything(), *_CAT, O.summary(kind), out="select distinct f.owner, f.level::int as level, f.bucket, round(v.val, 6) as val, v.n_paths, v.sum_freq::bigint as sum_freq from filt f join vals v on v.owner = f.owner and v.bucket = f.bucket" + ("" if kind == "freq_level" else " and v.level = f.level")), name + "_values")
    def vals(spark, d):
        return _cat_index(spark, d, kind).vals.select("owner", "level", "bucket", _r(F.col("val"), "val"), "n_paths", "sum_freq")


for _k in ("level_freq", "freq", "freq_level"):
    _kind(_k)


def _estimate(kind: str):
    @query(O.sql(O.everything(), O.placed((8,)), O.counts(), O.summary("level_freq" if kind == "counts" else kind), O.QUERIES, O.RUNS, O.LATTICE, O.estimates(kind), out="select owner, sub, round(est, 6) as est from est"), f"s_estimate_{kind}")
    def one(spark, d):
        s = Setup(spark, d)
        return S.estimates(s.index(s.placed((8,)), kind), R.windows(s.queries, 3)).select("owner", "sub", _r(F.col("est"), "est"))


for _k in S.KINDS:
    _estimate(_k)


@query(O.sql(O.everything(), *_CAT, "g as (select *, max(freq) over (partition by owner, level) as top from cnt)", out="select owner, level, path, least(4, 1 + floor(round(log2(freq) / log2(top + 1) * 4, 9)))::int as bucket from g"))
def s_buckets_geometric(spark, d):
    return S.bucketed(_cat_index(spark, d).counts, IndexConfig(policy="geometric")).select("owner", "level", "path", "bucket")


@query(O.sql(O.everything(), *_CAT, O.summary(), out="select owner, level, path, bucket from bk"))
def s_buckets_ceil(spark, d):
    return S.bucketed(_cat_index(spark, d).counts, IndexConfig()).select("owner", "level", "path", "bucket")


@query()
def s_buckets_sse(spark, d):
    return S.bucketed(_cat_index(spark, d).counts, IndexConfig(policy="sse")).select("owner", "level", "path", "bucket")


@query()
def s_buckets_log_sse(spark, d):
    return S.bucketed(_cat_index(spark, d).counts, IndexConfig(policy="log_sse")).select("owner", "level", "path", "bucket")


@query(O.sql(O.PAGES, "lens as (select len(string_split(path, '/')) as n, count(*) as nodes from page_nodes group by 1)", out="select n::int as n, l::int as levels, any_value(nodes)::bigint as nodes, sum((n - i) * 4)::int as lookups from lens, range(1, 6) b(l), range(0, 5) c(i) where i < least(n, l) group by n, l"))
def s_lookups(spark, d):
    """Look-ups of the root paths of pages' elements, by their number of labels and that of an index's levels."""
    n = trees.page_nodes(spark.read.parquet(f"{d}/pages.parquet")).groupBy(F.col("depth").alias("n")).agg(F.count("*").alias("nodes"))
    return n.select("n", "nodes", F.explode(F.array(*[F.struct(F.lit(x).alias("levels"), S.lookups(F.col("n"), x, 4).cast("int").alias("lookups")) for x in range(1, 6)])).alias("x")).select("n", "x.levels", "nodes", "x.lookups")


_FPR = "p as (select owner, level, 1 - exp(sum(ln(1 - pow(1 - exp(-4.0 * n_paths / 64), 4)))) as p from vals group by all)"
_SMALL = IndexConfig(bits=64)


@query(O.sql(O.everything(), *_CAT, O.summary(size=64), _FPR, out="select owner, level, round(p, 6) as p from p"))
def s_fpr(spark, d):
    return S.subpath_fpr(_cat_index(spark, d, cfg=_SMALL)).select("owner", "level", _r(F.col("p"), "p"))


@query(O.sql(O.everything(), *_CAT, O.summary(size=64), _FPR, "top as (select owner, max(val) as m from vals group by owner)", "one as (select *, 1 - pow(1 - exp(-4.0 * n_paths / 64), 4) as ok from vals)",
    "clear as (select a.owner, a.level, a.bucket, a.val, coalesce(exp(sum(ln(b.ok))), 1) as c from one a left join one b on a.owner = b.owner and a.level = b.level and a.bucket <> b.bucket group by all)",
    out="select k.owner, k.level, round(avg(c * abs(val - k.freq) + (1 - c) * m), 5) as present, round(any_value(p.p * m), 5) as absent from bk k join clear using (owner, level, bucket) join top using (owner) join p using (owner, level) group by k.owner, k.level"))
def s_error_bound(spark, d):
    return S.error_bound(_cat_index(spark, d, cfg=_SMALL)).select("owner", "level", F.round("present", 5).alias("present"), F.round("absent", 5).alias("absent"))


@query(O.sql(O.everything(), *_CAT, O.summary(size=64), _FPR, out="select owner, round(exp(sum((4 - level) * ln(p))), 9) as none, round(exp(sum(greatest(0, 4 - level - greatest(0, 2 - level)) * ln(p))), 9) as some from p where level < 4 group by owner"))
def s_query_fpr(spark, d):
    i = _cat_index(spark, d, cfg=_SMALL)
    return S.query_fpr(i, 4).select("owner", F.round("p", 9).alias("none")).join(S.query_fpr(i, 4, 1).select("owner", F.round("p", 9).alias("some")), "owner")


@query(O.sql(O.everything(), *_CAT, out="select owner, 12 * (1024 / 8 + 8)::double as summary, sum(strlen(path) + 8)::double as counts from cnt group by owner"))
def s_size(spark, d):
    i = _cat_index(spark, d)
    exact = S.size_bytes(S.Index("counts", i.cfg, None, None, i.counts, i.totals))
    return S.size_bytes(i).withColumnRenamed("bytes", "summary").join(exact.withColumnRenamed("bytes", "counts"), "owner")


@query(O.sql(O.everything(), *_CAT, O.summary(), "n as (select owner, level, bucket, count(*) as n from bk group by all)", out="select owner, level, bucket, pow(2, floor(log2(greatest(n / sum(n) over (partition by owner) * 12288, 4))))::bigint as bits from n"))
def s_tuned_bits(spark, d):
    return S.tuned_bits(_cat_index(spark, d).counts, IndexConfig())


@query(O.sql(O.everything(), *_CAT, O.summary(), out="select owner, level, bucket, len(b)::bigint as bits from filt"))
def s_packed(spark, d):
    return S.packed(_cat_index(spark, d).filters).groupBy("owner", "level", "bucket").agg(F.sum(F.bitmap_count("bitmap")).alias("bits"))


_PAIRS = "grp as (select owner, case when owner in ('article', 'passage', 'page', 'dialogue') then 'text' else 'rows' end as g from (select distinct owner from cnt))"


def _groups(i):
    return i.totals.select("owner", F.when(F.col("owner").isin("article", "passage", "page", "dialogue"), "text").otherwise("rows").alias("to"))


@query()
def s_merge_pairwise(spark, d):
    i = _cat_index(spark, d)
    return S.merge_pairwise(i, _groups(i))[1]


# -- clusters -----------------------------------------------------------------------------------------------------------------


@query(O.sql(O.doc_paths(), "docs as (select distinct doc_key from dp_all)", out=f"select doc_key, {O.random_owner(8)} as owner from docs"))
def c_random(spark, d):
    return C.random(C.documents(trees.all_paths(spark, d)), 8)


@query(O.sql(O.everything(), O.placed((4, 8, 16), ("clust",)), out="select doc_key, owner from own"))
def c_by_category(spark, d):
    owners = [F.concat(F.lit(f"clust/{c:02d}/"), C.category_owner(c)) for c in (4, 8, 16)]
    return C.documents(trees.all_paths(spark, d)).select("doc_key", F.explode(F.array(*owners)).alias("owner"))


_DOCS = ("own as (select distinct doc_key, doc_key as owner from dp)", O.counts(), O.summary())
_AFF = """fb as materialized (select owner, category, level, bucket, unnest(b) as bit from filt join (select distinct doc_key as owner, category from dp) using (owner)),
cbit as (select distinct category as cluster, level, bit from fb),
nb as (select cluster, level, count(*) as nb from cbit group by all),
ov as (select f.owner as doc, c.cluster, f.level, f.bucket, count(*) as k from fb f join cbit c using (level, bit) group by all),
na as (select owner, level, bucket, len(b) as na from filt),
sums as (select doc, cluster, sum(v.val * (k / (na + nb - k)::double)) as sim from ov join nb using (cluster, level) join na on na.owner = ov.doc and na.level = ov.level and na.bucket = ov.bucket join vals v on v.owner = ov.doc and v.level = ov.level and v.bucket = ov.bucket group by all),
aff as (select tot.owner as doc, c.cluster, coalesce(sim, 0) as sim from tot cross join (select distinct cluster from cbit) c left join sums on sums.doc = tot.owner and sums.cluster = c.cluster)"""


@query(O.sql(O.everything(), *_DOCS, _AFF, out="select doc, cluster, round(sim + 1e-9, 5) as sim from aff"))
def c_affinity(spark, d):
    """Affinity of every document to every category; the SQL asks for each document, not for each different tree."""
    p = saved(trees.all_paths(spark, d))
    sims = C.affinities(p, C._kept(C.cluster_index(p, F.col("category"), IndexConfig())), IndexConfig())
    return sims.select("doc", "cluster", F.round(F.col("sim") + 1e-9, 5).alias("sim"))  # ties go up in both engines


@query(O.sql(O.everything(), *_DOCS, _AFF, out="select doc as doc_key, cluster as owner from (select *, row_number() over (partition by doc order by round(sim, 9) desc, cluster) as r from aff) where r = 1"))
def c_assign_epoch(spark, d):
    """Every document's nearest category, once for each different tree; the SQL asks for each document."""
    p = saved(trees.all_paths(spark, d))
    return C.by_affinity(p, C._kept(C.cluster_index(p, F.col("category"), IndexConfig())), IndexConfig())


@query(O.sql(O.everything(), *_CAT, O.summary(), _PAIRS, out="select g as owner, level, bucket, sum(n_paths)::bigint as n_paths, round(sum(sum_freq) / sum(n_paths), 6) as val from vals join grp using (owner) group by g, level, bucket"))
def c_merge_weighted(spark, d):
    i = _cat_index(spark, d)
    return S.merge_weighted(i, _groups(i))[1].select("owner", "level", "bucket", "n_paths", _r(F.col("val"), "val"))


_DIST = O.distances()


@query(O.sql(O.everything(), *_CAT, O.summary(), _DIST, out="select a, b, round(dist, 6) as dist from dist"))
def c_distance(spark, d):
    return S.distance(_cat_index(spark, d)).select("a", "b", _r(F.col("dist"), "dist"))


@query(O.sql(O.everything(("page",)), *_DOCS, _DIST, out="select a, b, round(dist, 6) as dist from dist order by round(dist, 9) desc, a, b limit 1"))
def c_split_seeds(spark, d):
    """The two least alike pages: different trees in pairs of blocks; the SQL compares all pages."""
    return C.split_seeds(saved(trees.paths(spark, d, "page"))).select("a", "b", _r(F.col("dist"), "dist"))


_SPLIT = """seed as (select a, b from dist order by round(dist, 9) desc, a, b limit 1),
sb as (select o, level, b from (select 'first' as o, level, list_distinct(flatten(list(f.b))) as b from filt f join seed on f.owner = seed.a group by level union all select 'second', level, list_distinct(flatten(list(f.b))) from filt f join seed on f.owner = seed.b group by level)),
so as (select f.owner, s.o, f.level, f.bucket, len(list_intersect(f.b, s.b)) as k, len(f.b) + len(s.b) as n from filt f join sb s using (level)),
sv as (select so.owner, o, round(sum(v.val * (k / (n - k)::double)), 9) as sim from so join vals v using (owner, level, bucket) group by all)"""


@query(O.sql(O.everything(("page", "dialogue")), *_DOCS, _DIST, _SPLIT, out="select owner as doc_key, case when owner = (select a from seed) then 'first' when owner = (select b from seed) then 'second' else o end as owner from (select *, row_number() over (partition by owner order by sim desc, o) as r from sv) where r = 1"))
def c_split(spark, d):
    """A cluster of all pages and dialogues in two."""
    return C.split(saved(trees.all_paths(spark, d, ("page", "dialogue"))), "first", "second")


def _maintained(spark, d, update: bool):
    """Counting filters and values of all articles' cluster, merged from documents' summaries, once the documents of every third number
    are taken out and, for an update, put in again with their new trees."""
    p = saved(trees.paths(spark, d, "article"))
    docs = C._kept(C.document_index(p, IndexConfig()))
    to = docs.totals.select("owner", F.lit("article").alias("to"))
    f, v = (saved(x, 4) for x in S.merge_weighted(docs, to))
    those = saved(W.drawn_updates(p).select(F.col("doc_key").alias("owner")))
    gone = C._of(docs, those)
    if not update:
        return S.subtract(f, v, gone)
    came = C.document_index(W.changed(p).join(those.withColumnRenamed("owner", "doc_key"), "doc_key", "left_semi"), IndexConfig())
    return S.replaced(f, v, gone, came, to)


_DRAWN = "upd as (select doc_key, next from (select doc_key, ord, lead(doc_key) over (partition by floor(ord / 1000) order by ord) as next from (select distinct doc_key, ord from dp_all)) where ord % 3 = 0 and next is not null)"
_DELETED = (O.doc_paths(("article",)), _DRAWN, "dp as (select * from dp_all where doc_key not in (select doc_key from upd))", *_DOCS)
_UPDATED = (O.doc_paths(("article",)), _DRAWN, "dp as (select doc_key, path, freq from dp_all where doc_key not in (select doc_key from upd) union all select u.doc_key, p.path, p.freq from upd u join dp_all p on p.doc_key = u.next)", *_DOCS)
_CNT = f"b as (select level, bucket, unnest({O.bits('path', 1024)}) as bit from bk)"
for _n, _ctes, _up in (("c_delete", _DELETED, False), ("c_update", _UPDATED, True)):
    QUERIES[_n] = lambda spark, d, up=_up: _maintained(spark, d, up)[0].select("level", "bucket", "bit", "cnt")
    SQL[_n] = O.sql(*_ctes, _CNT, out="select level, bucket, bit::int as bit, count(*) as cnt from b group by all")
    QUERIES[_n + "_values"] = lambda spark, d, up=_up: _maintained(spark, d, up)[1].select("level", "bucket", "n_paths", "sum_freq", _r(F.col("val"), "val"))
    SQL[_n + "_values"] = O.sql(*_ctes, out="select level, bucket, sum(n_paths)::bigint as n_paths, sum(sum_freq)::bigint as sum_freq, round(sum(sum_freq) / sum(n_paths), 6) as val from vals group by level, bucket")


@query()
def c_kmeans(spark, d):
    """All documents by the clusters of K-means over a bounded sample (a parameter), without a look at categories."""
    return C.fitted(saved(trees.all_paths(spark, d)), ClusterConfig(clusters=8, iterations=10, sample=240))


@query()
def c_incremental(spark, d):
    f = trees.forest(spark, d)
    seeds = f.docs.groupBy("category").agg(F.min("doc_key").alias("doc_key")).select("doc_key", F.col("category").alias("owner"))
    return C.assign(f, seeds, epochs=2)


_JOINED = "edge as (select a, b from dist where dist < 0.75 union all select b, a from dist where dist < 0.75), joined(x, y) as (select owner, owner from tot union select w.x, e.b from joined w join edge e on e.a = w.y)"


@query(O.sql(O.everything(), *_CAT, O.summary(), _DIST, _JOINED, out='select x as owner, min(y) as "to" from joined group by x'))
def c_coalesce(spark, d):
    return C.coalesce(_cat_index(spark, d), 0.75)


_FEW = "n as (select owner, count(*) as n from own group by owner), both_ as (select a as owner, b as other, dist from dist union all select b, a, dist from dist), near_ as (select owner, other from (select *, row_number() over (partition by owner order by round(dist, 9), other) as r from both_) where r = 1)"


@query(O.sql(O.everything(), *_CAT, O.summary(), _DIST, _FEW, out='select n.owner, case when n.n < 200 then other else n.owner end as "to" from n left join near_ using (owner)'))
def c_absorbed(spark, d):
    """Categories of fewer than 200 documents join the one nearest to them."""
    sizes = C.documents(trees.all_paths(spark, d)).groupBy(F.col("category").alias("owner")).agg(F.count("*").alias("n"))
    return C.absorbed(_cat_index(spark, d), sizes, 200)


@query()
def c_route(spark, d):
    """The way of each query down the hierarchy of categories."""
    i = _cat_index(spark, d)
    s = Setup(spark, d)
    return C.route(i, C.hierarchy(i), W.query_index(s))


@query(O.sql(O.everything(), *_CAT, O.summary(), O.QUERIES, O.RUNS, O.query_affinity(), out="select split_part(query_id, '#', 2)::bigint as query_id, owner, round(sim, 6) as sim from qa"))
def c_query_affinity(spark, d):
    """Affinity of each query's own summary to each category."""
    s = Setup(spark, d)
    return S.affinity(W.query_index(s), _cat_index(spark, d)).select(F.expr("cast(substr(doc, 2) as bigint)").alias("query_id"), F.col("cluster").alias("owner"), _r(F.col("sim"), "sim"))


@query()
def c_hierarchy(spark, d):
    return C.hierarchy(_cat_index(spark, d))


@query(O.sql(O.doc_paths(), "own as (select distinct doc_key, category as owner from dp_all)", "n as (select owner, ceil(count(*) / 1000.0)::int as parts from own group by owner)", out=f"select owner, part::int as part, parts, ({O.hash31(chr(39) + chr(39) + ' || owner || ' + chr(39) + '/' + chr(39) + ' || part')} % 4)::int as worker from n, range(1000) r(part) where part < parts"))
def c_placement(spark, d):
    return C.placement(trees.all_paths(spark, d).select("doc_key", F.col("category").alias("owner")).distinct(), 4, 1000)


# -- top-k ----------------------------------------------------------------------------------------------------------------------

_LISTS = (*_EST8, O.lists())


def _lists8(spark, d):
    s = Setup(spark, d)
    return s, s.lists(s.index(s.placed((8,))))


@query(O.sql(*_LISTS, out="select query_id, owner, pos, units from ls"))
def t_local(spark, d):
    return _lists8(spark, d)[1]


@query(O.sql(*_LISTS, O.rounds(n=1), out="select query_id, owner, pos, units from r1"))
def t_round1(spark, d):
    s, ls = _lists8(spark, d)
    return T.eliminate_first(ls, s.k)


@query(O.sql(*_LISTS, O.rounds(), out="select query_id, owner, pos, units from r2"))
def t_round2(spark, d):
    s, ls = _lists8(spark, d)
    return T.eliminate(ls, s.k)[-1]


@query(O.sql(*_LISTS, O.merged("ls"), out="select query_id, rank, owner, pos, units from fin"))
def t_final(spark, d):
    """After two rounds of elimination; the SQL merges whole lists, which must not matter."""
    s, ls = _lists8(spark, d)
    return T.merge(T.eliminate(ls, s.k)[-1], s.k)


@query(O.sql(*_LISTS, out="select query_id, count(*) as sent from ls group by query_id"))
def t_naive(spark, d):
    s, ls = _lists8(spark, d)
    return T.naive(ls, s.k)[1]


_PROG = """pg as (select l.query_id, v as visited, l.owner, l.pos, l.units from ls l join ord o using (query_id, owner), range(1, 9) r(v) where o.visit <= v),
pk as (select *, row_number() over (partition by query_id, visited order by units, owner, pos) as rank from pg)"""
_PROG_OUT = "select query_id, visited::int as visited, rank::int as pos, units from pk where rank <= 20"


@query(O.sql(*_LISTS, "ord as (select query_id, owner, row_number() over (partition by query_id order by round(m, 9), owner) as visit from (select query_id, owner, avg(units) as m from ls group by all))", _PROG, out=_PROG_OUT))
def t_progressive_distance(spark, d):
    s, ls = _lists8(spark, d)
    return T.progressive(ls, T.order_by_distance(ls), s.k, 8)


_ORDERED = "ord as (select query_id, owner, row_number() over (partition by query_id order by round(sim, 9) desc, owner) as visit from qa)"


@query(O.sql(*_LISTS, O.query_affinity(), _ORDERED, _PROG, out=_PROG_OUT))
def t_progressive_affinity(spark, d):
    s = Setup(spark, d)
    idx = s.index(s.placed((8,)))
    return T.progressive(s.lists(idx), T.order_by_affinity(W.query_affinity(s, idx)), s.k, 8)


_FETCH = f"""fr as (select query_id, owner, rank, pos, units, split_part(query_id, '#', 2)::bigint as q from fin),
need as (select q, max(units) as units from fr group by q),
re as (select distinct l.query_id as q, l.units, '(^|/)' || array_to_string(list_transform(range(l.j), lambda i: (case when i = 0 then '' when (l.d >> i) & 1 = 1 then '/([^/]+/)*' else '/' end) || (case when (l.w >> i) & 1 = 1 then '[^/]+' else s.t[i + 1] end)), '') || '$' as re from lat l join need on need.q = l.query_id and l.units <= need.units join qs s on s.query_id = l.query_id),
pm as (select q, path, min(units) as units from re, (select distinct path from dp) where regexp_matches(path, re) group by all),
dm as (select q, doc_key, min(units) as units from dp join pm using (path) group by all),
de as (select o.owner, dm.q, dm.doc_key, row_number() over (partition by o.owner, dm.q order by dm.units, dm.doc_key) as pos from dm join own o using (doc_key))"""


@query(O.sql(*_LISTS, O.merged("ls"), _FETCH, out=f"select f.query_id, f.rank, e.doc_key, ({O.hash31('e.doc_key')} % 16)::int as site_id, case when ({O.hash31('e.doc_key')} % 16) % 4 <> 0 then 'site' else 'coordinator' end as via from fr f join de e on e.owner = f.owner and e.q = f.q and e.pos = f.pos"))
def t_fetch(spark, d):
    """Documents behind the results: a cluster's p-th entry is the p-th of its documents that match an edited form, nearest first."""
    s, ls = _lists8(spark, d)
    final = saved(T.merge(T.eliminate(ls, s.k)[-1], s.k), 1)
    entries = T.entries(s.paths, s.placed((8,)), s.forms, final, s.k).withColumn("site_id", (P.hash31(F.col("doc_key")) % 16).cast("int"))
    capable = spark.range(16).select(F.col("id").cast("int").alias("site_id"), (F.col("id") % 4 != 0).alias("capable"))
    return T.fetch(final, entries, capable)


# -- measures -------------------------------------------------------------------------------------------------------------------

_COSTS = (*_LISTS, O.rounds(), O.costs())


@query(O.sql(*_LISTS, O.rounds(), O.degrees(), out="select query_id, round::int as round, dropped::bigint as dropped, round(dropped / 160.0, 6) as degree from (" + O.dropped() + ")"))
def m_pruning(spark, d):
    s, ls = _lists8(spark, d)
    return T.pruning(ls, T.eliminate(ls, s.k), s.k, 8).select("query_id", "round", "dropped", _r(F.col("degree"), "degree"))


@query(O.sql(*_COSTS, out="select query_id, lookups, merged, processing from qc"))
def m_processing(spark, d):
    return W.query_costs(Setup(spark, d), (8,)).select("query_id", "lookups", "merged", "processing")


@query(O.sql(*_COSTS, out="select query_id, bytes::bigint as bytes from qb"))
def m_communication(spark, d):
    return W.query_costs(Setup(spark, d), (8,)).select("query_id", F.col("bytes").cast("bigint").alias("bytes"))


def _construction_sql(clusters, ctes=(O.everything(),), extra=""):
    return O.sql(*ctes, *_DOCS, "ex as (select owner, sum(strlen(path) + 8)::double as counts from cnt group by owner), sp as (select owner, (sum(len(b)) * 4 + count(*) * 8)::double as sparse from filt group by owner)",
        "per as (select unnest(['counts', 'sparse', 'dense']) as form, unnest([counts, sparse, 12 * (1024 / 8 + 8)::double]) as bytes from ex join sp using (owner))",
        out=f"select {extra}c::int as clusters, form, count(*) as docs, round(sum(bytes * c + (c - 1) * 8), 6) as bytes from per, (select unnest({list(clusters)}) as c) group by c, form")


@query(_construction_sql((8,)))
def m_construction(spark, d):
    return W.construction(trees.forest(spark, d), IndexConfig(), (8,))


_QUAL = lambda out: O.sql(O.everything(), *_CAT, O.summary(size=64), O.quality(size=64), out=f"select owner, {out} from qual")


@query(_QUAL("queries, absent, round(fp, 6) as fp"))
def m_fp_ratio(spark, d):
    return W.category_quality(spark, d).select("owner", "queries", "absent", _r(F.col("fp"), "fp"))


@query(_QUAL("round(error, 5) as error"))
def m_est_error(spark, d):
    return W.category_quality(spark, d).select("owner", F.round("error", 5).alias("error"))


_DIST_ORDER = "ord as (select query_id, owner, row_number() over (partition by query_id order by round(m, 9), owner) as visit from (select query_id, owner, avg(units) as m from ls group by all))"
_SEEN = "got as (select query_id, visited, units from pk where rank <= 20)"


@query(O.sql(*_LISTS, O.merged("ls"), _DIST_ORDER, _PROG, _SEEN, O.recalls("got"), out="select query_id, visited::int as visited, round(recall, 6) as recall, round(strict, 6) as strict from rec"))
def m_recall(spark, d):
    s, ls = _lists8(spark, d)
    r = T.recall(T.progressive(ls, T.order_by_distance(ls), s.k, 8), T.merge(ls, s.k), ("query_id", "visited"))
    return r.select("query_id", "visited", _r(F.col("recall"), "recall"), _r(F.col("strict"), "strict"))


@query(O.sql(O.everything(), O.placed((8,)), "n as (select owner, category, count(*) as n from own join docs using (doc_key) group by all)", out="select owner, sum(n)::bigint as docs, round(max(n) / sum(n), 6) as purity from n group by owner"))
def m_purity(spark, d):
    p = trees.all_paths(spark, d)
    docs = saved(C.documents(p))
    return C.purity(docs.select("doc_key", F.explode(F.array(F.concat(F.lit("rand/08/"), C.random_owner(8)), F.concat(F.lit("clust/08/"), C.category_owner(8)))).alias("owner")), docs).select("owner", "docs", _r(F.col("purity"), "purity"))


@query()
def m_purity_by_affinity(spark, d):
    """Of clusters found without a look at categories."""
    s = Setup(spark, d)
    return C.purity(s.by_affinity((8,)), C.documents(s.paths)).select("owner", "docs", _r(F.col("purity"), "purity"))


_TWIG = f"""prun as (select distinct array_to_string(t[i + 1 : k + 1], '/') as sub, k - i as level from (select t, i, unnest(range(i, least(len(t), i + 3))) as k from (select string_split(p, '/') as t, unnest(range(len(string_split(p, '/')))) as i from (values ('order/status/f'), ('order/items/item/returned'), ('order/priority/p1')) v(p)))),
subs as (select sub, level, {O.bits('sub', 1024)} as b from prun),
hit as (select f.owner, s.sub, avg(v.val) as est from subs s join filt f on f.level = s.level and list_has_all(f.b, s.b) join vals v on v.owner = f.owner and v.level = f.level and v.bucket = f.bucket group by 1, 2)"""


@query(O.sql(O.everything(), *_CAT, O.summary(), _TWIG, out="select owner, round(min(coalesce(est, 0)), 6) as est from tot cross join subs left join hit using (owner, sub) group by owner"))
def s_estimate_twig(spark, d):
    """Estimates of a branching query: the least of its pieces'."""
    return M.twig_estimate(_cat_index(spark, d), "//order[status/f][items/item/returned]/priority/p1", spark).select("owner", _r(F.col("est"), "est"))


# -- workloads ------------------------------------------------------------------------------------------------------------------

for _n, _f in W.ALL.items():
    QUERIES[_n] = _f
_BASE = (O.everything(), O.placed(W.CLUSTERS), O.counts(), O.summary(), O.QUERIES, O.LATTICE, O.RUNS)


def _block(*ctes, out):
    return "(" + O.sql(*ctes, out=out) + ")"


def _one(kind):
    return _block(*_BASE, O.estimates(kind), O.lists(), O.rounds(), O.degrees(), out=f"select '{kind}' as kind, placement, clusters, round::int as round, degree from deg")


SQL["w_prune_clusters"] = _one("level_freq") + " union all " + _one("counts")
SQL["w_rounds"] = O.sql(*_LISTS, O.rounds(n=4), O.degrees(4), out="select placement, clusters, round::int as round, degree from deg")
SQL["w_motivation"] = O.sql(
    "g as (select o_orderstatus = 'F' as f, o_orderkey % 48 as r, count(*) as m from orders group by all)",
    "own as (select p, n, case when p = 'rand' then r % n when f then 0 else 1 + r % (n - 1) end as c, f, m from g, (values ('clust'), ('rand')) a(p), (values (2), (4), (8), (16), (24)) b(n))",
    "tot as (select p, n, c, coalesce(sum(m) filter (f), 0) as near, sum(m) as every from own group by p, n, c)",
    "ls as materialized (select p || '/' || n || '#0' as query_id, c as owner, pos, case when pos <= near then 0 else 3 end as units from tot, range(1, 21) x(pos) where pos <= every)", O.rounds(),
    "gone as (select query_id, (select count(*) from ls a where a.query_id = q.query_id) - (select count(*) from r2 b where b.query_id = q.query_id) as d from (select distinct query_id from ls) q)",
    out=f"select placement, clusters, round(d / (20.0 * clusters), 6)::double as degree, round(case placement when 'clust' then (clusters - 1) / clusters::double else 0 end, 6) as expected from (select {O.CONF}, d from gone)")
_TO8 = (O.placed((8,)), O.counts(), O.summary(), O.QUERIES, O.LATTICE, O.RUNS, O.estimates(), O.lists(), O.rounds(), O.degrees())
SQL["w_scaling"] = " union all ".join(_block(O.collection(n), *_TO8, out=f"select {n if n else '(select count(distinct doc_key) from dp)'}::int as docs, placement, clusters, round::int as round, degree from deg") for n in (50, 200, 500, None))
_ALL_COSTS = (*_BASE, O.estimates(), O.lists(), O.rounds(), O.costs())
SQL["w_processing"] = O.sql(*_ALL_COSTS, "m as (select placement, clusters, round(avg(lookups), 6) as lookups, round(avg(merged), 6) as merged, round(avg(processing), 6) as processing from qc group by all)", out="select *, round(lookups / processing, 6) as search_share from m")
SQL["w_communication"] = O.sql(*_ALL_COSTS, out="select placement, clusters, round(avg(bytes), 6) as bytes from qb group by all")
SQL["w_build_clusters"] = _construction_sql(W.CLUSTERS)
SQL["w_build_docs"] = " union all ".join("(" + _construction_sql((8,), (O.collection(n),), f"{n if n else '(select count(distinct doc_key) from dp)'}::int as asked, ") + ")" for n in (50, 100, 200, 500, None))
_MEAN = "select split_part(query_id, '/', 1) as placement, split_part(split_part(query_id, '#', 1), '/', 2)::int as clusters, visited::int as visited, round(avg(recall), 6) as recall, round(avg(strict), 6) as strict from rec group by all"
SQL["w_progressive_distance"] = O.sql(*_LISTS, O.merged("ls"), _DIST_ORDER, _PROG, _SEEN, O.recalls("got"), out=_MEAN)
SQL["w_progressive_affinity"] = O.sql(*_LISTS, O.merged("ls"), O.query_affinity(), _ORDERED, _PROG, _SEEN, O.recalls("got"), out=_MEAN)
SQL["w_influence_k"] = O.sql(*_EST8, f"""pool as (select round(avg(n), 6) as p from (select cid, sum(e) as n from (select {O.CID} as cid, owner, max(est) as e from ef where units <= 2 group by all) group by cid)),
ks as (select share, greatest(1, floor(p * share / 800))::int as k from pool, (values (10), (20), (30), (40), (50)) v(share)),
tops as (select {O.CID} as query_id, owner, units, floor(max(est)) as m from ef where est >= 1 group by all),
ls as materialized (select share, k, query_id, owner, pos, min(units) as units from (select share, k, query_id, owner, units, unnest(range(1, least(k, m)::bigint + 1)) as pos from tops, ks) group by all),
b1 as (select share, query_id, min(units) as bound from ls where pos = k group by all),
r1 as materialized (select ls.* from ls left join b1 using (share, query_id) where bound is null or units <= bound),
e2 as (select share, query_id, owner, max(units) as u, max(pos) as p from r1 group by all),
m2 as (select distinct on (share, query_id) share, query_id, u as mu, p as mp from e2 order by share, query_id, u, p desc),
r2 as (select r1.* from r1 join m2 using (share, query_id) where units <= mu or pos + mp <= k),
gone as (select share, k, split_part(query_id, '/', 1) as placement, count(*) as n from ls group by all),
left2 as (select share, split_part(query_id, '/', 1) as placement, count(*) as m from r2 group by all)""", out="select share::int as share, k, placement, round((n - coalesce(m, 0)) / (k * 8.0 * 12), 6) as degree from gone left join left2 using (share, placement)")
SQL["w_early_stop"] = " union all ".join(_block(*_EST8, O.lists(), _EARLY.replace("pos = 5", f"pos = {-(-20 // x)}").replace("c * 5", f"c * {-(-20 // x)}"), f"m as (select split_part(e.query_id, '/', 1) as placement, coalesce(full_, deepest) as f, least(coalesce(full_, deepest), coalesce(bound, full_, deepest)) as e from (select {O.CID} as query_id, owner, deepest from ends) e left join own1 using (query_id, owner) left join enough using (query_id))", out=f"select {x}::int as x, placement, round(avg(f), 6) as alone, round(avg(e), 6) as early, round(round(avg(f), 6) - round(avg(e), 6), 6) as saved from m group by placement") for x in (1, 2, 4, 8))
_SITES = "docs as (select distinct doc_key, category from dp),\nown as materialized (" + " union all ".join(f"select doc_key, 'site/{n}/' || {O.random_owner(n)} as owner from docs" for n in (16, 32, 64)) + ")"
SQL["w_naive"] = _block(O.everything(), _SITES, O.counts(), O.summary(), O.QUERIES, O.LATTICE, O.RUNS, O.estimates(), O.lists(), f"n as (select {O.CONF}, count(*) as sent from ls group by all)", out="select 'naive' as method, clusters, round(sent / 12.0, 6) as entries, round(clusters * 64 + sent / 12.0 * 64, 6) as bytes from n") + " union all " + _block(*_ALL_COSTS, out="select placement, clusters, round(avg(m), 6), round(avg(bytes), 6) from qb join (select query_id, merged as m from qw) using (query_id) where clusters = 8 group by all")
_SIZED = lambda own, bits: " union all ".join(
    _block(O.everything(), own, O.counts(), O.summary(kind, size=b), O.quality(kind, size=b), "full_ as (select owner, sum(strlen(path) + 8) as c from cnt group by owner)", out=f"select owner, '{kind}' as kind, {b}::int as bits, round({(1 if kind == 'freq' else 3) * 4 * ((3 if kind == 'freq' else 1) * b / 8 + 8)}::double, 6) as bytes, round({(1 if kind == 'freq' else 3) * 4 * ((3 if kind == 'freq' else 1) * b / 8 + 8)} / c, 4) as share, absent, round(fp, 6) as fp, round(error, 5) as error from qual join full_ using (owner)")
    for b in bits for kind in ("level_freq", "freq_level", "freq"))
SQL["w_summary_clustered"] = _SIZED(_CAT_OWN, W.SIZES)
SQL["w_summary_random"] = _SIZED("docs as (select distinct doc_key from dp), own as (select doc_key, " + O.random_owner(8) + " as owner from docs)", W.SIZES)
SQL["w_ablation"] = " union all ".join(
    _block(O.everything(), "own as (select distinct doc_key, '0000' as owner from dp)", O.counts(c.levels), O.summary(buckets=c.buckets, size=c.bits, levels=c.levels, hashes=c.hashes, policy=c.policy), O.quality(size=c.bits, levels=c.levels, hashes=c.hashes), out=f"select {c.levels}::int as levels, {c.buckets}::int as buckets, {c.hashes}::int as hashes, {c.bits}::int as bits, '{c.policy}' as policy, round(fp, 6) as fp, round(error, 5) as error from qual")
    for c in W.ABLATION)
