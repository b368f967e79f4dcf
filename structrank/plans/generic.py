"""Queries of the operators around the methods (o_): scans, joins, aggregates, windows, sets, functions, streams; with their SQL."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from structrank.operators import relational as X
from structrank.plans.oracle import PAGES, bits, doc_paths, hash31, label
from structrank.session import checkpoint_dir, saved
from structrank.streaming import arrivals as A

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add



def _t(spark, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


@query("select o_orderkey, o_totalprice from orders where o_orderstatus = 'F' and o_totalprice > 300000")
def o_scan_prune(spark, d):
    return _t(spark, d, "orders").where("o_orderstatus = 'F' and o_totalprice > 300000").select("o_orderkey", "o_totalprice")


@query("select p_partkey, p_name from part where p_size between 10 and 20 and p_type in (select distinct p_type from part where p_type like '%A%') and not p_brand is null and regexp_matches(p_name, '[aeiou]')")
def o_filter(spark, d):
    return _t(spark, d, "part").where("p_size between 10 and 20 and p_type like '%A%' and p_brand is not null and p_name rlike '[aeiou]'").select("p_partkey", "p_name")


_JO = "select o_orderstatus as status, l_returnflag as flag, count(*) as n, round(sum(l_extendedprice), 2) as total from {j} group by all"


def _joined(name: str, how: str, hint: str | None, sql: str):
    def f(spark, d):
        o = _t(spark, d, "orders").select("o_orderkey", "o_orderstatus")
        li = _t(spark, d, "lineitem").select("l_orderkey", "l_returnflag", "l_extendedprice")
        j = o.join(li.hint(hint) if hint else li, F.col("o_orderkey") == F.col("l_orderkey"), how)
        return j.groupBy(F.col("o_orderstatus").alias("status"), F.col("l_returnflag").alias("flag")).agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total"))

    f.__name__ = name
    query(_JO.format(j=sql))(f)


_ON = "on o_orderkey = l_orderkey"
for _name, _how, _hint, _kind in (("inner", "inner", None, "join"), ("left", "left", None, "left join"), ("full", "full", None, "full join"), ("shuffle_hash", "inner", "shuffle_hash", "join"), ("merge", "inner", "merge", "join")):
    _joined(f"o_join_{_name}", _how, _hint, f"orders {_kind} lineitem {_ON}")


@query("select n_name, r_name from nation join region on n_regionkey = r_regionkey")
def o_join_broadcast(spark, d):
    return _t(spark, d, "nation").join(F.broadcast(_t(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@query("select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_orderstatus = 'P')")
def o_join_semi(spark, d):
    return _t(spark, d, "customer").join(_t(spark, d, "orders").where("o_orderstatus = 'P'"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@query("select o_orderkey from orders where o_orderkey not in (select l_orderkey from lineitem)")
def o_join_anti(spark, d):
    return _t(spark, d, "orders").join(_t(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


@query("select a.r_name as a, b.r_name as b from region a, region b where a.r_regionkey < b.r_regionkey")
def o_join_theta(spark, d):
    r = _t(spark, d, "region")
    return r.select(F.col("r_name").alias("a"), F.col("r_regionkey").alias("x")).join(F.broadcast(r.select(F.col("r_name").alias("b"), F.col("r_regionkey").alias("y"))), F.col("x") < F.col("y")).select("a", "b")


@query("select band, count(*) as n from orders join (select i as band, i * 50000.0 as lo, (i + 1) * 50000.0 as hi from range(12) r(i)) on o_totalprice >= lo and o_totalprice < hi group by band")
def o_join_range(spark, d):
    bands = spark.range(12).select(F.col("id").alias("band"), (F.col("id") * 50000.0).alias("lo"), ((F.col("id") + 1) * 50000.0).alias("hi"))
    return X.range_join(_t(spark, d, "orders").select("o_totalprice"), bands, "o_totalprice", "lo", "hi", 50000.0).groupBy("band").agg(F.count("*").alias("n"))


_EV = "(select event_id, user_id, epoch_ms(ts)::bigint // 1000 as s, event_type, value from events)"


def _events(spark, d):
    return _t(spark, d, "events").select("event_id", "user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("s"), "event_type", "value")


@query(f"select a.event_id, max_by(b.event_id, (b.s, b.event_id)) as event_id_as_of from {_EV} a left join {_EV} b on a.user_id = b.user_id and b.event_type = 'purchase' and b.s <= a.s where a.event_type = 'click' group by 1")
def o_join_asof(spark, d):
    e = _events(spark, d)
    a, b = e.where("event_type = 'click'").select("event_id", "user_id", "s"), e.where("event_type = 'purchase'")
    last = X.top_per_group(b, ["user_id", "s"], [F.desc("event_id")], 1)
    return X.as_of(a, last.select("user_id", "s", "event_id"), "user_id", "s", ["event_id"]).select("event_id", "event_id_as_of")


@query(f"select a.event_id as a, b.event_id as b from {_EV} a join {_EV} b on a.user_id = b.user_id and a.event_id < b.event_id and a.s < b.s + 600 and b.s < a.s + 600")
def o_join_interval(spark, d):
    e = _events(spark, d)
    a = e.select("user_id", F.col("event_id").alias("a"), F.col("s").alias("a0"), (F.col("s") + 600).alias("a1"))
    b = e.select("user_id", F.col("event_id").alias("b"), F.col("s").alias("b0"), (F.col("s") + 600).alias("b1"))
    return X.interval_join(a, b, "user_id", ("a0", "a1"), ("b0", "b1"), 3600.0).where("a < b").select("a", "b")


@query("select count(*) as n from lineitem join orders on l_orderkey = o_orderkey")
def o_join_salted(spark, d):
    return X.salted_join(_t(spark, d, "lineitem").select(F.col("l_orderkey").alias("k"), "l_linenumber", "l_quantity", "l_extendedprice"), _t(spark, d, "orders").select(F.col("o_orderkey").alias("k")), "k", 4).agg(F.count("*").alias("n"))


@query("select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as q, round(avg(l_discount), 6) as disc, max(l_tax) as tax from lineitem group by all")
def o_agg_hash(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.avg("l_discount"), 6).alias("disc"), F.max("l_tax").alias("tax"))


@query("select o_orderstatus, count(distinct o_custkey) as customers, count(distinct o_orderpriority) as priorities from orders group by 1")
def o_agg_distinct(spark, d):
    return _t(spark, d, "orders").groupBy("o_orderstatus").agg(F.count_distinct("o_custkey").alias("customers"), F.count_distinct("o_orderpriority").alias("priorities"))


def _cubes(name: str, sql: str):
    def f(spark, d):
        _t(spark, d, "orders").createOrReplaceTempView("orders_o")
        return spark.sql(f"select o_orderstatus as status, o_orderpriority as priority, count(*) as n from orders_o group by {sql}")

    f.__name__ = name
    query(f"select o_orderstatus as status, o_orderpriority as priority, count(*) as n from orders group by {sql}")(f)


_cubes("o_agg_rollup", "rollup(o_orderstatus, o_orderpriority)")
_cubes("o_agg_cube", "cube(o_orderstatus, o_orderpriority)")
_cubes("o_agg_sets", "grouping sets ((o_orderstatus), (o_orderpriority), ())")


@query("select c_mktsegment, count(*) filter (c_acctbal < 0) as debit, count(*) filter (c_acctbal >= 0) as credit from customer group by 1")
def o_agg_pivot(spark, d):
    c = _t(spark, d, "customer").withColumn("kind", F.when(F.col("c_acctbal") < 0, "debit").otherwise("credit"))
    return c.groupBy("c_mktsegment").pivot("kind", ["debit", "credit"]).agg(F.count("c_custkey")).na.fill(0)


@query("select o_orderstatus, unnest(['lo', 'hi']) as bound, unnest([min(o_totalprice), max(o_totalprice)]) as value from orders group by 1")
def o_unpivot(spark, d):
    return _t(spark, d, "orders").groupBy("o_orderstatus").agg(F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi")).unpivot(["o_orderstatus"], ["lo", "hi"], "bound", "value")


@query("select o_orderstatus, count(distinct o_custkey % 4096)::bigint as bits from orders group by 1")
def o_bitmap(spark, d):
    v = F.pmod("o_custkey", F.lit(4096))
    per = _t(spark, d, "orders").groupBy("o_orderstatus", F.bitmap_bucket_number(v + 1).alias("page")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(v + 1)).alias("b"))
    return per.groupBy("o_orderstatus").agg(F.sum(F.bitmap_count("b")).alias("bits"))


@query("select o_custkey, o_orderkey, row_number() over w as r, ntile(4) over w as q, lag(o_orderkey) over w as prev, round(sum(o_totalprice) over (partition by o_custkey order by o_orderdate, o_orderkey rows unbounded preceding), 2) as run from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)")
def o_window_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    run = F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2)
    return _t(spark, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(w).alias("r"), F.ntile(4).over(w).alias("q"), F.lag("o_orderkey").over(w).alias("prev"), run.alias("run"))


@query("select p_partkey, rank() over w as r, dense_rank() over w as dr, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from part window w as (partition by p_brand order by p_size)")
def o_window_rank(spark, d):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return _t(spark, d, "part").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 25")
def o_topk(spark, d):
    return _t(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("select o_custkey, o_orderkey from (select *, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from orders) where r <= 3")
def o_topk_group(spark, d):
    return X.top_per_group(_t(spark, d, "orders"), ["o_custkey"], [F.desc("o_totalprice"), "o_orderkey"], 3).select("o_custkey", "o_orderkey")


_A, _B = "select o_custkey as k from orders where o_orderstatus = 'F'", "select o_custkey as k from orders where o_orderstatus = 'O'"


def _sets(name: str, f):
    def g(spark, d):
        o = _t(spark, d, "orders").select(F.col("o_custkey").alias("k"), "o_orderstatus")
        return f(o.where("o_orderstatus = 'F'").select("k"), o.where("o_orderstatus = 'O'").select("k"))

    g.__name__ = f"o_set_{name}"
    query(f"{_A} {name} {_B}")(g)


_sets("union", lambda a, b: a.union(b).distinct())
_sets("intersect", lambda a, b: a.intersect(b))
_sets("except", lambda a, b: a.subtract(b))


@query("select p_partkey, upper(substr(p_name, 1, 3)) || '-' || length(p_name) as a, replace(p_type, ' ', '_') as b, regexp_extract(p_brand, '([0-9]+)', 1) as c, levenshtein(p_name, p_type)::int as l from part")
def o_str(spark, d):
    return _t(spark, d, "part").select("p_partkey", F.concat(F.upper(F.substring("p_name", 1, 3)), F.lit("-"), F.length("p_name").cast("string")).alias("a"), F.replace(F.col("p_type"), F.lit(" "), F.lit("_")).alias("b"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("c"), F.levenshtein("p_name", "p_type").alias("l"))


@query("select year(o_orderdate)::int as y, month(o_orderdate)::int as m, count(*) as n, max(date_diff('day', date '1990-01-01', o_orderdate::date))::int as last from orders group by 1, 2")
def o_date(spark, d):
    return _t(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"), F.max(F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01"))).alias("last"))


@query("select p_partkey, round(ln(p_retailprice), 9) as a, round(pow(p_size, 1.5), 6) as b, ceil(p_retailprice / 7)::bigint as c, p_size % 7 as d, (p_size << 3)::int as e, bit_count(p_size)::int as f from part")
def o_math(spark, d):
    return _t(spark, d, "part").select("p_partkey", F.round(F.log("p_retailprice"), 9).alias("a"), F.round(F.pow("p_size", F.lit(1.5)), 6).alias("b"), F.ceil(F.col("p_retailprice") / 7).alias("c"), (F.col("p_size") % 7).alias("d"), F.shiftleft("p_size", 3).alias("e"), F.bit_count("p_size").alias("f"))


@query("select conv_id, turn, len(w)::int as n, array_to_string(list_sort(list_distinct(list_filter(w, lambda x: length(x) > 8))), ' ') as long from (select conv_id, turn, string_split(lower(text), ' ') as w from conversations)")
def o_array(spark, d):
    w = F.split(F.lower("text"), " ")
    return _t(spark, d, "conversations").select("conv_id", "turn", F.size(w).alias("n"), F.array_join(F.sort_array(F.array_distinct(F.filter(w, lambda x: F.length(x) > 8))), " ").alias("long"))


@query("select conv_id, role, n from (select conv_id, role, count(*) as n from conversations group by all) where n > 1")
def o_map(spark, d):
    per = _t(spark, d, "conversations").groupBy("conv_id", "role").agg(F.count("*").alias("n")).groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("role", "n"))).alias("m"))
    return per.select("conv_id", F.explode(F.map_filter("m", lambda k, v: v > 1)).alias("role", "n"))


@query("select event_type, (props->>'$.k') as k, count(*) as n from events group by all")
def o_json(spark, d):
    p = F.from_json("props", "k string").alias("p")
    return _t(spark, d, "events").select("event_type", p).groupBy("event_type", F.col("p.k").alias("k")).agg(F.count("*").alias("n"))


@query("select event_type, (props->>'$.k') as k, count(*) as n from events group by all")
def o_variant(spark, d):
    v = F.variant_get(F.parse_json("props"), "$.k", "string")
    return _t(spark, d, "events").groupBy("event_type", v.alias("k")).agg(F.count("*").alias("n"))


@query("select o_orderkey from orders o where o_totalprice > (select avg(o_totalprice) * 1.5 from orders i where i.o_orderpriority = o.o_orderpriority) and o_custkey in (select c_custkey from customer where c_acctbal > 0)")
def o_subquery(spark, d):
    _t(spark, d, "orders").createOrReplaceTempView("orders_q")
    _t(spark, d, "customer").createOrReplaceTempView("customer_q")
    return spark.sql("select o_orderkey from orders_q o where o_totalprice > (select avg(o_totalprice) * 1.5 from orders_q i where i.o_orderpriority = o.o_orderpriority) and o_custkey in (select c_custkey from customer_q where c_acctbal > 0)")


@query("with recursive " + PAGES.strip() + " select distinct doc_key, array_to_string(p[1:i], '/') as ancestor, path as descendant from (select doc_key, path, string_split(path, '/') as p, unnest(range(1, len(string_split(path, '/')))) as i from page_nodes)")
def o_containment(spark, d):
    from structrank.sources import trees

    return X.descendants(trees.page_nodes(_t(spark, d, "pages")).select("doc_key", "path"))


@query("""with recursive years as (select year(o_orderdate)::int as y, count(*) as n from orders group by 1), steps as (select y, n, row_number() over (order by y) as i from years),
c(i, y, total) as (select i, y, n from steps where i = 1 union all select s.i, s.y, c.total + s.n from c join steps s on s.i = c.i + 1) select y, total::bigint as total from c""")
def o_recursive(spark, d):
    """Orders up to each year, by recursion from year to year."""
    per = _t(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y")).agg(F.count("*").alias("n"))
    steps = per.select("y", "n", F.row_number().over(Window.orderBy("y")).alias("i"))  # a row a year
    saved(steps, 1).createOrReplaceTempView("order_years")
    return spark.sql("with recursive c(i, y, total) as (select i, y, n from order_years where i = 1 union all select s.i, s.y, c.total + s.n from c join order_years s on s.i = c.i + 1) select y, total from c")


@query("select time_bucket(interval '1 day', ts) as start, event_type, count(*) as n, round(sum(value), 4) as total from events group by all")
def o_window_tumbling(spark, d):
    e = _t(spark, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return e.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "total")


@query("select w as start, count(*) as n from (select ts, unnest([time_bucket(interval '12 hours', ts), time_bucket(interval '12 hours', ts) - interval '12 hours']) as w from events) group by w")
def o_window_sliding(spark, d):
    e = _t(spark, d, "events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day", "12 hours").alias("w")).agg(F.count("*").alias("n"))
    return e.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("select user_id, min(ts) as start, count(*) as n from (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as s from (select user_id, ts, (coalesce(ts >= lag(ts) over (partition by user_id order by ts) + interval '6 hours', true))::int as new from events)) group by user_id, s")
def o_window_session(spark, d):
    e = _t(spark, d, "events").withColumn("at", F.col("ts").cast("timestamp"))
    s = e.groupBy("user_id", F.session_window("at", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("select event_type, date_trunc('day', ts) as day, count(*) as n from events group by all")
def o_stream_tumbling(spark, d):
    return A.daily(spark, d)


@query("select event_id from events")
def o_stream_dedup(spark, d):
    return A.deduplicated(spark, d)


@query("select event_id, c_mktsegment as segment from events join customer on user_id = c_custkey")
def o_stream_join(spark, d):
    return A.with_customers(spark, d)


@query(f"""select bit::int as bit, count(*) as cnt from (select unnest({bits("'event/' || " + label('event_type'), 1024)}) as bit from events) group by bit""")
def o_stream_summary(spark, d):
    """A summary of sessions kept up by micro-batches; equals the one built at once (see the tests)."""
    return A.summary(spark, d)


@query()
def o_sketches(spark, d):
    o = _t(spark, d, "orders")
    return o.groupBy("o_orderstatus").agg(F.approx_count_distinct("o_custkey").alias("customers"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("hll"), F.percentile_approx("o_totalprice", 0.5).alias("median"))


@query("select p_brand, round(avg(p_size), 6) as mean, round(stddev_samp(p_size), 6) as sd, max_by(p_partkey, (p_retailprice, p_partkey)) as dearest from part group by 1")
def o_agg_stats(spark, d):
    return _t(spark, d, "part").groupBy("p_brand").agg(F.round(F.avg("p_size"), 6).alias("mean"), F.round(F.stddev_samp("p_size"), 6).alias("sd"), F.max_by("p_partkey", F.struct("p_retailprice", "p_partkey")).alias("dearest"))


@query("select p_partkey, length(p_name) * 2 as n from part")
def o_udf_arrow(spark, d):
    @F.pandas_udf("long")
    def twice(s: pd.Series) -> pd.Series:
        return s.str.len() * 2

    return _t(spark, d, "part").select("p_partkey", twice("p_name").alias("n"))


@query("select l_returnflag, round(sum(l_quantity * l_extendedprice) / sum(l_quantity), 4) as w from lineitem group by 1")
def o_udaf(spark, d):
    @F.pandas_udf("double")
    def weighted(v: pd.Series, w: pd.Series) -> float:
        return float((v * w).sum() / w.sum())

    return _t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(weighted("l_extendedprice", "l_quantity"), 4).alias("w"))


@query("with recursive " + PAGES.strip() + " select page_id, path, count(*) as n from page_nodes group by all")
def o_udtf(spark, d):
    """The parser for hostile pages, as a table function: the same tree as the native one."""
    from structrank.sources.web_pages import shred_udtf

    spark.udtf.register("shred_page", shred_udtf())
    _t(spark, d, "pages").createOrReplaceTempView("pages_u")
    return spark.sql("select page_id, path, count(*) as n from pages_u, lateral shred_page(html) group by page_id, path")


@query("with recursive " + doc_paths(("order",)) + " select doc_key, path from dp_all where regexp_matches(path, '(^|/)items/(.+/)?o$')")
def o_sql_surface(spark, d):
    """Matching from SQL, by the temporary function."""
    from structrank.functions.sql import register
    from structrank.sources import trees

    register(spark)
    trees.paths(spark, d, "order").createOrReplaceTempView("order_paths")
    return spark.sql("select doc_key, path from order_paths where path_matches(path, '//items//o')")


@query("""with e as (select distinct list_slice(regexp_extract_all(lower(url), '[a-z]+'), 1, 3) as w from pages)
select '//' || array_to_string(w, '/') as text, u::int as units, count(*) as forms from (select w, len(w) - j + bit_count(m::int) + bit_count(x::int) as u from e, range(1, 4) a(j), range(8) b(m), range(4) c(x) where j <= len(w) and m < (1 << j) and x < (1 << (j - 1))) group by all""")
def o_relaxations(spark, d):
    """Forms by units of the path expressions that the first words of pages' addresses make, from the table function."""
    from structrank.functions.sql import register

    register(spark)
    words = F.slice(F.regexp_extract_all(F.lower("url"), F.lit("[a-z]+"), F.lit(0)), 1, 3)
    _t(spark, d, "pages").where(F.size(words) > 0).select(F.concat(F.lit("//"), F.array_join(words, "/")).alias("text")).distinct().createOrReplaceTempView("page_words")
    return spark.sql("select text, units, count(*) as forms from page_words, lateral relaxations(text, 9) group by text, units")


@query("""with tok as (select item_id, unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) as term from benchmark),
tf as (select item_id, term, count(*) as tf from tok group by all), df as (select term, count(*) as df from tf group by term), n as (select count(distinct item_id) as n from benchmark),
w as (select item_id, term, tf * ln((n + 1) / df::double) as w from tf join df using (term), n), norm as (select item_id, sqrt(sum(w * w)) as norm from w group by 1),
sim as (select item_id, sum(w / norm) / sqrt(3.0) as sim from w join norm using (item_id) where term in ('the', 'and', 'thble') group by 1)
select 'passage:' || item_id as doc_key, round(0.5 * (1 - coalesce(sim, 0)), 6) as dist from benchmark left join sim using (item_id)""")
def o_content(spark, d):
    """Passages nearest to words and to a path expression together."""
    from structrank.operators import extensions as E
    from structrank.sources import trees

    b = _t(spark, d, "benchmark").select(F.concat(F.lit("passage:"), "item_id").alias("doc_key"), "text")
    sims = E.content_similarity(E.terms(b, "doc_key", "text"), "doc_key", ["the", "and", "thble"])
    far = trees.paths(spark, d, "passage").groupBy("doc_key").agg((1 - F.max((F.col("path") == "passage/content/body/para").cast("double"))).alias("dist"))
    return E.combined(far, sims, "doc_key").select("doc_key", F.round("dist", 6).alias("dist"))


@query('select c::int as clusters, count(*) as customers, 1.0::double as "full", round(greatest(1, c / 4.0), 6)::double as ring, round(greatest(1, 2 - 2.0 / c), 6)::double as star, round(greatest(1, log2(c) / 2), 6)::double as cube from (select count(*) as c from orders group by o_custkey) group by c')
def o_overlay(spark, d):
    """Hops of a message between the orders of a customer, were each a cluster, by topology."""
    from structrank.operators.extensions import hops

    n = _t(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").cast("int").alias("clusters")).groupBy("clusters").agg(F.count("*").alias("customers"))
    return n.select("clusters", "customers", *[F.round(hops(F.col("clusters"), t), 6).alias(t) for t in ("full", "ring", "star", "cube")])


@query("select f as format, n_nationkey, n_name from nation, (values ('csv'), ('json'), ('orc'), ('parquet')) v(f)")
def o_formats(spark, d):
    """A table written and read again in each format, with its schema given."""
    n, out = _t(spark, d, "nation").select("n_nationkey", "n_name"), None
    at = f"{checkpoint_dir(spark)}/formats/{uuid.uuid4().hex}"
    for f in ("csv", "json", "orc", "parquet"):
        n.write.format(f).save(f"{at}/{f}")
        one = spark.read.format(f).schema(n.schema).load(f"{at}/{f}").select(F.lit(f).alias("format"), "*")
        out = one if out is None else out.union(one)
    return out


@query("select sum(length(n_name) + 1)::bigint as bytes, count(*) as lines from nation")
def o_files(spark, d):
    """Text files, as lines and as binary contents."""
    at = f"{checkpoint_dir(spark)}/files/{uuid.uuid4().hex}"
    _t(spark, d, "nation").select(F.col("n_name").alias("value")).write.text(at)
    size = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt").load(at).agg(F.sum("length").alias("bytes"))
    return size.crossJoin(spark.read.text(at).agg(F.count("*").alias("lines")))  # one row each


@query("select l_returnflag, count(*) as n, round(sum(l_quantity), 2) as quantity from lineitem where l_returnflag = 'R' group by 1")
def o_sink_partitioned(spark, d):
    """A table in folders by a column; a filter on it reads one of them."""
    at = f"{checkpoint_dir(spark)}/partitioned/{uuid.uuid4().hex}"
    _t(spark, d, "lineitem").select("l_returnflag", "l_quantity").repartition("l_returnflag").write.partitionBy("l_returnflag").parquet(at)
    return spark.read.parquet(at).where("l_returnflag = 'R'").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("select o_orderkey, count(*) as n from orders join lineitem on l_orderkey = o_orderkey group by 1")
def o_sink_bucketed(spark, d):
    """Two tables bucketed alike, joined without a shuffle."""
    run = uuid.uuid4().hex
    at = f"{checkpoint_dir(spark)}/bucketed/{run}"
    for name, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        _t(spark, d, name).select(key).write.option("path", f"{at}/{name}").bucketBy(8, key).sortBy(key).saveAsTable(f"{name}_{run}")
    o, li = spark.table(f"orders_{run}"), spark.table(f"lineitem_{run}")
    return o.join(li.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n"))


@query(f"select doc_id, lang from documents where {hash31('doc_id::varchar')} < (case lang when 'en' then 0.2 when 'de' then 0.5 else 0.05 end) * 2147483648")
def o_sample_stratified(spark, d):
    """A share of each language's documents; a sample is what the operator is for."""
    return X.stratified(_t(spark, d, "documents").select("doc_id", "lang"), F.col("doc_id").cast("string"), F.col("lang"), {"en": 0.2, "de": 0.5}, 0.05)
