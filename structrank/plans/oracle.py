"""SQL for DuckDB that derives the catalogue's results from the base tables by other routes than the engine's: trees by recursion
and unions, the lattice by breadth-first edits, filters as lists that must hold all bits, estimates by joins over runs."""

from __future__ import annotations

_LABEL = "regexp_replace(lower({}), '[^a-z0-9]', '_', 'g')"
_VOID = "'area','base','br','col','embed','hr','img','input','link','meta','source','track','wbr'"
_LINES = "len(string_split({}, chr(10)))"


def label(x: str) -> str:
    return _LABEL.format(x)


def md5n(x: str, at: int = 1) -> str:
    return f"('0x' || substr(md5({x}), {at}, 8))::BIGINT"


def hash31(x: str) -> str:
    return f"({md5n(x)} % 2147483648)"


PAGES = f"""
tags as (select page_id, list_transform(regexp_extract_all(html, '<(/?[a-zA-Z][a-zA-Z0-9]*)', 1), lambda x: lower(x)) as t from pages),
walk as (select page_id, t, 0 as i, []::varchar[] as stack, null::varchar as path from tags
  union all
  select page_id, t, i + 1,
    case when t[i + 1] in ({_VOID}) then stack
         when t[i + 1][1] <> '/' then list_append(stack, t[i + 1])
         when list_contains(stack, t[i + 1][2:]) then stack[1 : len(stack) - list_position(list_reverse(stack), t[i + 1][2:])]
         else stack end,
    case when t[i + 1][1] <> '/' then array_to_string(list_append(stack, t[i + 1]), '/') end
  from walk where i < len(t)),
page_nodes as (select 'page:' || page_id as doc_key, page_id, path, row_number() over (partition by page_id order by i) - 1 as node_id from walk where path is not null)
"""

_ARTICLE = f"""
select 'article:' || d.doc_id as doc_key, 'article' as category, d.doc_id as ord, unnest([
  {{'path': 'article', 'freq': 1}}, {{'path': 'article/meta', 'freq': 1}}, {{'path': 'article/meta/lang', 'freq': 1}}, {{'path': 'article/meta/lang/' || {label('d.lang')}, 'freq': 1}}, {{'path': 'article/meta/source', 'freq': 1}},
  {{'path': 'article/content', 'freq': 1}}, {{'path': 'article/content/body', 'freq': 1}}, {{'path': 'article/content/body/para', 'freq': {_LINES.format('d.text')}}},
  {{'path': 'article/review', 'freq': (l.doc_id is not null)::int}}, {{'path': 'article/review/' || case when l.quality = 1 then 'good' else 'poor' end, 'freq': (l.doc_id is not null)::int}}, {{'path': 'article/review/toxic', 'freq': coalesce(l.toxic, 0)}}], recursive := true)
from documents d left join labels l using (doc_id)"""
_PASSAGE = f"""
select 'passage:' || item_id, 'passage', item_id, unnest([{{'path': 'passage', 'freq': 1}}, {{'path': 'passage/meta', 'freq': 1}}, {{'path': 'passage/meta/item', 'freq': 1}}, {{'path': 'passage/content', 'freq': 1}},
  {{'path': 'passage/content/body', 'freq': 1}}, {{'path': 'passage/content/body/para', 'freq': {_LINES.format('text')}}}], recursive := true) from benchmark"""
_DIALOGUE = f"""
select 'dialogue:' || conv_id, 'dialogue', conv_id, p, sum(f) from (
  select distinct conv_id, 'dialogue' as p, 1 as f from conversations
  union all select conv_id, 'dialogue/turn', 1 from conversations
  union all select conv_id, 'dialogue/turn/' || {label('role')}, 1 from conversations
  union all select conv_id, 'dialogue/turn/' || {label('role')} || '/para', {_LINES.format('text')} from conversations) group by 1, 2, 3, 4"""
_ORDER = f"""
select 'order:' || k, 'order', k, p, sum(f) from (
  select o_orderkey as k, unnest(['order', 'order/status', 'order/status/' || {label('o_orderstatus')}, 'order/priority', 'order/priority/p' || o_orderpriority[1]]) as p, 1 as f from orders
  union all select distinct o_orderkey, 'order/items', 1 from orders join lineitem on l_orderkey = o_orderkey
  union all select o_orderkey, unnest(['order/items/item', 'order/items/item/' || case l_returnflag when 'R' then 'returned' when 'A' then 'accepted' else 'none' end, 'order/items/item/ship', 'order/items/item/ship/' || lower(l_linestatus)]), 1
    from orders join lineitem on l_orderkey = o_orderkey where l_linestatus in ('O', 'F')) group by 1, 2, 3, 4"""


def _party(kind: str) -> str:
    a, key = kind[0], {"customer": "c_custkey", "supplier": "s_suppkey"}[kind]
    more = f", 'party/segment', 'party/segment/' || {label('c_mktsegment')}" if a == "c" else ""
    base = f"""select {key} as k, unnest(['party', 'party/name', 'party/account', 'party/account/' || case when {a}_acctbal < 0 then 'debit' else 'credit' end, 'party/address', 'party/address/nation',
      'party/address/nation/region', 'party/address/nation/region/' || {label('r_name')}{more}]) as p, 1 as f from {kind} join nation on n_nationkey = {a}_nationkey join region on r_regionkey = n_regionkey"""
    if a == "s":
        offers = f"select distinct l_suppkey as k, l_partkey, {label('p_type')} as t from lineitem join part on p_partkey = l_partkey join supplier on s_suppkey = l_suppkey"
        base += f" union all select distinct k, 'party/offers', 1 from ({offers}) union all select k, unnest(['party/offers/parts', 'party/offers/parts/' || t]), 1 from ({offers})"
    return f"select '{kind}:' || k, '{kind}', k, p, sum(f) from ({base}) group by 1, 2, 3, 4"


_SESSION = f"""
select 'session:' || user_id || ':' || day, 'session', user_id * 100000 + date_diff('day', date '1970-01-01', day), p, sum(f) from (
  select distinct user_id, ts::date as day, 'session' as p, 1 as f from events
  union all select user_id, ts::date, unnest(['session/event', 'session/event/' || {label('event_type')}, 'session/event/' || {label('event_type')} || '/props']), 1 from events
  union all select user_id, ts::date, 'session/event/' || {label('event_type')} || '/props/k', (json_extract(props, '$.k') is not null)::int from events) group by 1, 2, 3, 4"""
_PAGE = "select doc_key, 'page', page_id, path, count(*) from page_nodes group by 1, 2, 3, 4"
CATEGORY = {"article": _ARTICLE, "passage": _PASSAGE, "dialogue": _DIALOGUE, "order": _ORDER, "customer": _party("customer"), "supplier": _party("supplier"), "session": _SESSION, "page": _PAGE}


def doc_paths(categories: tuple[str, ...] | None = None) -> str:
    """CTE dp_all(doc_key, category, ord, path, freq) of categories."""
    chosen = categories or tuple(CATEGORY)
    pages = (PAGES.strip() + ",\n") if "page" in chosen else ""
    body = "\nunion all\n".join(f"select * from ({CATEGORY[c]}) as t(doc_key, category, ord, path, freq)" for c in chosen)
    return f"{pages}dp_all as materialized (select doc_key, category, ord::bigint as ord, path, freq::bigint as freq from ({body}) where freq > 0)"


def everything(categories: tuple[str, ...] | None = None) -> str:
    """CTEs dp_all and dp: all documents."""
    return doc_paths(categories) + ",\ndp as (select * from dp_all)"


def collection(n: int | None = None) -> str:
    """CTEs dp_all and dp: all documents, or the first n/8 of each category."""
    if n is None:
        return everything()
    return doc_paths() + f""",
dp as materialized (select doc_key, category, ord, path, freq from (select *, dense_rank() over (partition by category order by ord) as r from dp_all) where r <= {n // 8})"""


CATEGORIES = ("page", "article", "passage", "dialogue", "order", "customer", "supplier", "session")


def random_owner(c: int) -> str:
    return f"format('{{:04d}}', {hash31('doc_key')} % {c})"


def category_owner(c: int) -> str:
    at = f"(list_position([{', '.join(repr(x) for x in CATEGORIES)}], category) - 1)"
    if c <= 8:
        return f"format('{{:04d}}', {at} * {c} // 8)"
    return f"format('{{:04d}}', {at} + 8 * (({hash31('doc_key')} // 256) % (({c} - 1 - {at}) // 8 + 1)))"


def placed(clusters: tuple[int, ...], placements: tuple[str, ...] = ("rand", "clust")) -> str:
    """CTE own(doc_key, owner)."""
    rows = [f"select doc_key, '{p}/{c:02d}/' || {(random_owner if p == 'rand' else category_owner)(c)} as owner from docs" for p in placements for c in clusters]
    return "docs as (select distinct doc_key, category from dp),\nown as materialized (" + " union all ".join(rows) + ")"


def counts(levels: int = 3) -> str:
    """CTE cnt(owner, level, path, freq, docs) over dp and own."""
    return f"""
sub as (select owner, doc_key, len(t) as depth, t, freq from (select owner, doc_key, string_split(path, '/') as t, freq from dp join own using (doc_key))),
suf as (select owner, doc_key, n - 1 as level, array_to_string(t[depth - n + 1 : depth], '/') as path, freq from (select *, unnest(range(1, least(depth, {levels}) + 1)) as n from sub)),
cnt as materialized (select owner, level::int as level, path, sum(freq)::bigint as freq, count(distinct doc_key)::bigint as docs from suf group by all)"""


def bits(x: str, size: int, hashes: int = 4) -> str:
    h2 = md5n(x, 9)
    return f"list_distinct(list_transform(range({hashes}), lambda k: ({md5n(x)} + k * ({h2} + (1 - {h2} % 2))) % {size}))"


def summary(kind: str = "level_freq", buckets: int = 4, size: int = 1024, levels: int = 3, hashes: int = 4, policy: str = "ceil_rank") -> str:
    """CTEs bk (bucketed paths), vals, filt(owner, level, bucket, bits list)."""
    part = "owner, level" if kind == "level_freq" else "owner"
    level = "-1" if kind == "freq" else "level"
    s = size * levels if kind == "freq" else size
    val = "owner, bucket" if kind == "freq_level" else "owner, level, bucket"
    bucket = f"ceil(rank() over (partition by {part} order by freq) * {buckets} / count(*) over (partition by {part}))::int"
    if policy == "geometric":
        bucket = f"least({buckets}, 1 + floor(round(log2(freq) / log2(max(freq) over (partition by {part}) + 1) * {buckets}, 9)))::int"
    return f"""
bk as materialized (select owner, {level} as level, path, freq, {bucket} as bucket from cnt),
vals as (select {val}, avg(freq) as val, count(*) as n_paths, sum(freq) as sum_freq from bk group by all),
filt as materialized (select owner, level, bucket, list_sort(list_distinct(flatten(list({bits('path', s, hashes)})))) as b from bk group by all),
tot as (select owner, sum(freq) as total from cnt where level = 0 group by owner)"""


QUERIES = f"""
ranked as (select path, row_number() over (order by f desc, path) as rank, count(*) over () as most from (select path, sum(freq) as f from dp where len(string_split(path, '/')) between 4 and 6 group by path)),
drawn as (select q as query_id, string_split(path, '/') as t from range(12) r(q) join ranked on rank = least(most, ceil(pow(most::double, ({hash31('q::varchar')} + 0.5) / 2147483648)))),
qs as materialized (select query_id, case query_id % 3
    when 1 then list_concat(list_append(t[1 : ix], 'foo'), t[ix + 2 : len(t)]) when 2 then list_concat(list_append(t[1 : ix], 'foo'), t[ix + 1 : len(t)]) else t end as t
  from (select *, {hash31("query_id::varchar || 'p'")} % len(t) as ix from drawn))"""

#: Breadth-first edits; a form is reached by several ways, the cheapest counts.
LATTICE = """
reach(query_id, n, j, w, d, units) as (select query_id, len(t), len(t), 0, 0, 0 from qs
  union
  select query_id, n, unnest(case e when 0 then [j - 1] else [j] end), case when e = 0 then w & ((1 << (j - 1)) - 1) when e <= j then w | (1 << (e - 1)) else w end,
    case when e = 0 then d & ((1 << (j - 1)) - 1) when e > j then d | (1 << (e - j)) else d end, units + 1
  from reach, range(2 * j) as g(e)
  where case when e = 0 then j > 1 when e <= j then (w >> (e - 1)) & 1 = 0 else (d >> (e - j)) & 1 = 0 end),
lat as materialized (select query_id, n, j, w, d, min(units)::int as units from reach group by all)"""

RUNS = """
runs as materialized (select query_id, i, k, array_to_string(t[i + 1 : k + 1], '/') as sub, k - i as level from (select query_id, t, i, unnest(range(i, least(len(t), i + 3))) as k from (select query_id, t, unnest(range(len(t))) as i from qs)))"""


def estimates(kind: str = "level_freq", size: int = 1024, levels: int = 3, hashes: int = 4) -> str:
    """CTEs est(owner, sub, est) and ef: forms with estimates for each owner."""
    if kind == "counts":
        est = "est as materialized (select owner, sub, coalesce(freq, 0)::double as est from (select owner, sub from tot cross join (select distinct sub from runs)) left join (select owner, path as sub, freq from cnt) using (owner, sub))"
    else:
        level = "-1" if kind == "freq" else "s.level"
        s = size * levels if kind == "freq" else size
        val = "v.bucket = f.bucket and v.owner = f.owner" + ("" if kind == "freq_level" else " and v.level = f.level")
        est = f"""
subs as (select distinct sub, level, {bits('sub', s, hashes)} as b from runs),
hit as (select f.owner, s.sub, avg(v.val) as est from subs s join filt f on f.level = {level} and list_has_all(f.b, s.b) join vals v on {val} group by 1, 2),
est as materialized (select owner, sub, coalesce(est, 0) as est from (select owner, sub from tot cross join (select distinct sub from subs)) left join hit using (owner, sub))"""
    return est + """,
usable as (select l.query_id, l.j, l.w, l.d, r.sub from lat l join runs r on r.query_id = l.query_id and r.k < l.j and (l.w >> r.i) & ((1 << (r.k - r.i + 1)) - 1) = 0 and (l.d >> r.i) & (((1 << (r.k - r.i)) - 1) << 1) = 0),
low as (select u.query_id, u.j, u.w, u.d, e.owner, min(e.est) as est from usable u join est e using (sub) group by all),
ef as materialized (select l.query_id, l.n, l.j, l.w, l.d, l.units, tot.owner, coalesce(low.est, tot.total)::double as est from lat l cross join tot left join low on low.query_id = l.query_id and low.j = l.j and low.w = l.w and low.d = l.d and low.owner = tot.owner)"""


FORM = """array_to_string(list_transform(range(l.j), lambda i: (case when i = 0 or (l.d >> i) & 1 = 1 then '//' else '/' end) || (case when (l.w >> i) & 1 = 1 then '*' else q.t[i + 1] end)), '')"""


def lists(k: int = 20) -> str:
    """CTE ls(query_id, owner, pos, units) with compound query ids."""
    return f"""
top as (select query_id, owner, units, least({k}, floor(max(est)))::int as m from ef where est >= 1 group by all),
ls as materialized (select array_to_string(string_split(owner, '/')[:2], '/') || '#' || query_id as query_id, owner, pos::int as pos, min(units)::int as units from (select *, unnest(range(1, m + 1)) as pos from top) group by all)"""


def rounds(k: int = 20, n: int = 2) -> str:
    """CTEs r1, r2, ... : what each round of elimination leaves."""
    out = [f"b1 as (select query_id, min(units) as bound from ls where pos = {k} group by 1),\nr1 as materialized (select ls.* from ls left join b1 using (query_id) where bound is null or units <= bound)"]
    for r in range(2, n + 1):
        out.append(f"""
e{r} as (select query_id, owner, max(units) as u, max(pos) as p from r{r - 1} group by all),
m{r} as (select distinct on (query_id) query_id, u as mu, p as mp from e{r} order by query_id, u, p desc),
r{r} as materialized (select query_id, owner, pos, units from r{r - 1} join m{r} using (query_id) where units <= mu or pos + mp <= {k})""")
    return ",\n".join(out)


def dropped(n: int = 2) -> str:
    """Query of (round, query_id, dropped)."""
    return " union all ".join(f"select {r} as round, query_id, (select count(*) from {a} a where a.query_id = q.query_id) - (select count(*) from r{r} b where b.query_id = q.query_id) as dropped from (select distinct query_id from ls) q" for r, a in [(r, "ls" if r == 1 else f"r{r - 1}") for r in range(1, n + 1)])


def degrees(n: int = 2, k: int = 20, queries: int = 12) -> str:
    """CTE deg(placement, clusters, round, degree)."""
    return f"""
per as (select {CONF}, round, dropped from ({dropped(n)})),
deg as (select placement, clusters, round, round(sum(dropped) / ({queries} * {k} * clusters), 6) as degree from per group by placement, clusters, round)"""


CONF = "split_part(query_id, '/', 1) as placement, split_part(split_part(query_id, '#', 1), '/', 2)::int as clusters"


def merged(source: str = "r2", k: int = 20, name: str = "fin") -> str:
    return f"{name} as materialized (select query_id, rank::int as rank, owner, pos, units from (select *, row_number() over (partition by query_id order by units, owner, pos) as rank from {source}) where rank <= {k})"


#: Look-ups of a form of j labels with three levels and four buckets.
LOOKUPS = "4 * (j + greatest(0, j - 1) + greatest(0, j - 2))"
CID = "array_to_string(string_split(owner, '/')[:2], '/') || '#' || query_id"


def costs(k: int = 20, rounds_: int = 2) -> str:
    """CTE qc(query_id, placement, clusters, lookups, merged, processing, bytes): the work and the messages of each query."""
    return f"""
ended as (select query_id, owner, max(units) as last, count(*) as got from ls group by all),
asked as (select f.cid as query_id, f.owner, sum({LOOKUPS}) as lookups from (select *, {CID} as cid from ef) f left join ended e on e.query_id = f.cid and e.owner = f.owner where coalesce(e.got, 0) < {k} or f.units <= e.last group by all),
left_ as (select query_id, owner, count(*) as kept from r{rounds_} group by all),
qw as (select query_id, max(lookups)::bigint as lookups, sum(coalesce(kept, 0))::bigint as merged, coalesce(max(kept), 0)::bigint as most from asked left join left_ using (query_id, owner) group by query_id),
qc as (select query_id, {CONF}, lookups, merged, lookups + merged as processing from qw),
qb as (select qc.*, (clusters - 1) * 64 + clusters * (clusters - 1) * (8 + 12 * {rounds_ - 1}) + (qw.merged - qw.most) * 64 as bytes from qc join qw using (query_id))"""


def recalls(got: str, keys: str = "query_id, visited") -> str:
    """CTE rec(keys, recall, strict) of got(query_id, visited, units) against fin."""
    return f"""
last_ as (select query_id, max(units) as last, count(*) as n from fin group by 1),
near_ as (select {keys}, count(*) as hit from {got} join last_ using (query_id) where units <= last group by all),
same_ as (select {keys}, sum(least(g, t)) as same from (select {keys}, units, count(*) as g from {got} group by all) join (select query_id, units, count(*) as t from fin group by all) using (query_id, units) group by all),
rec as (select query_id, visited, least(1, coalesce(hit, 0) / n::double) as recall, coalesce(same, 0) / n::double as strict from last_ cross join (select distinct visited from {got}) left join near_ using (query_id, visited) left join same_ using (query_id, visited))"""


def query_affinity(size: int = 1024) -> str:
    """CTE qa(query_id, owner, sim): affinity of each query's own bits to those of an owner, by level."""
    return f"""
qbits as (select query_id, level, list_distinct(flatten(list({bits('sub', size)}))) as b from (select distinct query_id, level, sub from runs) group by all),
obits as (select owner, level, list_distinct(flatten(list(b))) as b from filt group by all),
qk as (select query_id, owner, len(list_intersect(q.b, o.b)) as k, len(q.b) + len(o.b) as n from qbits q join obits o using (level)),
qs_ as (select query_id, owner, sum(k / (n - k)::double) as sim from qk group by all),
qa as (select {CID} as query_id, owner, coalesce(sim, 0) as sim from (select distinct query_id from qs) cross join tot left join qs_ using (query_id, owner))"""


def distances(owners: str = "") -> str:
    """CTE dist(a, b, dist) of the owners of filt and vals."""
    return f"""
cb as (select owner, level, list_distinct(flatten(list(b))) as cb from filt group by all),
ov as (select f.owner as a, c.owner as b, f.level, f.bucket, len(list_intersect(f.b, c.cb)) as k, len(f.b) + len(c.cb) as n from filt f join cb c using (level){owners}),
pr as (select o.a, o.b, sum(v.val * (k / (n - k)::double)) as s from ov o join vals v on v.owner = o.a and v.level = o.level and v.bucket = o.bucket group by all),
rel as (select a, b, s / t.t as r from pr join (select owner, sum(val) as t from vals group by owner) t on t.owner = a),
dist as (select x.a, x.b, 1 - (x.r + y.r) / 2 as dist from rel x join rel y on x.a = y.b and x.b = y.a where x.a < x.b)"""


def quality(kind: str = "level_freq", size: int = 1024, levels: int = 3, hashes: int = 4) -> str:
    """CTE qual(owner, queries, absent, fp, error, relative) over probes: all label paths of up to three labels, with a foreign label
    after them, and read backwards."""
    level = "-1" if kind == "freq" else "s.level"
    s = size * levels if kind == "freq" else size
    val = "v.bucket = f.bucket and v.owner = f.owner" + ("" if kind == "freq_level" else " and v.level = f.level")
    return f"""
base as (select distinct array_to_string(t[len(t) - n + 1 : len(t)], '/') as p from (select distinct string_split(path, '/') as t from dp), range(1, 4) r(n) where n <= len(t)),
probe as materialized (select distinct p from (select p from base union all select p || '/x' || {hash31('p')} from base union all select array_to_string(list_reverse(string_split(p, '/')), '/') from base)),
prun as (select distinct p, array_to_string(t[i + 1 : k + 1], '/') as sub, k - i as level from (select p, t, i, unnest(range(i, least(len(t), i + {levels}))) as k from (select p, string_split(p, '/') as t, unnest(range(len(string_split(p, '/')))) as i from probe))),
subs as (select distinct sub, level, {bits('sub', s, hashes)} as b from prun),
hit as (select f.owner, s.sub, avg(v.val) as est from subs s join filt f on f.level = {level} and list_has_all(f.b, s.b) join vals v on {val} group by 1, 2),
pest as (select p, owner, min(coalesce(est, 0)) as est from prun cross join tot left join hit using (owner, sub) group by all),
ends4 as (select owner, array_to_string(t[len(t) - n + 1 : len(t)], '/') as p, sum(freq) as true_ from (select owner, string_split(path, '/') as t, freq from dp join own using (doc_key)), range(1, 5) r(n) where n <= len(t) group by all),
qual as (select owner, count(*) as queries, sum((true_ is null)::int)::bigint as absent, sum((true_ is null and est > 0)::int) / nullif(sum((true_ is null)::int), 0)::double as fp, avg(abs(est - coalesce(true_, 0))) as error
  from pest left join ends4 using (owner, p) group by owner)"""


def sql(*ctes: str, out: str) -> str:
    return "with recursive " + ",\n".join(c.strip() for c in ctes) + "\n" + out
