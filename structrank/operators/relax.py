"""Relaxation of path expressions: the lattice of edited forms, their estimates, and the searches over it.

Every form of a query is fixed by the length it keeps, the tags made wild and the axes loosened, and its least cost is a
sum over the three. So the lattice is a projection of bit masks, without iteration; the best-first search is an order over
it; only the greedy searches follow a path, in one group of bounded size for each query and owner.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.config import RelaxConfig
from structrank.functions import paths as P
from structrank.operators.summary import Index, estimates, lookups
from structrank.session import saved, small

#: Steps beyond which the whole lattice is not made at once (it grows as 4 to their number); ``expanded`` goes by units.
MOST_STEPS = 10


def _shl(value: Column, by: Column | int) -> Column:
    return F.call_function("shiftleft", value if isinstance(value, Column) else F.col(value), by if isinstance(by, Column) else F.lit(by))


def _shr(value: Column, by: Column) -> Column:
    return F.call_function("shiftright", value, by)


def _bits_where(steps: Column, test) -> Column:
    """Mask with bit i set where test(step i from 0)."""
    return F.aggregate(F.transform(steps, lambda s, i: F.when(test(s, i), _shl(F.lit(1), i)).otherwise(0)), F.lit(0), lambda a, x: a.bitwiseOR(x))


def lattice(queries: DataFrame, axis_cost: int = 1, max_units: int | None = None) -> DataFrame:
    """(query_id, n, j, w, d, units, form): the forms of queries(query_id, steps). j: steps kept; w: mask of wild tags; d: mask of descendant axes."""
    q = queries.select("query_id", "steps", F.size("steps").alias("n"), _bits_where(F.col("steps"), lambda s, i: s["tag"] == "*").alias("w0"), _bits_where(F.col("steps"), lambda s, i: (s["axis"] == "//") & (i > 0)).alias("d0"))
    q = q.where(F.when(F.col("n") <= MOST_STEPS, F.lit(True)).otherwise(F.raise_error(F.lit(f"a query has more than {MOST_STEPS} steps: use expanded()")).cast("boolean")))
    q = q.select("*", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("j"))
    whole = _shl(F.lit(1), F.col("j")) - 1
    q = q.select("*", F.explode(F.sequence(F.lit(0), whole)).alias("w1")).where(F.col("w1").bitwiseAND(F.col("w0")) == 0)
    q = q.select("*", F.explode(F.sequence(F.lit(0), _shl(F.lit(1), F.col("j") - 1) - 1)).alias("a1")).withColumn("a1", _shl("a1", 1)).where(F.col("a1").bitwiseAND(F.col("d0")) == 0)
    units = F.col("n") - F.col("j") + F.bit_count("w1") + axis_cost * F.bit_count("a1")
    q = q.withColumns({"units": units.cast("int"), "w": F.col("w0").bitwiseOR(F.col("w1")).bitwiseAND(whole), "d": F.col("d0").bitwiseOR(F.col("a1")).bitwiseAND(whole)})
    if max_units is not None:
        q = q.where(F.col("units") <= max_units)
    kept = F.transform(F.slice("steps", F.lit(1), F.col("j")), lambda s, i: F.struct(
        F.when((_shr(F.col("d"), i).bitwiseAND(1) == 1) | (i == 0), F.lit("//")).otherwise(F.lit("/")).alias("axis"),
        F.when(_shr(F.col("w"), i).bitwiseAND(1) == 1, F.lit("*")).otherwise(s["tag"]).alias("tag")))
    return q.select("query_id", "n", "j", "w", "d", "units", kept.alias("form"))


def expanded(queries: DataFrame, max_units: int, axis_cost: int = 1) -> DataFrame:
    """The forms of queries of any length that cost at most ``max_units``, found edit by edit: what ``lattice`` gives up to there."""
    shape = F.transform("steps", lambda s: F.struct(s["axis"].alias("axis"), s["tag"].alias("tag")))
    last = queries.select("query_id", "steps", F.size("steps").alias("n"), F.lit(0).alias("units"), shape.alias("form"))
    levels = [saved(last)]
    for units in range(1, max_units + 1):
        moves = []
        for cost in {1, axis_cost}:
            if units - cost < 0:
                continue
            before = levels[units - cost].withColumn("size", F.size("form"))
            if cost == 1:
                moves.append(before.where("size > 1").withColumn("form", P.drop_last(F.col("form"))))
                each = before.withColumn("i", F.explode(F.sequence(F.lit(1), F.col("size"))))
                moves.append(each.where(F.element_at("form", F.col("i"))["tag"] != "*").withColumn("form", P.wild_tag(F.col("form"), F.col("i"))).drop("i"))
            if cost == axis_cost:
                each = before.where("size > 1").withColumn("i", F.explode(F.sequence(F.lit(2), F.col("size"))))
                moves.append(each.where(F.element_at("form", F.col("i"))["axis"] == "/").withColumn("form", P.loosen_axis(F.col("form"), F.col("i"))).drop("i"))
        found = moves[0]
        for m in moves[1:]:
            found = found.unionByName(m)
        found = found.select("query_id", "steps", "n", F.lit(units).alias("units"), "form").distinct()
        for known in levels:
            found = found.join(known.select("query_id", "form"), ["query_id", "form"], "left_anti").select("query_id", "steps", "n", "units", "form")
        levels.append(saved(found))
    out = levels[0]
    for level in levels[1:]:
        out = out.unionByName(level)
    j = F.size("form")
    return out.select("query_id", "n", j.alias("j"), _bits_where(F.col("form"), lambda s, i: s["tag"] == "*").alias("w"), _bits_where(F.col("form"), lambda s, i: (s["axis"] == "//") & (i > 0)).alias("d"), "units", "form")


def windows(queries: DataFrame, levels: int) -> DataFrame:
    """(query_id, i, k, sub, level): runs of steps i..k (from 0) of a query, up to ``levels`` of them, as label paths."""
    q = queries.select("query_id", "steps", F.explode(F.sequence(F.lit(0), F.size("steps") - 1)).alias("i"))
    q = q.select("*", F.explode(F.sequence(F.col("i"), F.least(F.size("steps") - 1, F.col("i") + levels - 1))).alias("k"))
    run = F.slice("steps", F.col("i") + 1, F.col("k") - F.col("i") + 1)
    return q.select("query_id", "i", "k", F.array_join(F.transform(run, lambda s: s["tag"]), "/").alias("sub"), (F.col("k") - F.col("i")).alias("level")).where(~F.col("sub").contains("*"))


def estimated(queries: DataFrame, forms: DataFrame, index: Index) -> DataFrame:
    """forms with owner and est: the least estimate among a form's runs without wildcards or descendant axes inside, of up to
    the index's levels; without such a run, all of the owner's nodes."""
    runs = windows(queries, index.cfg.levels)
    est = estimates(index, runs)
    held = runs.join(est, "sub").groupBy("query_id", "owner").agg(F.collect_list(F.struct("i", "k", "est")).alias("runs")).join(index.totals, "owner")

    def usable(r: Column) -> Column:
        ones = _shl(F.lit(1), r["k"] - r["i"] + 1) - 1
        inner = _shl(_shl(F.lit(1), r["k"] - r["i"]) - 1, 1)  # axes before the later steps
        return (r["k"] < F.col("j")) & (_shr(F.col("w"), r["i"]).bitwiseAND(ones) == 0) & (_shr(F.col("d"), r["i"]).bitwiseAND(inner) == 0)

    least = F.array_min(F.transform(F.filter("runs", usable), lambda r: r["est"]))
    return forms.join(small(held), "query_id").select(*forms.columns, "owner", F.coalesce(least, F.col("total").cast("double")).alias("est"))


def best_first(est_forms: DataFrame, cfg: RelaxConfig = RelaxConfig()) -> DataFrame:
    """The forms that a best-first search applies, in order: (query_id, owner, step, form, units, dist, est, have).

    Forms without an estimate are passed over; the order is by units, then larger estimates, then text. ``have``: results so
    far, as the largest estimate (each form holds the results of those it was edited from) or as the sum.
    """
    w = Window.partitionBy("query_id", "owner").orderBy("units", F.desc("est"), "text")
    f = est_forms.where("est > 0").withColumn("text", P.text(F.col("form")))
    have = (F.max if cfg.count_mode == "incremental" else F.sum)("est").over(w)
    f = f.withColumns({"step": F.row_number().over(w), "have": have, "before": F.coalesce((F.max if cfg.count_mode == "incremental" else F.sum)("est").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))})
    return f.where(F.col("before") < cfg.k).select("query_id", "owner", "step", F.col("text").alias("form"), "units", (F.col("units") / F.col("n")).alias("dist"), "est", "have")


def local_lists(est_forms: DataFrame, k: int) -> DataFrame:
    """(query_id, owner, pos, units): each owner's first k results; the p-th lies at the least units of a form that has p results."""
    top = est_forms.where("est >= 1").groupBy("query_id", "owner", "units").agg(F.max("est").alias("est"))
    at = top.select("query_id", "owner", "units", F.explode(F.sequence(F.lit(1), F.least(F.lit(k), F.floor("est").cast("int")))).alias("pos"))
    return at.groupBy("query_id", "owner", "pos").agg(F.min("units").alias("units"))


def local_runs(est_forms: DataFrame, k: int) -> DataFrame:
    """(query_id, owner, units, first, last): ``local_lists`` with a row for each run of positions of the same units, so that its size
    does not follow k."""
    top = est_forms.where("est >= 1").groupBy("query_id", "owner", "units").agg(F.least(F.lit(k).cast("long"), F.floor(F.max("est")).cast("long")).alias("m"))
    before = F.coalesce(F.max("m").over(Window.partitionBy("query_id", "owner").orderBy("units").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast("long"))
    return top.select("query_id", "owner", "units", (before + 1).alias("first"), F.col("m").alias("last")).where("last >= first")


def search_cost(est_forms: DataFrame, lists: DataFrame, index: Index, k: int) -> DataFrame:
    """(query_id, owner, forms, lookups): forms up to the units at which the search had k results, or all."""
    last = lists.groupBy("query_id", "owner").agg(F.max("units").alias("last"), F.count("*").alias("got"))
    f = est_forms.join(last, ["query_id", "owner"], "left").where((F.coalesce("got", F.lit(0)) < k) | (F.col("units") <= F.col("last")))
    cost = lookups(F.col("j"), index.cfg.levels, index.cfg.buckets if index.kind != "counts" else 1)
    return f.groupBy("query_id", "owner").agg(F.count("*").alias("forms"), F.sum(cost).alias("lookups"))


_TRACE = "query_id string, owner string, walk int, step int, j int, w int, d int, units int, est double, have double, asked int"


def _edits(j: int, w: int, d: int, axis_cost: int) -> list[tuple[int, int, int, int]]:
    """One-step edits of a form: (j, w, d, units added)."""
    out = []
    if j > 1:
        keep = (1 << (j - 1)) - 1
        # a dropped step takes its own edits with it; its cost is that of dropping alone
        out.append((j - 1, w & keep, d & keep, 1))
    out += [(j, w | 1 << i, d, 1) for i in range(j) if not w >> i & 1]
    out += [(j, w, d | 1 << i, axis_cost) for i in range(1, j) if not d >> i & 1]
    return out


def _follow(est: dict, start: tuple, units: int, n: int, cfg: RelaxConfig, done) -> list[tuple]:
    """A greedy search from one form: at each step the edit with the largest estimate (then fewer units, then smaller masks).

    Past ``max_dist`` it returns to the form before the largest jump of its trace (the latest of equal ones) and does not
    take that edit again, ``max_backtracks`` times. Rows: (j, w, d, units, est, have, asked).
    """
    form, spent, trace, rows, back = start, set(), [], [], 0
    have = est.get(form, 0.0)
    rows.append((*form, units, have, have, 1))
    while not done(have):
        moves = [(m[:3], units + m[3]) for m in _edits(*form, cfg.axis_cost) if (form, m[:3]) not in spent]
        if not moves:
            if not trace:
                break
            form, units, last = trace.pop()
            spent.add((form, last))
            continue
        to, cost = max(moves, key=lambda m: (est.get(m[0], 0.0), -m[1], tuple(-x for x in m[0])))
        if cfg.max_dist is not None and cost / n > cfg.max_dist:
            if not trace:
                spent.add((form, to))
                continue
            jumps = [u2 - u1 for u1, u2 in zip([t[1] for t in trace], [*[t[1] for t in trace[1:]], units], strict=True)]
            back += 1
            if back > cfg.max_backtracks:
                break
            at = max(range(len(jumps)), key=lambda i: (jumps[i], i))
            form, units, last = trace[at]
            spent.add((form, last))
            trace = trace[:at]
            continue
        trace.append((form, units, to))
        form, units = to, cost
        have = max(have, est.get(form, 0.0))
        rows.append((*form, units, est.get(form, 0.0), have, len(moves)))
    return rows


def _table(pdf: pd.DataFrame) -> tuple[dict, tuple, int]:
    est = {(int(j), int(w), int(d)): float(e) for j, w, d, e in zip(pdf["j"], pdf["w"], pdf["d"], pdf["est"], strict=True)}
    first = pdf.loc[pdf["units"].idxmin()]
    return est, (int(first["j"]), int(first["w"]), int(first["d"])), int(first["n"])


def greedy(est_forms: DataFrame, cfg: RelaxConfig = RelaxConfig()) -> DataFrame:
    """The trace of a greedy search for each query and owner; a group is one query's lattice."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        est, start, n = _table(pdf)
        rows = _follow(est, start, 0, n, cfg, lambda have: have >= cfg.k)
        return pd.DataFrame([(pdf["query_id"].iloc[0], pdf["owner"].iloc[0], 0, i, *r) for i, r in enumerate(rows)], columns=[c.split()[0] for c in _TRACE.split(", ")])

    return est_forms.select(F.col("query_id").cast("string"), "owner", "n", "j", "w", "d", "units", "est").groupBy("query_id", "owner").applyInPandas(run, _TRACE)


def _form_distance(a: tuple[int, int, int], b: tuple[int, int, int]) -> float:
    """Share of positions where two forms of one query differ: a missing or wild step equals nothing."""
    n = max(a[0], b[0])
    same = sum(1 for i in range(min(a[0], b[0])) if not a[1] >> i & 1 and not b[1] >> i & 1)
    return (n - same) / n


def walks(est_forms: DataFrame, cfg: RelaxConfig = RelaxConfig()) -> DataFrame:
    """Traces of ``cfg.walks`` greedy searches side by side, from the one-step edits that lie farthest from each other.

    Edits without results do not start a walk. After each turn the walks' results count together (each form's largest
    estimate over all walks); one walk starts from the edit with the largest estimate.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        from itertools import combinations

        est, start, n = _table(pdf)
        base = (*start, 0, est.get(start, 0.0), est.get(start, 0.0), 1)
        out = [(0, 0, *base)]
        if base[5] < cfg.k:
            moves = sorted((m for m in _edits(*start, cfg.axis_cost) if est.get(m[:3], 0.0) > 0), key=lambda m: m[:3])
            if len(moves) > cfg.walks:
                if cfg.walks == 1:
                    moves = [max(moves, key=lambda m: (est[m[:3]], -m[3]))]
                else:
                    moves = list(max(combinations(moves, cfg.walks), key=lambda s: sum(_form_distance(x[:3], y[:3]) for x, y in combinations(s, 2))))
            asked = len(_edits(*start, cfg.axis_cost))
            runs = [_follow(est, m[:3], m[3], n, cfg, lambda have: have >= cfg.k) for m in moves]
            have, turn = base[5], 0
            while have < cfg.k and any(turn < len(r) for r in runs):
                for k, r in enumerate(runs):
                    if turn < len(r):
                        row = r[turn]
                        have = max(have, row[4])
                        out.append((k + 1, turn + 1, *row[:5], have, row[6] + (asked if not turn and not k else 0)))
                turn += 1
        return pd.DataFrame([(pdf["query_id"].iloc[0], pdf["owner"].iloc[0], *r) for r in out], columns=[c.split()[0] for c in _TRACE.split(", ")])

    return est_forms.select(F.col("query_id").cast("string"), "owner", "n", "j", "w", "d", "units", "est").groupBy("query_id", "owner").applyInPandas(run, _TRACE)


def trace_cost(trace: DataFrame, index: Index) -> DataFrame:
    """(query_id, owner, forms, lookups) of a greedy search or walks: every edit it asked for."""
    cost = lookups(F.col("j"), index.cfg.levels, index.cfg.buckets if index.kind != "counts" else 1)
    return trace.groupBy("query_id", "owner").agg(F.sum("asked").alias("forms"), F.sum(F.col("asked") * cost).alias("lookups"))


def early_stop(est_forms: DataFrame, k: int, x: int) -> DataFrame:
    """(query_id, owner, last_full, last_early): units to which each owner searches for k results alone, and with the early stop.

    An owner with k/x results tells the units of the last of them; the search need go no farther than the least units told by
    an owner set that has k results in all.
    """
    part = -(-k // x)
    lists = local_lists(est_forms, k)
    ends = est_forms.groupBy("query_id", "owner").agg(F.max("units").alias("deepest"))
    own = lists.groupBy("query_id", "owner").agg(F.when(F.count("*") >= k, F.max("units")).alias("full"), F.max(F.when(F.col("pos") == part, F.col("units"))).alias("told"))
    w = Window.partitionBy("query_id").orderBy("told", "owner").rowsBetween(Window.unboundedPreceding, 0)
    enough = own.where("told is not null").withColumn("c", F.count("*").over(w)).where(F.col("c") * part >= k).groupBy("query_id").agg(F.min("told").alias("bound"))
    out = ends.join(own, ["query_id", "owner"], "left").join(enough, "query_id", "left")
    full = F.coalesce("full", F.col("deepest"))
    return out.select("query_id", "owner", full.alias("last_full"), F.least(full, F.coalesce("bound", full)).alias("last_early"))
