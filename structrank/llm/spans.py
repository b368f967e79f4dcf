"""Places of pattern matches, with DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

EMPTY = "cast(array() as array<struct<s:int,e:int,v:string>>)"
#: Gaps summed in one fold; folds of folds keep long lists of matches near linear.
FOLD = 512


def _running(rows: Column, total, start) -> Column:
    """struct<at, s>: the sum of ``total`` over ``rows``, and for each row the sum before it plus ``start`` of it."""
    return F.aggregate(
        rows,
        F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<int>)").alias("s")),
        lambda acc, x: F.struct((acc["at"] + total(x)).alias("at"), F.concat(acc["s"], F.array(acc["at"] + start(x))).alias("s")),
    )


def places(text: Column, pattern: Column | str, group: int = 0, gate: Column | None = None) -> Column:
    """array<struct<s, e, v>>: leftmost non-overlapping matches; s and e in code points, v the given group.

    Spark returns matches without their places, so the text is also split at the pattern: the pieces' and matches'
    lengths add up to the places. ``pattern`` must not match the empty string. ``gate``: a cheaper test that is true
    wherever there is a match.
    """
    p = F.lit(pattern) if isinstance(pattern, str) else pattern
    whole = F.regexp_extract_all(text, p, F.lit(0))
    value = whole if group == 0 else F.regexp_extract_all(text, p, F.lit(group))
    sized = F.zip_with(F.slice(F.split(text, p, -1), 1, F.size(whole)), whole, lambda a, b: F.struct(F.length(a).alias("gap"), F.length(b).alias("n")))
    chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(sized) - 1) / FOLD).cast("int")), lambda c: F.slice(sized, c * FOLD + 1, F.lit(FOLD)))
    inner = F.transform(chunks, lambda c: _running(c, lambda x: x["gap"] + x["n"], lambda x: x["gap"]))
    starts = F.aggregate(  # starts of all matches: each fold's own, moved by the folds before it
        inner,
        F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<array<int>>)").alias("s")),
        lambda acc, x: F.struct((acc["at"] + x["at"]).alias("at"), F.concat(acc["s"], F.array(F.transform(x["s"], lambda v: v + acc["at"]))).alias("s")),
    )["s"]
    at = F.zip_with(F.flatten(starts), whole, lambda s, w: F.struct(s.alias("s"), (s + F.length(w)).alias("e")))
    out = F.zip_with(at, value, lambda p, v: F.struct(p["s"].alias("s"), p["e"].alias("e"), v.alias("v")))
    return F.when(text.rlike(pattern) if gate is None and isinstance(pattern, str) else F.regexp_count(text, p) > 0 if gate is None else gate, out).otherwise(F.expr(EMPTY))
