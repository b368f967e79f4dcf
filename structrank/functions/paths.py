"""Column functions on label paths: hashes, suffixes, distances, edits, and the pattern of a path expression.

A path is text: labels joined by ``/``. A path expression is an array of steps (axis, tag): axis ``/`` or ``//``, tag a
label or ``*``; its text form begins with ``//`` because it may start anywhere.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

STEP = "struct<axis:string,tag:string>"


def _hex(text: Column, at: int) -> Column:
    """Eight hexadecimal digits of the text's md5 as a number; the same in any engine."""
    return F.conv(F.substring(F.md5(text), at, 8), 16, 10).cast("bigint")


def hash31(text: Column) -> Column:
    return _hex(text, 1) % F.lit(2**31)


def bits(text: Column, size: int | Column, hashes: int) -> Column:
    """Array of a text's filter positions, by double hashing; distinct, as the step is odd and the size a power of two."""
    h1, h2 = _hex(text, 1), _hex(text, 9)
    odd = h2 + F.when(h2 % 2 == 0, 1).otherwise(0)
    size = F.lit(size) if isinstance(size, int) else size
    return F.transform(F.sequence(F.lit(0), F.lit(hashes - 1)), lambda i: ((h1 + i * odd) % size).cast("int"))


def suffixes(path: Column, levels: int) -> Column:
    """array<struct<level, path>>: the label paths of up to ``levels`` labels that end where ``path`` ends."""
    labels = F.split(path, "/")
    n = F.size(labels)
    return F.transform(F.sequence(F.lit(1), F.least(n, F.lit(levels))), lambda i: F.struct((i - 1).alias("level"), F.array_join(F.slice(labels, n - i + 1, i), "/").alias("path")))


def pad(steps: Column, n: Column, after: Column) -> Column:
    """``n`` wildcard steps inserted after position ``after`` (from 1) of an array of tags."""
    return F.concat(F.slice(steps, 1, after), F.array_repeat(F.lit("*"), n), F.slice(steps, after + 1, F.size(steps)))


def mismatches(p: Column, q: Column) -> Column:
    """Positions where two arrays of tags of one length differ; a wildcard equals nothing."""
    return F.size(F.filter(F.zip_with(p, q, lambda a, b: (a != b) | (a == "*") | (b == "*")), lambda x: x))


def path_distance(p: Column, q: Column, gaps: Column | None = None) -> Column:
    """Share of mismatches once the shorter is padded: at its end, or where its ``//`` stand (``gaps``: positions after
    which steps may be inserted; the best of them counts)."""
    short, long = F.when(F.size(p) <= F.size(q), p).otherwise(q), F.when(F.size(p) <= F.size(q), q).otherwise(p)
    n = F.size(long) - F.size(short)
    at = F.array(F.size(short)) if gaps is None else F.when(F.size(gaps) > 0, gaps).otherwise(F.array(F.size(short)))
    return F.array_min(F.transform(at, lambda j: mismatches(pad(short, n, j), long))) / F.size(long)


def drop_last(steps: Column) -> Column:
    return F.slice(steps, 1, F.size(steps) - 1)


def wild_tag(steps: Column, i: int | Column) -> Column:
    """Tag ``i`` (from 1) as a wildcard."""
    return F.transform(steps, lambda s, k: F.when(k + 1 == i, F.struct(s["axis"].alias("axis"), F.lit("*").alias("tag"))).otherwise(s))


def loosen_axis(steps: Column, i: int | Column) -> Column:
    """The child axis before step ``i`` (from 2) as a descendant axis."""
    return F.transform(steps, lambda s, k: F.when((k + 1 == i) & (k > 0), F.struct(F.lit("//").alias("axis"), s["tag"].alias("tag"))).otherwise(s))


def text(steps: Column) -> Column:
    return F.array_join(F.transform(steps, lambda s: F.concat(s["axis"], s["tag"])), "")


def pattern(steps: Column) -> Column:
    """Regular expression that root paths match which end in the path expression."""
    body = F.array_join(F.transform(steps, lambda s, k: F.concat(F.when(k == 0, F.lit("")).when(s["axis"] == "//", F.lit("/(?:[^/]+/)*")).otherwise(F.lit("/")), F.when(s["tag"] == "*", F.lit("[^/]+")).otherwise(s["tag"]))), "")
    return F.concat(F.lit("(?:^|/)"), body, F.lit("$"))
