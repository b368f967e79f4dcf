"""The methods from SQL: temporary functions and a table function."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from structrank.functions.grammar import parse, write


def regex(text: str) -> str:
    """The pattern of a path expression, for literals."""
    body = "".join(("" if i == 0 else "/(?:[^/]+/)*" if a == "//" else "/") + ("[^/]+" if t == "*" else t) for i, (a, t) in enumerate(parse(text)))
    return f"(?:^|/){body}$"


def relaxed(text: str, max_units: int, axis_cost: int = 1) -> Iterator[tuple[str, int]]:
    """Every form of a path expression within ``max_units``, with its least units: masks over kept length, wild tags and axes."""
    steps = parse(text)
    n = len(steps)
    for j in range(1, n + 1):
        tags = [i for i in range(j) if steps[i][1] != "*"]
        axes = [i for i in range(1, j) if steps[i][0] == "/"]
        for w in range(1 << len(tags)):
            for a in range(1 << len(axes)):
                units = n - j + w.bit_count() + axis_cost * a.bit_count()
                if units <= max_units:
                    wild, loose = {tags[b] for b in range(len(tags)) if w >> b & 1}, {axes[b] for b in range(len(axes)) if a >> b & 1}
                    yield write([("//" if i in loose else s[0], "*" if i in wild else s[1]) for i, s in enumerate(steps[:j])]), units


def register(spark: SparkSession) -> None:
    """``path_matches(path, text)``, ``path_hash(path)`` and ``relaxations(text, max_units)`` in this session's SQL."""
    body = r"""concat('(?:^|/)', regexp_replace(replace(replace(regexp_replace(regexp_replace(text, '^/*', ''), '\\*', '[^/]+'), '//', '\u0001'), '\u0001', '/(?:[^/]+/)*'), '^$', '(?!)'), '$')"""
    spark.sql(f"create or replace temporary function path_matches(path string, text string) returns boolean return path rlike {body}")
    spark.sql("create or replace temporary function path_hash(path string) returns bigint return cast(conv(substr(md5(path), 1, 8), 16, 10) as bigint) % 2147483648")

    @udtf(returnType="form string, units int")
    class Relaxations:
        def eval(self, text: str, max_units: int):
            yield from relaxed(text, max_units)

    spark.udtf.register("relaxations", Relaxations)
