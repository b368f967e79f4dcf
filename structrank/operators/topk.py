"""Top-k over clusters: local lists, elimination by exchanged distances, final lists, fetching, and progressive visits.

Lists are frames (query_id, owner, pos, units): positions from 1 by ascending units. All queries go together; what is
exchanged is a row for each query and cluster.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.operators import match as M
from structrank.session import small


def eliminate_first(lists: DataFrame, k: int) -> DataFrame:
    """Drops what lies beyond the least distance of a k-th result; a list shorter than k tells nothing."""
    bound = lists.where(F.col("pos") == k).groupBy("query_id").agg(F.min("units").alias("bound"))
    return lists.join(F.broadcast(bound), "query_id", "left").where("bound is null or units <= bound").drop("bound")


def eliminate_next(lists: DataFrame, k: int) -> DataFrame:
    """Each list tells its last distance and position; with m the least (then deepest) of them, what is farther than m and
    stands so deep that its place and m's exceed k is dropped."""
    last = lists.groupBy("query_id", "owner").agg(F.max("units").alias("u"), F.max("pos").alias("p"))
    m = last.groupBy("query_id").agg(F.min(F.struct("u", (-F.col("p")).alias("p"))).alias("m"))
    return lists.join(F.broadcast(m), "query_id").where(~((F.col("units") > F.col("m.u")) & (F.col("pos") - F.col("m.p") > k))).drop("m")


def eliminate(lists: DataFrame, k: int, rounds: int = 2) -> list[DataFrame]:
    """What is left after each round."""
    out = []
    for r in range(rounds):
        lists = eliminate_first(lists, k) if r == 0 else eliminate_next(lists, k)
        out.append(lists)
    return out


def eliminate_runs(runs: DataFrame, k: int) -> list[DataFrame]:
    """What two rounds of elimination leave of lists given as runs(query_id, owner, units, first, last) of positions."""
    bound = runs.where(F.col("last") >= k).groupBy("query_id").agg(F.min("units").alias("bound"))
    one = runs.join(F.broadcast(bound), "query_id", "left").where("bound is null or units <= bound").drop("bound")
    told = one.groupBy("query_id", "owner").agg(F.max("units").alias("u"), F.max("last").alias("p"))
    m = told.groupBy("query_id").agg(F.min(F.struct("u", (-F.col("p")).alias("p"))).alias("m"))
    end = F.when(F.col("units") > F.col("m.u"), F.least(F.col("last"), k + F.col("m.p"))).otherwise(F.col("last"))
    two = one.join(F.broadcast(m), "query_id").withColumn("last", end).where("last >= first").drop("m")
    return [one, two]


def merge(lists: DataFrame, k: int) -> DataFrame:
    """(query_id, rank, owner, pos, units): the k best of each query; ties by cluster, then place."""
    w = Window.partitionBy("query_id").orderBy("units", "owner", "pos")
    return lists.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "owner", "pos", "units")


def naive(lists: DataFrame, k: int) -> tuple[DataFrame, DataFrame]:
    """Without rounds: (final lists, entries sent by each query's sites)."""
    return merge(lists, k), lists.groupBy("query_id").agg(F.count("*").alias("sent"))


def pruning(lists: DataFrame, left: list[DataFrame], k: int, owners: int) -> DataFrame:
    """(query_id, round, dropped, degree): entries dropped in each round, over k times the number of clusters; of lists or of runs."""
    n = F.sum(F.col("last") - F.col("first") + 1) if "first" in lists.columns else F.count("*")
    counts = [x.groupBy("query_id").agg(n.alias("n")) for x in [lists, *left]]
    out = None
    for r, (a, b) in enumerate(zip(counts[:-1], counts[1:], strict=True), 1):
        d = a.join(b.withColumnRenamed("n", "m"), "query_id", "left").select("query_id", F.lit(r).alias("round"), (F.col("n") - F.coalesce("m", F.lit(0))).alias("dropped"))
        out = d if out is None else out.union(d)
    return out.withColumn("degree", F.col("dropped") / (k * owners))


def fetch(final: DataFrame, entries: DataFrame, capable: DataFrame) -> DataFrame:
    """(query_id, rank, doc_key, site_id, via): where each result's document is read; a site that cannot answer sends it to the
    coordinator. entries(query_id, owner, pos, doc_key, site_id), capable(site_id, capable)."""
    got = final.join(entries, ["query_id", "owner", "pos"]).join(F.broadcast(capable), "site_id", "left")
    return got.select("query_id", "rank", "doc_key", "site_id", F.when(F.coalesce("capable", F.lit(True)), "site").otherwise("coordinator").alias("via"))


def entries(doc_paths: DataFrame, owners: Column, forms: DataFrame, final: DataFrame, k: int) -> DataFrame:
    """(query_id, owner, pos, doc_key): the first k documents of each owner that match a query's edited forms, by the least units of a
    matching form, then key. Only forms up to the units of the query's last result are matched; query_id as in ``final``."""
    number = F.substring_index("query_id", "#", -1).cast("long")
    need = final.groupBy(number.alias("query_id")).agg(F.max("units").alias("last"))
    near = forms.join(F.broadcast(need), "query_id").where("units <= last").select("query_id", "units", "form")
    hit = M.matching_paths(doc_paths, near, "form").groupBy("query_id", "path").agg(F.min("units").alias("units"))
    docs = doc_paths.join(small(hit), "path").groupBy("query_id", "doc_key", "category").agg(F.min("units").alias("units"))
    own = docs.select("query_id", "doc_key", "units", owners.alias("owner"))
    asked = final.select("query_id", "owner").distinct()
    named = own.withColumn("query_id", F.concat(F.substring_index("owner", "/", 2), F.lit("#"), "query_id")).join(small(asked), ["query_id", "owner"], "left_semi")
    w = Window.partitionBy("query_id", "owner").orderBy("units", "doc_key")
    return named.withColumn("pos", F.row_number().over(w)).where(F.col("pos") <= k).select("query_id", "owner", "pos", "doc_key")


def order_by_distance(lists: DataFrame) -> DataFrame:
    """(query_id, owner, visit): clusters by the mean distance of their own lists; ties by name."""
    m = lists.groupBy("query_id", "owner").agg(F.round(F.avg("units"), 9).alias("mean"))
    return m.select("query_id", "owner", F.row_number().over(Window.partitionBy("query_id").orderBy("mean", "owner")).alias("visit"))


def order_by_affinity(sims: DataFrame) -> DataFrame:
    """(query_id, owner, visit): clusters by descending affinity to the query's own summary; sims(query_id, owner, sim)."""
    return sims.select("query_id", "owner", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("sim", 9)), "owner")).alias("visit"))


def progressive(lists: DataFrame, order: DataFrame, k: int, owners: int) -> DataFrame:
    """(query_id, visited, pos, units): the k best after each number of visited clusters; all prefixes at once, without a loop."""
    seen = lists.join(order, ["query_id", "owner"]).select("*", F.explode(F.sequence(F.col("visit"), F.lit(owners))).alias("visited"))
    w = Window.partitionBy("query_id", "visited").orderBy("units", "owner", "pos")
    return seen.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).select("query_id", "visited", F.col("r").alias("pos"), "units")


def recall(got: DataFrame, truth: DataFrame, keys: tuple[str, ...] = ("query_id",)) -> DataFrame:
    """(keys, recall, strict): share of results no farther than the true last one, over the true number; and the share that a
    distance-by-distance match of both lists keeps."""
    last = truth.groupBy("query_id").agg(F.max("units").alias("last"), F.count("*").alias("n"))
    near = got.join(last, "query_id", "left").where("units <= last").groupBy(*keys).agg(F.count("*").alias("hit"))
    by = got.groupBy(*keys, "units").agg(F.count("*").alias("g")).join(truth.groupBy("query_id", "units").agg(F.count("*").alias("t")), ["query_id", "units"])
    same = by.groupBy(*keys).agg(F.sum(F.least("g", "t")).alias("same"))
    other = [k for k in keys if k != "query_id"]
    every = last if not other else last.join(got.select(*other).distinct())
    out = every.join(near, list(keys), "left").join(same, list(keys), "left")
    return out.select(*keys, F.least(F.lit(1.0), F.coalesce("hit", F.lit(0)) / F.col("n")).alias("recall"), (F.coalesce("same", F.lit(0)) / F.col("n")).alias("strict"))
