"""Frequency summaries of label paths: exact counts, and Bloom filters bucketed by frequency, by path length, or both.

Everything is in long form (a row for each set bit), so that building, merging and probing are aggregations and joins.
Frames: counts(owner, level, path, freq, docs), filters(owner, level, bucket, bit, cnt), vals(owner, level, bucket, val,
n_paths, sum_freq). ``owner`` is whatever a summary stands for: a document, a cluster, a category. level -1: all lengths.
"""

from __future__ import annotations


from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.config import IndexConfig
from structrank.functions import paths as P

KINDS = ("level_freq", "freq", "freq_level", "counts")


def owned(doc_paths: DataFrame, owners: DataFrame | Column) -> DataFrame:
    """doc_paths with ``owner``: from owners(doc_key, owner), or a column of its own (one that may explode into several)."""
    return doc_paths.join(owners, "doc_key") if isinstance(owners, DataFrame) else doc_paths.select("*", owners.alias("owner"))


def _cut(rows: DataFrame, levels: int) -> DataFrame:
    """(owner, level, path, freq) of label paths of up to ``levels`` labels that end where a root path ends."""
    sub = rows.select("owner", "freq", F.explode(P.suffixes(F.col("path"), levels)).alias("s"))
    return sub.groupBy("owner", F.col("s.level").alias("level"), F.col("s.path").alias("path")).agg(F.sum("freq").alias("freq"))


def path_counts(doc_paths: DataFrame, owners: DataFrame | Column, levels: int) -> DataFrame:
    """(owner, level, path, freq): counts of label paths under each owner. Root paths are summed where they are before they are
    cut into label paths, so that what is shuffled is a row for each owner and distinct root path."""
    return _cut(owned(doc_paths, owners).groupBy("owner", "path").agg(F.sum("freq").alias("freq")), levels)


def document_counts(doc_paths: DataFrame, levels: int) -> DataFrame:
    """path_counts with each document as its own owner; root paths are not summed first, as they are distinct."""
    return _cut(doc_paths.withColumn("owner", F.col("doc_key")), levels)


def tree_counts(trees: DataFrame, held: DataFrame, levels: int) -> DataFrame:
    """path_counts from trees(tree, path, freq) and held(owner, tree, n), the number of an owner's documents that have a tree."""
    whole = held.join(trees.select("tree", "path", "freq"), "tree").groupBy("owner", "path").agg(F.sum(F.col("freq") * F.col("n")).alias("freq"))
    return _cut(whole, levels)


def holdings(docs: DataFrame, owners: DataFrame | Column) -> DataFrame:
    """(owner, tree, n): how many documents of each tree an owner has; docs(doc_key, category, tree)."""
    return owned(docs, owners).groupBy("owner", "tree").agg(F.count("*").alias("n"))


def path_documents(doc_paths: DataFrame, owners: DataFrame | Column, levels: int) -> DataFrame:
    """(owner, level, path, freq, docs): path_counts with the number of documents that have a label path. A document's root paths meet
    once, uncut; documents of one owner with the very same tree are cut into label paths once, and counted by their number."""
    each = owned(doc_paths, owners).groupBy("owner", "doc_key").agg(F.sort_array(F.collect_list(F.struct("path", "freq"))).alias("p"))
    alike = each.groupBy("owner", "p").agg(F.count("*").alias("n"))
    subs = F.flatten(F.transform("p", lambda x: F.transform(P.suffixes(x["path"], levels), lambda s: F.struct(s["level"].alias("level"), s["path"].alias("path"), x["freq"].alias("freq")))))
    rows = alike.select("owner", "n", subs.alias("s"))
    nodes = F.transform("s", lambda y: F.struct(y["level"].alias("level"), y["path"].alias("path"), (y["freq"] * F.col("n")).alias("freq"), F.lit(0).cast("long").alias("docs")))
    once = F.transform(F.array_distinct(F.transform("s", lambda y: y["path"])), lambda t: F.struct((F.size(F.split(t, "/")) - 1).alias("level"), t.alias("path"), F.lit(0).cast("long").alias("freq"), F.col("n").alias("docs")))
    return rows.select("owner", F.explode(F.concat(nodes, once)).alias("x")).groupBy("owner", F.col("x.level").alias("level"), F.col("x.path").alias("path")).agg(F.sum("x.freq").alias("freq"), F.sum("x.docs").alias("docs"))


def _split(freqs: list[tuple[float, int]], b: int) -> list[int]:
    """Bucket of each distinct value (sorted, with its number of paths) that makes the sum of squared errors least."""
    n = len(freqs)
    w = [0.0] * (n + 1)
    s = [0.0] * (n + 1)
    q = [0.0] * (n + 1)
    for i, (v, c) in enumerate(freqs):
        w[i + 1], s[i + 1], q[i + 1] = w[i] + c, s[i] + v * c, q[i] + v * v * c
    err = lambda i, j: q[j] - q[i] - (s[j] - s[i]) ** 2 / (w[j] - w[i])
    best = [[float("inf")] * (n + 1) for _ in range(b + 1)]
    cut = [[0] * (n + 1) for _ in range(b + 1)]
    best[0][0] = 0.0
    for k in range(1, b + 1):
        for j in range(1, n + 1):
            for i in range(k - 1, j):
                if best[k - 1][i] < float("inf") and (e := best[k - 1][i] + err(i, j)) < best[k][j] - 1e-12:
                    best[k][j], cut[k][j] = e, i
    k = min(b, n)
    out, j = [0] * n, n
    for bucket in range(k, 0, -1):
        i = cut[bucket][j]
        out[i:j] = [bucket] * (j - i)
        j = i
    return out


def bucketed(counts: DataFrame, cfg: IndexConfig, kind: str = "level_freq") -> DataFrame:
    """counts with ``bucket`` (from 1): by frequency in each level, or over all levels. Equal frequencies share a bucket."""
    key = ["owner", "level"] if kind == "level_freq" else ["owner"]
    w = Window.partitionBy(*key)
    if cfg.policy == "ceil_rank":
        rank, n = F.rank().over(w.orderBy("freq")), F.count("*").over(w)
        return counts.withColumn("bucket", F.ceil(rank * cfg.buckets / n).cast("int"))
    if cfg.policy == "geometric":
        top = F.max("freq").over(w)
        return counts.withColumn("bucket", F.least(F.lit(cfg.buckets), 1 + F.floor(F.round(F.log2("freq") / F.log2(top + 1) * cfg.buckets, 9))).cast("int"))
    if cfg.policy in ("sse", "log_sse"):  # a dynamic programme over the distinct frequencies of a group
        distinct = counts.groupBy(*key, "freq").agg(F.count("*").alias("n"))
        b, logs = cfg.buckets, cfg.policy == "log_sse"

        def cut(pdf: pd.DataFrame) -> pd.DataFrame:
            import math

            pdf = pdf.sort_values("freq")
            values = [(math.log(f) if logs else float(f), int(n)) for f, n in zip(pdf["freq"], pdf["n"], strict=True)]
            return pdf.assign(bucket=_split(values, b))[[*key, "freq", "bucket"]]

        fields = ", ".join(f"{k} {t}" for k, t in distinct.select(*key, "freq").dtypes)
        return counts.join(distinct.groupBy(*key).applyInPandas(cut, f"{fields}, bucket int"), [*key, "freq"])
    raise ValueError(cfg.policy)


def filter_bits(cfg: IndexConfig, kind: str) -> int:
    """Bits of each filter so that all kinds take the same room: levels x buckets filters, or one for each bucket."""
    return cfg.bits * cfg.levels if kind == "freq" else cfg.bits


@dataclass
class Index:
    """A summary of every owner, and what it was built with; summaries of other settings must not be mixed with it."""

    kind: str
    cfg: IndexConfig
    filters: DataFrame | None
    vals: DataFrame | None
    counts: DataFrame
    totals: DataFrame


def build(counts: DataFrame, cfg: IndexConfig, kind: str = "level_freq") -> Index:
    totals = counts.where("level = 0").groupBy("owner").agg(F.sum("freq").alias("total"))
    if kind == "counts":
        return Index(kind, cfg, None, None, counts, totals)
    level = F.lit(-1) if kind == "freq" else F.col("level")
    b = bucketed(counts, cfg, kind)
    if kind == "freq_level":  # one value for a bucket of all levels
        vals = b.groupBy("owner", "bucket").agg(F.avg("freq").alias("val"), F.count("*").alias("n_paths"), F.sum("freq").alias("sum_freq"))
        vals = b.select("owner", "level", "bucket").distinct().join(vals, ["owner", "bucket"]).select("owner", "level", "bucket", "val", "n_paths", "sum_freq")
    else:
        vals = b.groupBy("owner", level.alias("level"), "bucket").agg(F.avg("freq").alias("val"), F.count("*").alias("n_paths"), F.sum("freq").alias("sum_freq"))
    bit = F.explode(F.array_distinct(P.bits(F.col("path"), filter_bits(cfg, kind), cfg.hashes)))
    filters = b.select("owner", level.alias("level"), "bucket", bit.alias("bit")).groupBy("owner", "level", "bucket", "bit").agg(F.count("*").alias("cnt"))
    return Index(kind, cfg, filters, vals, counts, totals)


def level_filters(counts: DataFrame, cfg: IndexConfig) -> DataFrame:
    """Membership by path length only, without frequencies: (owner, level, bit)."""
    return counts.select("owner", "level", F.explode(P.bits(F.col("path"), cfg.bits, cfg.hashes)).alias("bit")).distinct()


def packed(filters: DataFrame) -> DataFrame:
    """The filters as bitmaps (owner, level, bucket, page, bitmap), to be sent: ``bitmap_or_agg`` unites them."""
    b = F.col("bit").cast("long")
    return filters.groupBy("owner", "level", "bucket", F.bitmap_bucket_number(b).alias("page")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(b)).alias("bitmap"))


def estimates(index: Index, subs: DataFrame) -> DataFrame:
    """(owner, sub, est) for each owner and each distinct label path in subs(sub, level): 0 where nothing matches.

    A bucket matches if it holds all of the path's bits; several matching buckets give their average.
    """
    subs = subs.select("sub", "level").distinct()
    every = index.totals.select("owner").crossJoin(subs)  # asked for by definition: an estimate for each owner and path; the planner picks the smaller side
    if index.kind == "counts":
        hit = index.counts.select("owner", F.col("path").alias("sub"), F.col("freq").cast("double").alias("est"))
    else:
        level = F.lit(-1) if index.kind == "freq" else F.col("level")
        own = subs.where(F.col("level") < index.cfg.levels).select("sub", level.alias("level"), F.array_distinct(P.bits(F.col("sub"), filter_bits(index.cfg, index.kind), index.cfg.hashes)).alias("b"))
        probes = own.select("sub", "level", F.size("b").alias("n"), F.explode("b").alias("bit"))
        match = index.filters.join(probes, ["level", "bit"]).groupBy("owner", "level", "bucket", "sub", "n").agg(F.count("*").alias("c")).where("c = n")
        hit = match.join(index.vals, ["owner", "level", "bucket"]).groupBy("owner", "sub").agg(F.avg("val").alias("est"))
    return every.join(hit, ["owner", "sub"], "left").select("owner", "sub", F.coalesce("est", F.lit(0.0)).alias("est"))


def lookups(n: int | Column, levels: int, buckets: int) -> Column:
    """Filters asked for a path of ``n`` labels: buckets times its subpaths of up to min(levels, n) labels."""
    n = F.lit(n) if isinstance(n, int) else n
    return F.aggregate(F.sequence(F.lit(0), F.least(n, F.lit(levels)) - 1), F.lit(0), lambda acc, i: acc + (n - i) * buckets)


def size_bytes(index: Index) -> DataFrame:
    """(owner, bytes): dense filters and an eight-byte value a bucket; exact counts: the text and eight bytes a path."""
    if index.kind == "counts":
        return index.counts.groupBy("owner").agg(F.sum(F.octet_length("path") + 8).cast("double").alias("bytes"))
    per = index.cfg.buckets * (1 if index.kind == "freq" else index.cfg.levels)
    return index.totals.select("owner", F.lit(per * (filter_bits(index.cfg, index.kind) / 8 + 8)).cast("double").alias("bytes"))


# -- analysis ---------------------------------------------------------------------------------------------------------


def fpr(n: Column, s: Column, m: Column) -> Column:
    """Of one filter of ``s`` bits and ``m`` hashes with ``n`` members."""
    return F.pow(1 - F.exp(-m * n / s), m)


def most_members(out_degree: Column, depth: Column, level: Column) -> Column:
    """Label paths of a level that a tree of this depth and greatest out-degree can have."""
    return F.aggregate(F.sequence(level, depth - 1), F.lit(0.0), lambda acc, j: acc + F.pow(out_degree, j))


def subpath_fpr(index: Index) -> DataFrame:
    """(owner, level, p): probability that a label path of the level that is absent is found in some bucket."""
    p = fpr(F.col("n_paths").cast("double"), F.lit(float(filter_bits(index.cfg, index.kind))), F.lit(float(index.cfg.hashes)))
    return index.vals.groupBy("owner", "level").agg((1 - F.exp(F.sum(F.log(1 - p)))).alias("p"))


def error_bound(index: Index) -> DataFrame:
    """(owner, level, present, absent): bounds of the expected error for present paths (mean over them) and absent ones."""
    m, s = F.lit(float(index.cfg.hashes)), F.lit(float(filter_bits(index.cfg, index.kind)))
    b = bucketed(index.counts, index.cfg, index.kind)
    vals = index.vals.withColumn("q", F.log(1 - fpr(F.col("n_paths").cast("double"), s, m)))
    top = index.vals.groupBy("owner").agg(F.max("val").alias("top"))
    alone = vals.join(vals.groupBy("owner", "level").agg(F.sum("q").alias("all")), ["owner", "level"]).select("owner", "level", "bucket", "val", F.exp(F.col("all") - F.col("q")).alias("clear"))
    per = b.join(alone, ["owner", "level", "bucket"]).join(top, "owner")
    err = F.col("clear") * F.abs(F.col("val") - F.col("freq")) + (1 - F.col("clear")) * F.col("top")
    absent = subpath_fpr(index).join(top, "owner").select("owner", "level", (F.col("p") * F.col("top")).alias("absent"))
    return per.groupBy("owner", "level").agg(F.avg(err).alias("present")).join(absent, ["owner", "level"])


def query_fpr(index: Index, n: int, r: int = -1) -> DataFrame:
    """(owner, p): probability that a path of ``n`` labels is found though none of its subpaths is there, or only those of one
    run of ``r + 1`` labels."""
    missing = F.lit(n) - F.col("level") - F.greatest(F.lit(0), F.lit(r + 1) - F.col("level"))
    return subpath_fpr(index).where(F.col("level") < n).groupBy("owner").agg(F.exp(F.sum(F.greatest(F.lit(0), missing) * F.log("p"))).alias("p"))


def tuned_bits(counts: DataFrame, cfg: IndexConfig) -> DataFrame:
    """(owner, level, bucket, bits): the same room in all, shared by the members expected in each filter; a power of two at most
    the share."""
    b = bucketed(counts, cfg).groupBy("owner", "level", "bucket").agg(F.count("*").alias("n"))
    share = F.col("n") / F.sum("n").over(Window.partitionBy("owner")) * cfg.bits * cfg.levels * cfg.buckets
    return b.select("owner", "level", "bucket", F.pow(2.0, F.floor(F.log2(F.greatest(share, F.lit(float(cfg.hashes)))))).cast("long").alias("bits"))


# -- likeness and merging -----------------------------------------------------------------------------------------------


def affinity(docs: Index, clusters: Index) -> DataFrame:
    """(doc, cluster, sim) of every pair: over the document's buckets, value times Jaccard with all of the cluster's bits of the level."""
    if (docs.cfg, docs.kind) != (clusters.cfg, clusters.kind):
        raise ValueError("summaries of different settings cannot be compared")
    own = docs.filters.select(F.col("owner").alias("doc"), "level", "bucket", "bit")
    theirs = clusters.filters.select(F.col("owner").alias("cluster"), "level", "bit").distinct()
    na = own.groupBy("doc", "level", "bucket").agg(F.count("*").alias("na"))
    nb = theirs.groupBy("cluster", "level").agg(F.count("*").alias("nb"))
    both = own.join(theirs, ["level", "bit"]).groupBy("doc", "cluster", "level", "bucket").agg(F.count("*").alias("c"))
    v = docs.vals.select(F.col("owner").alias("doc"), "level", "bucket", "val")
    per = both.join(na, ["doc", "level", "bucket"]).join(nb, ["cluster", "level"]).join(v, ["doc", "level", "bucket"])
    sims = per.groupBy("doc", "cluster").agg(F.sum(F.col("val") * F.col("c") / (F.col("na") + F.col("nb") - F.col("c"))).alias("sim"))
    pairs = docs.totals.select(F.col("owner").alias("doc")).crossJoin(F.broadcast(clusters.totals.select(F.col("owner").alias("cluster"))))
    return pairs.join(sims, ["doc", "cluster"], "left").select("doc", "cluster", F.coalesce("sim", F.lit(0.0)).alias("sim"))


def distance(index: Index) -> DataFrame:
    """(a, b, dist) of each pair of owners, a < b: one minus the mean of both affinities, each over the sum of its values."""
    sims = affinity(index, index)
    total = index.vals.groupBy("owner").agg(F.sum("val").alias("total"))
    rel = sims.join(total, F.col("doc") == F.col("owner")).select("doc", "cluster", (F.col("sim") / F.col("total")).alias("r"))
    back = rel.select(F.col("cluster").alias("doc"), F.col("doc").alias("cluster"), F.col("r").alias("r2"))
    return rel.where("doc < cluster").join(back, ["doc", "cluster"]).select(F.col("doc").alias("a"), F.col("cluster").alias("b"), (1 - (F.col("r") + F.col("r2")) / 2).alias("dist"))


def merge_weighted(index: Index, owners: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(filters, vals) of groups: owners(owner, to), or owners(owner, to, n) where a summary goes in ``n`` times. Buckets of one number
    are united; values weigh by their paths, so the order of merging does not matter and partial sums combine."""
    times = F.col("n") if "n" in owners.columns else F.lit(1)
    f = index.filters.join(owners, "owner").groupBy(F.col("to").alias("owner"), "level", "bucket", "bit").agg(F.sum(F.col("cnt") * times).alias("cnt"))
    v = index.vals.join(owners, "owner").groupBy(F.col("to").alias("owner"), "level", "bucket").agg(F.sum(F.col("n_paths") * times).alias("n_paths"), F.sum(F.col("sum_freq") * times).alias("sum_freq"))
    return f, v.select("owner", "level", "bucket", (F.col("sum_freq") / F.col("n_paths")).alias("val"), "n_paths", "sum_freq")


def pair_values(a: list[float], b: list[float]) -> list[tuple[int, int, float]]:
    """The most similar values of two lists are paired first: (place in a, place in b, mean); ties by place."""
    rows = sorted((abs(x - y), i, j) for i, x in enumerate(a) for j, y in enumerate(b))
    used_a, used_b, out = set(), set(), []
    for _, i, j in rows:
        if i not in used_a and j not in used_b:
            used_a.add(i)
            used_b.add(j)
            out.append((i, j, (a[i] + b[j]) / 2))
    out += [(i, -1, x) for i, x in enumerate(a) if i not in used_a] + [(-1, j, y) for j, y in enumerate(b) if j not in used_b]
    return sorted(out)


def merge_pairwise(index: Index, owners: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(filters, vals) of groups, by folding one owner after the other (by name) and pairing buckets of like values each time.

    The value of a merged bucket is the plain mean, so the order matters; kept to show that. A level's buckets of a group's
    members are handled together; bits follow their buckets' new numbers.
    """
    rows = index.vals.join(owners, "owner").select("to", "level", "owner", "bucket", "val")

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        vals: list[float] = []
        out = []
        for owner, part in pdf.sort_values(["owner", "bucket"]).groupby("owner", sort=True):
            new, buckets = list(part["val"]), list(part["bucket"])
            merged = pair_values(vals, new) if vals else [(-1, j, v) for j, v in enumerate(new)]
            place = {}
            fresh = list(vals)
            for i, j, v in merged:
                if i < 0:
                    fresh.append(v)
                    i = len(fresh) - 1
                else:
                    fresh[i] = v
                if j >= 0:
                    place[j] = i
            vals = fresh
            out += [(pdf["to"].iloc[0], int(pdf["level"].iloc[0]), owner, int(buckets[j]), i + 1) for j, i in place.items()]
        done = pd.DataFrame(out, columns=["to", "level", "owner", "bucket", "new"])
        done["val"] = [vals[k - 1] for k in done["new"]]
        return done

    kind = dict(rows.dtypes)["to"]
    placed = rows.groupBy("to", "level").applyInPandas(fold, f"to {kind}, level int, owner string, bucket int, new int, val double")
    f = index.filters.join(placed.drop("val"), ["owner", "level", "bucket"]).groupBy(F.col("to").alias("owner"), "level", F.col("new").alias("bucket"), "bit").agg(F.sum("cnt").alias("cnt"))
    return f, placed.groupBy(F.col("to").alias("owner"), "level", F.col("new").alias("bucket")).agg(F.first("val").alias("val"))


def subtract(filters: DataFrame, vals: DataFrame, gone: Index) -> tuple[DataFrame, DataFrame]:
    """Counting filters and values of one owner without those of ``gone`` (its buckets as they were when it was merged)."""
    f = filters.union(gone.filters.select(F.lit(None).cast("string"), "level", "bucket", "bit", -F.col("cnt"))).groupBy("level", "bucket", "bit").agg(F.max("owner").alias("owner"), F.sum("cnt").alias("cnt")).where("cnt > 0")
    parts = vals.select("owner", "level", "bucket", "n_paths", "sum_freq").union(gone.vals.select(F.lit(None).cast("string"), "level", "bucket", -F.col("n_paths"), -F.col("sum_freq")))
    v = parts.groupBy("level", "bucket").agg(F.max("owner").alias("owner"), F.sum("n_paths").alias("n_paths"), F.sum("sum_freq").alias("sum_freq")).where("n_paths > 0")
    return f.select("owner", "level", "bucket", "bit", "cnt"), v.select("owner", "level", "bucket", (F.col("sum_freq") / F.col("n_paths")).alias("val"), "n_paths", "sum_freq")


def replaced(filters: DataFrame, vals: DataFrame, gone: Index, came: Index, owners: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Counting filters and values of groups once summaries of their members are taken out (``gone``, as they were merged) and
    others put in (``came``); owners(owner, to) tells the groups."""
    (f1, v1), (f2, v2) = merge_weighted(gone, owners), merge_weighted(came, owners)
    f = filters.select("owner", "level", "bucket", "bit", "cnt").union(f1.select("owner", "level", "bucket", "bit", -F.col("cnt"))).union(f2.select("owner", "level", "bucket", "bit", "cnt"))
    v = vals.select("owner", "level", "bucket", "n_paths", "sum_freq").union(v1.select("owner", "level", "bucket", -F.col("n_paths"), -F.col("sum_freq"))).union(v2.select("owner", "level", "bucket", "n_paths", "sum_freq"))
    f = f.groupBy("owner", "level", "bucket", "bit").agg(F.sum("cnt").alias("cnt")).where("cnt > 0")
    v = v.groupBy("owner", "level", "bucket").agg(F.sum("n_paths").alias("n_paths"), F.sum("sum_freq").alias("sum_freq")).where("n_paths > 0")
    return f, v.select("owner", "level", "bucket", (F.col("sum_freq") / F.col("n_paths")).alias("val"), "n_paths", "sum_freq")


