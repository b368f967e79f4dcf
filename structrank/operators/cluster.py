"""Clusters of documents: placement, incremental assignment, bootstrap, maintenance, splitting and joining.

Assignments are frames (doc_key, owner), owner being the cluster's name as text. Only frames with a row for a cluster (or a
pair of them) come to the driver.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.config import ClusterConfig, IndexConfig
from structrank.functions import paths as P
from structrank.operators import summary as S
from structrank.session import saved, small
from structrank.sources.trees import CATEGORIES, Forest

#: Digits of a cluster number in its name, so that names order as numbers.
_NAME = "%04d"


def name(number: Column) -> Column:
    return F.format_string(_NAME, number.cast("int"))


def documents(doc_paths: DataFrame) -> DataFrame:
    return doc_paths.select("doc_key", "category").distinct()


def random_owner(clusters: int) -> Column:
    """Uniform placement by a hash of the document's key."""
    return name(P.hash31(F.col("doc_key")) % clusters)


def category_owner(clusters: int) -> Column:
    """The placement that a perfect clustering by category gives: neighbouring categories share a cluster where there are fewer
    clusters than categories, and a category is dealt over several where there are more."""
    n = len(CATEGORIES)
    at = F.array_position(F.array(*map(F.lit, CATEGORIES)), F.col("category")) - 1
    if clusters <= n:
        return name(F.floor(at * clusters / n))
    own = F.floor((clusters - 1 - at) / n) + 1  # clusters of this category
    return name(at + n * (F.floor(P.hash31(F.col("doc_key")) / 256) % own))


def random(docs: DataFrame, clusters: int) -> DataFrame:
    return docs.select("doc_key", random_owner(clusters).alias("owner"))


def by_category(docs: DataFrame, clusters: int) -> DataFrame:
    return docs.select("doc_key", category_owner(clusters).alias("owner"))


def document_index(doc_paths: DataFrame, cfg: IndexConfig) -> S.Index:
    """A summary of each document."""
    return S.build(S.document_counts(doc_paths, cfg.levels), cfg)


def tree_index(forest: Forest, cfg: IndexConfig) -> S.Index:
    """A summary of each different tree, computed once; owners are the trees' names as text."""
    rows = forest.rows().select(F.col("tree").cast("string").alias("doc_key"), "path", "freq")
    return _kept(document_index(rows, cfg))


def like(doc_paths: DataFrame) -> DataFrame:
    """(doc_key, like, second): the two smallest keys of the documents with the very same tree. Equal trees have equal summaries,
    so what costs much is done once for each tree, at ``like``."""
    tree = F.sort_array(F.collect_list(F.struct("path", "freq")))
    each = saved(doc_paths.groupBy("doc_key").agg(tree.alias("t")).select("doc_key", F.xxhash64("t").alias("a"), F.xxhash64(F.lit("tree"), "t").alias("b")))
    first = each.groupBy("a", "b").agg(F.min("doc_key").alias("like"))
    at = each.join(first, ["a", "b"])
    second = at.where("doc_key > like").groupBy("like").agg(F.min("doc_key").alias("second"))
    return at.select("doc_key", "like").join(second, "like", "left").select("doc_key", "like", "second")


def one_of_each(doc_paths: DataFrame, alike: DataFrame) -> DataFrame:
    """The paths of one document for each different tree: those that stand in ``like`` of alike(doc_key, like)."""
    return doc_paths.join(alike.select(F.col("like").alias("doc_key")).distinct(), "doc_key", "left_semi")


def cluster_index(doc_paths: DataFrame, assigned: DataFrame | Column, cfg: IndexConfig, kind: str = "level_freq") -> S.Index:
    """A summary of each cluster, from its documents' paths."""
    return S.build(S.path_counts(doc_paths, assigned, cfg.levels), cfg, kind)


def nearest(docs: S.Index, clusters: S.Index, group: Column | None = None) -> DataFrame:
    """(doc_key, owner, sim): the cluster with the greatest affinity, in each group of them; ties go to the first name."""
    w = Window.partitionBy("doc", *([] if group is None else [group])).orderBy(F.desc(F.round("sim", 9)), "cluster")
    return S.affinity(docs, clusters).withColumn("r", F.row_number().over(w)).where("r = 1").select(F.col("doc").alias("doc_key"), F.col("cluster").alias("owner"), "sim")


def _of(index: S.Index, owners: DataFrame) -> S.Index:
    """The part of an index that belongs to owners(owner)."""
    keep = lambda f: f.join(owners.select("owner").distinct(), "owner", "left_semi")
    return S.Index(index.kind, index.cfg, keep(index.filters), keep(index.vals), keep(index.counts), keep(index.totals))


def _merged(index: S.Index, assigned: DataFrame) -> S.Index:
    """Cluster summaries from document summaries: assigned(doc_key, owner), or assigned(doc_key, owner, n) where a summary stands for
    ``n`` documents."""
    to = assigned.select(F.col("doc_key").alias("owner"), F.col("owner").alias("to"), *([F.col("n")] if "n" in assigned.columns else []))
    f, v = S.merge_weighted(index, to)
    totals = index.totals.join(to, "owner").groupBy(F.col("to").alias("owner")).agg(F.sum(F.col("total") * (F.col("n") if "n" in to.columns else F.lit(1))).alias("total"))
    return S.Index(index.kind, index.cfg, f, v, index.counts.limit(0), totals)


def _kept(index: S.Index) -> S.Index:
    """The same index computed once."""
    return S.Index(index.kind, index.cfg, saved(index.filters), saved(index.vals), index.counts, saved(index.totals))


Rows = dict[str, list[tuple[int, float, frozenset]]]


def _rows(index: S.Index) -> Rows:
    """A bounded index on the driver: of each owner (level, value, bits) of its buckets."""
    bits = index.filters.groupBy("owner", "level", "bucket").agg(F.collect_list("bit").alias("bits"))
    out: Rows = {}
    for r in bits.join(index.vals, ["owner", "level", "bucket"]).select("owner", "level", "bucket", "val", "bits").orderBy("owner", "level", "bucket").toLocalIterator():
        out.setdefault(r["owner"], []).append((r["level"], r["val"], frozenset(r["bits"])))
    return out


def _union(rows: Rows, owners: list[str]) -> dict[int, set]:
    out: dict[int, set] = {}
    for o in owners:
        for level, _, bits in rows[o]:
            out.setdefault(level, set()).update(bits)
    return out


def _alike(own: list[tuple[int, float, frozenset]], cluster: dict[int, set]) -> float:
    """Affinity of one summary to a cluster's bits."""
    total = 0.0
    for level, val, bits in own:
        theirs = cluster.get(level, set())
        if c := len(bits & theirs):
            total += val * c / (len(bits) + len(theirs) - c)
    return round(total, 9)


def farthest_first(rows: Rows, clusters: int) -> list[str]:
    """Seeds: the document with the smallest hash, then each time the one least like those chosen (by the share of its values)."""
    from hashlib import md5

    names = sorted(rows, key=lambda d: (int(md5(d.encode()).hexdigest()[:8], 16) % 2**31, d))
    chosen = names[:1]
    total = {d: sum(v for _, v, _ in rows[d]) for d in rows}
    best = dict.fromkeys(rows, -1.0)
    while chosen and len(chosen) < min(clusters, len(rows)):
        last = _union(rows, chosen[-1:])
        for d in rows:
            best[d] = max(best[d], round(_alike(rows[d], last) / total[d], 9))
        chosen.append(min((d for d in rows if d not in chosen), key=lambda d: (best[d], d)))
    return chosen


def kmeans(rows: Rows, cfg: ClusterConfig) -> dict[str, str]:
    """Cluster of each document of a sample: centroids are the documents' bits together; ends when none moves, or after ``iterations``."""
    own = {d: _NAME % i for i, d in enumerate(farthest_first(rows, cfg.clusters))}
    for _ in range(cfg.iterations):
        groups: dict[str, list[str]] = {}
        for d, o in own.items():
            groups.setdefault(o, []).append(d)
        centres = {o: _union(rows, ds) for o, ds in sorted(groups.items())}
        now = {d: min(centres, key=lambda o: (-_alike(rows[d], centres[o]), o)) for d in rows}
        if now == own:
            break
        own = now
    return own


def bootstrap(doc_paths: DataFrame, cfg: ClusterConfig = ClusterConfig(), index_cfg: IndexConfig = IndexConfig()) -> DataFrame:
    """(doc_key, owner) of a bounded sample (the first ``cfg.sample`` documents by hash) clustered by K-means on the driver; then clusters
    closer than ``eps`` are joined, which may leave some empty. ``fitted`` deals out all documents."""
    sample = documents(doc_paths).orderBy(P.hash31(F.col("doc_key")), "doc_key").limit(cfg.sample).select("doc_key")
    index = _kept(document_index(doc_paths.join(sample, "doc_key", "left_semi"), index_cfg))
    own = kmeans(_rows(index), cfg)
    assigned = doc_paths.sparkSession.createDataFrame(sorted(own.items()), "doc_key string, owner string")
    joined = coalesce(_merged(index, assigned), cfg.eps)
    return assigned.join(joined, "owner").select("doc_key", F.col("to").alias("owner"))


def fitted(doc_paths: DataFrame, cfg: ClusterConfig = ClusterConfig(), index_cfg: IndexConfig = IndexConfig()) -> DataFrame:
    """(doc_key, owner) of all documents: clusters are found in a bounded sample, and every document goes to the nearest of them."""
    start = saved(bootstrap(doc_paths, cfg, index_cfg), 1)
    chosen = doc_paths.join(F.broadcast(start.select("doc_key")), "doc_key", "left_semi")  # cfg.sample keys
    return by_affinity(doc_paths, _kept(_merged(document_index(chosen, index_cfg), start)), index_cfg)


def affinities(doc_paths: DataFrame, clusters: S.Index, cfg: IndexConfig) -> DataFrame:
    """(doc, cluster, sim) of every document and cluster, found once for each different tree."""
    alike = saved(like(doc_paths).select("doc_key", "like"))
    one = one_of_each(doc_paths, alike)
    sims = S.affinity(_kept(document_index(one, cfg)), clusters).withColumnRenamed("doc", "like")
    return alike.join(sims, "like").select(F.col("doc_key").alias("doc"), "cluster", "sim")


def by_affinity(doc_paths: DataFrame, clusters: S.Index, cfg: IndexConfig, group: Column | None = None) -> DataFrame:
    """(doc_key, owner): every document's nearest cluster (of each group of clusters), found once for each different tree."""
    alike = saved(like(doc_paths).select("doc_key", "like"))
    one = one_of_each(doc_paths, alike)
    near = nearest(_kept(document_index(one, cfg)), clusters, group).select(F.col("doc_key").alias("like"), "owner")
    return alike.join(near, "like").select("doc_key", "owner")


def coalesce(clusters: S.Index, eps: float) -> DataFrame:
    """(owner, to): clusters nearer than ``eps`` to each other, directly or through others, under the first name. A row a cluster."""
    names = [r[0] for r in clusters.totals.select("owner").orderBy("owner").collect()]  # one row a cluster
    top = dict(zip(names, names, strict=True))

    def find(x: str) -> str:
        while top[x] != x:
            x = top[x]
        return x

    for r in S.distance(clusters).where(F.col("dist") < eps).orderBy("a", "b").collect():  # pairs of clusters
        a, b = find(r["a"]), find(r["b"])
        top[max(a, b)] = min(a, b)
    return clusters.totals.sparkSession.createDataFrame([(n, find(n)) for n in names], "owner string, to string")


def assign(forest: Forest, seeds: DataFrame, cfg: IndexConfig = IndexConfig(), epochs: int = 1, fill_min_dist: float | None = None, clusters: int = 8) -> DataFrame:
    """(doc_key, owner) of all documents: seeds(doc_key, owner) as they are, the others to the nearest cluster in ``epochs`` batches by
    hash; clusters take in a batch before the next comes. With ``fill_min_dist`` a document at least so far from all opens an empty one.
    Summaries are of different trees, and a cluster holds each as often as it has documents with that tree."""
    index, seeds = tree_index(forest, cfg), small(seeds.select("doc_key", "owner"))
    docs = saved(forest.docs.select("doc_key", F.col("tree").cast("string").alias("tree")))
    own = docs.join(seeds, "doc_key").select("doc_key", "tree", "owner")
    rest = docs.join(seeds, "doc_key", "left_anti").withColumn("epoch", P.hash31(F.col("doc_key")) % epochs)
    held = saved(own.groupBy(F.col("tree").alias("doc_key"), "owner").agg(F.count("*").alias("n")), 1)
    done = own.select("doc_key", "owner")
    for e in range(epochs):
        batch = rest.where(F.col("epoch") == e)
        came = saved(batch.groupBy(F.col("tree").alias("doc_key")).agg(F.count("*").alias("n")))
        sims = saved(nearest(_of(index, came.select(F.col("doc_key").alias("owner"))), _merged(index, held)))
        got = batch.join(sims.select(F.col("doc_key").alias("tree"), "owner"), "tree").select("doc_key", "tree", "owner")
        more = came.join(sims, "doc_key").select("doc_key", "owner", "n")
        if fill_min_dist is not None:
            total = index.vals.groupBy(F.col("owner").alias("doc_key")).agg(F.sum("val").alias("t"))
            far = sims.join(total, "doc_key").where(F.col("sim") / F.col("t") < 1 - fill_min_dist).select(F.col("doc_key").alias("tree"))
            used = {r[0] for r in held.select("owner").distinct().collect()}  # one row a cluster
            free = [_NAME % i for i in range(clusters) if _NAME % i not in used]
            if free:  # the first far document by hash opens the first empty cluster
                one = saved(batch.join(far, "tree", "left_semi").orderBy(P.hash31(F.col("doc_key")), "doc_key").limit(1).select("doc_key", F.lit(free[0]).alias("new")), 1)
                got = got.join(F.broadcast(one), "doc_key", "left").select("doc_key", "tree", F.coalesce("new", "owner").alias("owner"))
                more = got.groupBy(F.col("tree").alias("doc_key"), "owner").agg(F.count("*").alias("n"))
        held = saved(held.unionByName(more).groupBy("doc_key", "owner").agg(F.sum("n").alias("n")))
        done = done.union(got.select("doc_key", "owner"))
    return done


#: Trees in a block of pairs that one task compares.
BLOCK = 256


def _pairs(pdf, cfg: IndexConfig):
    """The least alike pair of one pair of blocks, by products of bit matrices."""
    import numpy as np
    import pandas as pd

    owners = sorted(set(pdf["owner"]))
    at = {o: i for i, o in enumerate(owners)}
    sims = np.zeros((len(owners), len(owners)))
    total = np.zeros(len(owners))
    for _, rows in pdf.groupby("level"):
        wide = np.zeros((len(rows), cfg.bits), np.float32)
        who = rows["owner"].map(at).to_numpy()
        for i, bits in enumerate(rows["bits"]):
            wide[i, list(bits)] = 1
        union = np.zeros((len(owners), cfg.bits), np.float32)
        np.maximum.at(union, who, wide)
        both = (wide @ union.T).astype(np.float64)
        share = both / np.maximum(wide.sum(1)[:, None] + union.sum(1)[None, :] - both, 1)
        np.add.at(sims, who, rows["val"].to_numpy()[:, None] * share)
        np.add.at(total, who, rows["val"].to_numpy())
    rel = sims / total[:, None]
    dist = np.round(1 - (rel + rel.T) / 2, 9)
    second = dict(zip(pdf["owner"], pdf["second"], strict=True))
    block = dict(zip(pdf["owner"], pdf["block"], strict=True))
    best = (0.0, "", "")
    one_block = len(set(block.values())) == 1
    found = []
    for i, a in enumerate(owners):
        if second[a]:  # an equal tree: as far from this one as it is from itself
            found.append((a, second[a], dist[i, i]))
        row = dist[i].copy()
        row[: i + 1] = -np.inf
        if not one_block:
            row[[block[o] == block[a] for o in owners]] = -np.inf
        if len(row) and (j := int(np.argmax(row))) > i and row[j] > -np.inf:
            found.append((a, owners[j], row[j]))
    best = sorted(found, key=lambda x: (-x[2], x[0], x[1]))[:1]
    return pd.DataFrame(best, columns=["a", "b", "dist"])


def split_seeds(doc_paths: DataFrame, cfg: IndexConfig = IndexConfig()) -> DataFrame:
    """(a, b, dist): the two documents of a cluster that are least alike, ties by key. Exact: all different trees are compared, in
    pairs of blocks of ``BLOCK``; equal ones once."""
    alike = saved(like(doc_paths))
    first = alike.where("doc_key = like").select("like", "second")
    index = _kept(document_index(doc_paths.join(first.select(F.col("like").alias("doc_key")), "doc_key", "left_semi"), cfg))
    n = max(1, -(-index.totals.count() // BLOCK))
    bits = index.filters.groupBy("owner", "level", "bucket").agg(F.collect_list("bit").alias("bits")).join(index.vals, ["owner", "level", "bucket"])
    rows = bits.join(first.withColumnRenamed("like", "owner"), "owner").withColumn("block", F.pmod(F.xxhash64("owner"), F.lit(n)).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    rows = rows.select("owner", "second", "level", "val", "bits", "block", other.alias("o")).select("*", F.least("block", "o").alias("x"), F.greatest("block", "o").alias("y"))
    best = rows.groupBy("x", "y").applyInPandas(lambda pdf: _pairs(pdf, cfg), "a string, b string, dist double")
    return best.select("a", "b", "dist").orderBy(F.desc("dist"), "a", "b").limit(1)


def split(doc_paths: DataFrame, owner: str, new: str, cfg: IndexConfig = IndexConfig()) -> DataFrame:
    """(doc_key, owner): a cluster's documents in two, by the nearer of its two seeds; the first seed's half keeps the name."""
    pair = split_seeds(doc_paths, cfg).first()
    if pair is None:
        return documents(doc_paths).select("doc_key", F.lit(owner).alias("owner"))
    seeds = doc_paths.sparkSession.createDataFrame([(pair["a"], owner), (pair["b"], new)], "doc_key string, owner string")
    two = _kept(_merged(document_index(doc_paths.join(F.broadcast(seeds), "doc_key", "left_semi"), cfg), seeds))
    return by_affinity(doc_paths, two, cfg).join(F.broadcast(seeds.select("doc_key")), "doc_key", "left_anti").union(seeds)


def overfull(doc_paths: DataFrame, assigned: DataFrame, cfg: ClusterConfig, index_cfg: IndexConfig) -> list[str]:
    """Clusters to split: over ``max_docs`` documents, or expected to find over ``max_fpr`` of the label paths that are absent."""
    n = assigned.groupBy("owner").agg(F.count("*").alias("n"))
    p = S.subpath_fpr(cluster_index(doc_paths, assigned, index_cfg)).groupBy("owner").agg(F.avg("p").alias("p"))
    return [r["owner"] for r in n.join(p, "owner").where((F.col("n") > cfg.max_docs) | (F.col("p") > cfg.max_fpr)).orderBy("owner").collect()]  # a row a cluster


def insert(doc_paths: DataFrame, assigned: DataFrame, came: DataFrame, cfg: ClusterConfig, index_cfg: IndexConfig) -> DataFrame:
    """(doc_key, owner): clusters once the documents came(doc_key) have joined the nearest ones and overfull clusters are split in two."""
    held = doc_paths.join(assigned.select("doc_key"), "doc_key", "left_semi")
    new = doc_paths.join(came, "doc_key", "left_semi")
    now = saved(assigned.union(by_affinity(new, _kept(_merged(document_index(held, index_cfg), assigned)), index_cfg)), 4)
    for owner in overfull(doc_paths, now, cfg, index_cfg):
        names = {r[0] for r in now.select("owner").distinct().collect()}  # a row a cluster
        free = next(_NAME % i for i in range(len(names) + 1) if _NAME % i not in names)
        own = now.where(F.col("owner") == owner)
        if own.count() > 1:
            now = saved(now.where(F.col("owner") != owner).union(split(doc_paths.join(own.select("doc_key"), "doc_key", "left_semi"), owner, free, index_cfg)), 4)
    return now


def absorbed(clusters: S.Index, sizes: DataFrame, min_docs: int) -> DataFrame:
    """(owner, to): each cluster of fewer than ``min_docs`` documents joins the nearest other one; sizes(owner, n). A row a cluster."""
    few = sizes.where(F.col("n") < min_docs).select("owner")
    d = S.distance(clusters)
    both = d.select(F.col("a").alias("owner"), F.col("b").alias("to"), "dist").union(d.select("b", "a", "dist"))
    near = both.join(few, "owner").groupBy("owner").agg(F.min(F.struct(F.round("dist", 9).alias("dist"), "to"))["to"].alias("to"))
    return clusters.totals.select("owner").join(near, "owner", "left").select("owner", F.coalesce("to", "owner").alias("to"))


def hierarchy(clusters: S.Index, fan_out: int = 2) -> DataFrame:
    """(level, owner, parent): the nearest pairs of clusters are joined, level by level, until ``fan_out`` or fewer are left. A row a cluster."""
    names = [r[0] for r in clusters.totals.select("owner").orderBy("owner").collect()]  # one row a cluster
    dist = {(r["a"], r["b"]): r["dist"] for r in S.distance(clusters).collect()}  # pairs of clusters
    groups = {n: [n] for n in names}
    rows, level = [], 0
    while len(groups) > max(1, fan_out):
        mean = lambda x, y: sum(dist[min(a, b), max(a, b)] for a in groups[x] for b in groups[y]) / (len(groups[x]) * len(groups[y]))
        left, parents = sorted(groups), {}
        pairs = sorted((round(mean(x, y), 9), x, y) for i, x in enumerate(left) for y in left[i + 1 :])
        for _, x, y in pairs:
            if x not in parents and y not in parents:
                parents[x] = parents[y] = x
        for x in left:
            parents.setdefault(x, x)
        rows += [(level, x, parents[x]) for x in left]
        merged: dict[str, list[str]] = {}
        for x in left:
            merged.setdefault(parents[x], []).extend(groups[x])
        groups, level = merged, level + 1
    rows += [(level, x, "root") for x in sorted(groups)]
    return clusters.totals.sparkSession.createDataFrame(rows, "level int, owner string, parent string")


def route(clusters: S.Index, tree: DataFrame, asked: S.Index) -> DataFrame:
    """(doc, level, owner): the way of each summary of ``asked`` down a hierarchy(level, owner, parent): at every level the child with
    the greatest affinity, an inner node having the bits of all clusters below it."""
    rows = [(r["level"], r["owner"], r["parent"]) for r in tree.collect()]  # a row a cluster and level
    top = max(level for level, _, _ in rows)
    below: dict[tuple[int, str], list[str]] = {(0, o): [o] for level, o, _ in rows if level == 0}
    for level in range(1, top + 1):
        for _, o, parent in (r for r in rows if r[0] == level - 1):
            below.setdefault((level, parent), []).extend(below[level - 1, o])
    spark = tree.sparkSession
    groups = spark.createDataFrame([(c, f"{level}:{o}") for (level, o), cs in sorted(below.items()) for c in cs], "owner string, to string")
    f, v = S.merge_weighted(clusters, groups)
    totals = clusters.totals.join(groups, "owner").groupBy(F.col("to").alias("owner")).agg(F.sum("total").alias("total"))
    sims = saved(S.affinity(asked, S.Index(clusters.kind, clusters.cfg, f, v, clusters.counts, totals)).select("doc", F.split("cluster", ":")[0].cast("int").alias("level"), F.split("cluster", ":")[1].alias("owner"), F.round("sim", 9).alias("sim")))
    up = spark.createDataFrame(rows, "level int, owner string, parent string")
    at, out = asked.totals.select(F.col("owner").alias("doc"), F.lit("root").alias("parent")), None
    for level in range(top, -1, -1):
        w = Window.partitionBy("doc").orderBy(F.desc("sim"), "owner")
        step = sims.where(F.col("level") == level).join(F.broadcast(up.where(F.col("level") == level).drop("level")), "owner").join(at, ["doc", "parent"])
        step = saved(step.withColumn("r", F.row_number().over(w)).where("r = 1").select("doc", F.lit(level).alias("level"), "owner"), 1)
        out = step if out is None else out.union(step)
        at = step.select("doc", F.col("owner").alias("parent"))
    return out


def purity(assigned: DataFrame, docs: DataFrame) -> DataFrame:
    """(owner, docs, purity): share of each cluster's documents that are of its largest category; docs(doc_key, category)."""
    n = assigned.join(docs, "doc_key").groupBy("owner", "category").agg(F.count("*").alias("n"))
    return n.groupBy("owner").agg(F.sum("n").alias("docs"), (F.max("n") / F.sum("n")).alias("purity"))


def placement(assigned: DataFrame, workers: int, most_docs: int) -> DataFrame:
    """(owner, part, parts, worker): clusters mapped to workers; a cluster of over ``most_docs`` documents takes several."""
    n = assigned.groupBy("owner").agg(F.count("*").alias("n"))
    parts = F.ceil(F.col("n") / most_docs).cast("int")
    each = n.select("owner", parts.alias("parts"), F.explode(F.sequence(F.lit(0), parts - 1)).alias("part"))
    return each.select("owner", "part", "parts", (P.hash31(F.concat_ws("/", "owner", "part")) % workers).cast("int").alias("worker"))
