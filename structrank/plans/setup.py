"""What the experiments share: a collection, its query set, placements side by side, and their estimated lattices.

Configurations are owners' names, ``placement/clusters/cluster``, so that one plan covers a whole parameter range instead of
a loop over it; queries of different configurations are kept apart by a compound query id.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from structrank.config import ClusterConfig, IndexConfig
from structrank.functions import paths as P
from structrank.operators import cluster as C
from structrank.operators import relax as R
from structrank.operators import summary as S
from structrank.session import saved
from structrank.sources import trees

#: Labels of the paths that queries are drawn from (a parameter of the experiments; ``relax.expanded`` takes longer queries).
SHORTEST, LONGEST = 4, 6
QUERIES, K = 12, 20
FOREIGN = "foo"


def query_set(doc_paths: DataFrame, n: int = QUERIES) -> DataFrame:
    """(query_id, variant, steps): label paths drawn with a heavy head from the collection's, as they are (variant 0), with one tag made
    foreign (1), or with a foreign step inserted (2). All draws are hashes of the query's number."""
    spark = doc_paths.sparkSession
    size = F.size(F.split("path", "/"))
    ranked = doc_paths.where(size.between(SHORTEST, LONGEST)).groupBy("path").agg(F.sum("freq").alias("freq"))
    from pyspark.sql import Window

    ranked = ranked.select("path", F.row_number().over(Window.orderBy(F.desc("freq"), "path")).alias("rank"), F.count("*").over(Window.partitionBy()).alias("most"))  # distinct short paths: bounded by labels
    ids = spark.range(n).select(F.col("id").alias("query_id"), ((P.hash31(F.col("id").cast("string")) + 0.5) / 2**31).alias("u"))
    drawn = ids.join(F.broadcast(ranked), F.col("rank") == F.least(F.col("most"), F.ceil(F.pow(F.col("most").cast("double"), "u"))))
    tags, at, variant = F.split("path", "/"), (P.hash31(F.concat(F.col("query_id").cast("string"), F.lit("p"))) % F.size(F.split("path", "/"))).cast("int"), F.col("query_id") % 3
    changed = F.when(variant == 1, F.transform(tags, lambda t, i: F.when(i == at, FOREIGN).otherwise(t))).when(variant == 2, F.concat(F.slice(tags, F.lit(1), at), F.array(F.lit(FOREIGN)), F.slice(tags, at + 1, F.size(tags)))).otherwise(tags)
    steps = F.transform(changed, lambda t, i: F.struct(F.when(i == 0, "//").otherwise("/").alias("axis"), t.alias("tag")))
    return drawn.select("query_id", variant.cast("int").alias("variant"), steps.alias("steps"))


@dataclass
class Setup:
    """A collection and its queries, each computed once for a query of the catalogue. All documents, unless an experiment varies
    their number (``docs``). ``counted``: numbers of clusters whose placements are counted in the pass that finds the trees."""

    spark: SparkSession
    sf_dir: str
    docs: int | None = None
    cfg: IndexConfig = field(default_factory=IndexConfig)
    k: int = K
    n_queries: int = QUERIES
    counted: tuple[int, ...] = ()

    def __post_init__(self) -> None:
        self.forest = trees.forest(self.spark, self.sf_dir, None if self.docs is None else max(1, self.docs // len(trees.CATEGORIES)), owners=self._owners(self.counted) if self.counted else None)
        self.queries = saved(query_set(self.forest.whole(), self.n_queries), 1)
        self.forms = R.lattice(self.queries)

    @cached_property
    def paths(self) -> DataFrame:
        """The root paths of every document, for what cannot be done by different trees."""
        return saved(trees.all_paths(self.spark, self.sf_dir) if self.docs is None else trees.collection(self.spark, self.sf_dir, self.docs))

    def _owners(self, clusters: tuple[int, ...], placements: tuple[str, ...] = ("rand", "clust")) -> Column:
        return F.array(*[F.concat(F.lit(f"{p}/{c:02d}/"), (C.random_owner if p == "rand" else C.category_owner)(c)) for p in placements for c in clusters])

    def placed(self, clusters: tuple[int, ...], placements: tuple[str, ...] = ("rand", "clust")) -> Column:
        """The owners of a document in all configurations, one row each."""
        return F.explode(self._owners(clusters, placements))

    def by_affinity(self, clusters: tuple[int, ...], sample: int = 240) -> DataFrame:
        """(doc_key, owner): the placement that clustering by affinity gives, without a look at categories: K-means over a bounded
        sample of documents, then every document to the nearest cluster."""
        few = C.documents(self.paths).orderBy(P.hash31(F.col("doc_key")), "doc_key").limit(sample).select("doc_key")
        index = C._kept(C.document_index(self.paths.join(few, "doc_key", "left_semi"), self.cfg))
        rows = C._rows(index)  # ``sample`` documents
        own = [(d, f"affin/{c:02d}/{o}") for c in clusters for d, o in C.kmeans(rows, ClusterConfig(clusters=c)).items()]
        assigned = self.spark.createDataFrame(own, "doc_key string, owner string")
        return saved(C.by_affinity(self.paths, C._kept(C._merged(index, assigned)), self.cfg, F.substring_index("cluster", "/", 2)))

    def index(self, assigned: DataFrame | Column | None, kind: str = "level_freq", cfg: IndexConfig | None = None) -> S.Index:
        """The index of all configurations (None: of those counted with the trees), each frame computed once."""
        held = self.forest.held if assigned is None else S.holdings(self.forest.docs, assigned)
        counts = saved(S.tree_counts(self.forest.rows(), held, (cfg or self.cfg).levels))
        i = S.build(counts, cfg or self.cfg, kind)
        return S.Index(i.kind, i.cfg, i.filters and saved(i.filters), i.vals and saved(i.vals), counts, saved(i.totals, 1))

    def estimated(self, index: S.Index) -> DataFrame:
        """The lattice with estimates; query_id becomes ``placement/clusters#query``."""
        e = R.estimated(self.queries, self.forms, index)
        return saved(e.withColumn("query_id", F.concat(F.substring_index("owner", "/", 2), F.lit("#"), "query_id")).drop("form"))

    def lists(self, index: S.Index) -> DataFrame:
        return saved(R.local_lists(self.estimated(index), self.k), 8)


def conf(query_id: str = "query_id") -> list[Column]:
    """placement and clusters of a compound query id."""
    return [F.substring_index(query_id, "/", 1).alias("placement"), F.substring_index(F.substring_index(query_id, "#", 1), "/", -1).cast("int").alias("clusters")]
