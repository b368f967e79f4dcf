"""What is done once for each different tree, against doing it for each document."""

from pyspark.sql import functions as F

from structrank.config import IndexConfig
from structrank.functions import paths as P
from structrank.operators import cluster as C
from structrank.operators import relax as R
from structrank.operators import summary as S
from structrank.operators import topk as T
from structrank.plans import workloads as W
from structrank.session import saved
from structrank.sources import trees

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_trees_hold_every_document_and_node(spark):
    f = trees.forest(spark, SF, owners=F.array(C.random_owner(4)))
    p = trees.all_paths(spark, SF)
    got = f.docs.join(f.rows().select("tree", "path", "freq"), "tree").select("doc_key", "category", "ord", "path", "freq")
    assert rows(got) == rows(p.select("doc_key", "category", "ord", "path", "freq"))
    assert rows(f.held.groupBy("owner", "tree").agg(F.sum("n"))) == rows(S.holdings(f.docs, C.random_owner(4)))
    assert rows(S.tree_counts(f.rows(), f.held, 3).select("owner", "path", "freq")) == rows(S.path_counts(p, C.random_owner(4), 3).select("owner", "path", "freq"))


def test_runs_of_lists_are_the_lists(spark):
    est = spark.createDataFrame([(f"r/02#{q}", f"{o}", u, float((q * 7 + o * 5 + u * 11) % 13) * u) for q in range(20) for o in range(3) for u in range(5)], "query_id string, owner string, units int, est double")
    for k in (1, 4, 9, 30):
        lists, runs = R.local_lists(est, k), R.local_runs(est, k)
        spread = lambda x: x.select("query_id", "owner", F.explode(F.sequence("first", "last")).alias("pos"), "units")
        assert rows(spread(runs)) == rows(lists.select("query_id", "owner", "pos", "units"))
        one, two = T.eliminate(lists, k), T.eliminate_runs(runs, k)
        assert [rows(spread(x)) for x in two] == [rows(x.select("query_id", "owner", "pos", "units")) for x in one]
        assert rows(T.pruning(runs, two, k, 3).select("query_id", "round", "dropped")) == rows(T.pruning(lists, one, k, 3).select("query_id", "round", "dropped"))


def test_runs_do_not_grow_with_k(spark):
    est = spark.createDataFrame([("r/02#0", "0", u, 1e9 * (u + 1)) for u in range(4)], "query_id string, owner string, units int, est double")
    runs = R.local_runs(est, 3_500_000_000)
    assert rows(runs) == [("r/02#0", "0", 0, 1, 10**9), ("r/02#0", "0", 1, 10**9 + 1, 2 * 10**9), ("r/02#0", "0", 2, 2 * 10**9 + 1, 3 * 10**9), ("r/02#0", "0", 3, 3 * 10**9 + 1, 3_500_000_000)]


def _equals_sql(spark, name):
    """A query without any frame of all documents' paths, against its SQL."""
    import duckdb

    import __spark_entry__ as E

    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = E.queries()[name](spark, SF)
    want = c.execute(f"select {', '.join(df.columns)} from ({E.oracle_sql()[name]})").fetchall()
    assert rows(df) == sorted(want, key=repr)


def _not_asked(*args, **kw):
    raise AssertionError("documents' paths are not needed")


def test_m_construction_keeps_no_row_for_each_node(spark, monkeypatch):
    monkeypatch.setattr(trees, "all_paths", _not_asked)
    _equals_sql(spark, "m_construction")


def test_w_build_clusters_keeps_no_row_for_each_node(spark, monkeypatch):
    monkeypatch.setattr(trees, "all_paths", _not_asked)
    _equals_sql(spark, "w_build_clusters")


def test_w_build_docs_keeps_no_row_for_each_node(spark, monkeypatch):
    monkeypatch.setattr(trees, "all_paths", _not_asked)
    _equals_sql(spark, "w_build_docs")


def test_lines_of_suppliers_are_shuffled_once(spark):
    plan = trees.documents(spark, SF, "supplier")._jdf.queryExecution().executedPlan().toString()
    dealt = [line for line in plan.splitlines() if "hashpartitioning(l_" in line]
    assert any("(l_partkey" in line for line in dealt) and not any("l_suppkey" in line and "l_partkey" in line for line in dealt), dealt


def test_w_build_docs_finds_trees_once(spark, monkeypatch):
    asked, plain = [], trees.forest
    monkeypatch.setattr(trees, "forest", lambda *args, **kw: asked.append((args[2:], kw)) or plain(*args, **kw))
    _equals_sql(spark, "w_build_docs")
    assert asked == [((), {})]


def test_assignment_by_trees_is_that_of_documents(spark):
    two, cfg = ("passage", "customer"), IndexConfig()
    f, p = trees.forest(spark, SF, 12, two), saved(trees.collection(spark, SF, 24, two), 1)
    seeds = f.docs.groupBy("category").agg(F.min("doc_key").alias("doc_key")).select("doc_key", F.col("category").alias("owner"))
    index, done = C._kept(C.document_index(p, cfg)), seeds
    rest = C.documents(p).join(seeds, "doc_key", "left_anti").select("doc_key", (P.hash31(F.col("doc_key")) % 2).alias("epoch"))
    for e in range(2):
        batch = rest.where(F.col("epoch") == e).select(F.col("doc_key").alias("owner"))
        done = saved(done.union(C.nearest(C._of(index, batch), C._merged(index, done)).select("doc_key", "owner")), 1)
    assert rows(C.assign(f, seeds, cfg, epochs=2)) == rows(done)


def test_updates_by_trees_are_those_of_documents(spark):
    f, p = trees.forest(spark, SF), trees.all_paths(spark, SF)
    got = W.updated_trees(f.docs.withColumn("to", F.col("category")))
    drawn = W.drawn_updates(p).join(f.docs.select("doc_key", "tree", F.col("category").alias("to")), "doc_key").join(f.docs.select(F.col("doc_key").alias("next"), F.col("tree").alias("then")), "next")
    assert rows(got.select("to", "tree", "next")) == rows(drawn.select("to", "tree", "then"))


def test_s_lookups_asks_for_the_paths_of_pages(spark):
    _equals_sql(spark, "s_lookups")
    assert "pages.parquet" in __import__("__spark_entry__").queries()["s_lookups"](spark, SF)._jdf.queryExecution().toString()


def test_made_up_data_is_read_from_a_table(spark):
    q = __import__("__spark_entry__").queries()
    for name, table in (("o_recursive", "orders"), ("o_relaxations", "pages"), ("o_overlay", "orders"), ("w_motivation", "orders")):
        read = []
        plain = type(spark.read).parquet
        try:
            type(spark.read).parquet = lambda self, *paths, **kw: read.extend(paths) or plain(self, *paths, **kw)
            q[name](spark, SF)
        finally:
            type(spark.read).parquet = plain
        assert [p for p in read if p.endswith(f"/{table}.parquet")], name
