"""Queries against their SQL on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as E

SF = "/root/testdata/sf0.001"
NAMES = [n for n in E.oracle_sql() if n[:2] in ("p_", "x_", "o_", "t_") or n in ("q_lattice", "q_expanded", "q_best_first", "s_estimate_level_freq", "c_assign_epoch", "c_split", "c_update", "c_delete_values", "w_processing", "w_early_stop", "w_influence_k", "w_motivation") or n[:2] == "m_"]


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    c.execute("set TimeZone='UTC'")
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, db, name):
    df = E.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)
    cur = db.execute(E.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    want = sorted((tuple(r[names.index(c)] for c in cols) for r in cur.fetchall()), key=repr)
    assert sorted(names) == cols and got == want


def test_entry(spark):
    rows = E.entry(spark).collect()
    assert len(rows) == 20 and rows[0]["units"] <= rows[-1]["units"]


def test_stream_summary_equals_the_one_built_at_once(spark):
    from pyspark.sql import functions as F

    from structrank.functions import paths as P
    from structrank.streaming import arrivals

    e = spark.read.parquet(f"{SF}/events.parquet").select(F.concat(F.lit("event/"), F.regexp_replace(F.lower("event_type"), "[^a-z0-9]", "_")).alias("path"))
    want = e.select(F.explode(P.bits(F.col("path"), 1024, 4)).alias("bit")).groupBy("bit").agg(F.count("*").alias("cnt"))
    assert sorted(map(tuple, arrivals.summary(spark, SF).collect())) == sorted(map(tuple, want.collect()))


def test_page_folder_source(spark, tmp_path):
    from structrank.sources.web_pages import PageFolder

    (tmp_path / "a.html").write_text("<p><b></b><br></p>")
    spark.dataSource.register(PageFolder)
    rows = spark.read.format("page_folder").load(str(tmp_path)).orderBy("node_id").collect()
    assert [tuple(r) for r in rows] == [("a.html", 0, "p"), ("a.html", 1, "p/b"), ("a.html", 2, "p/br")]


def test_xml_files(spark, tmp_path):
    from structrank.sources import trees

    (tmp_path / "a.xml").write_text("<?xml version='1.0'?><!DOCTYPE A [<!ELEMENT A (b)>]>\n<A k='<x>'><b/><b c=\"/\">t<!-- <d> --></b>\n<n:e></n:e ></A>")
    (tmp_path / "b.xml").write_text("")
    rows = trees.xml_files(spark, str(tmp_path)).orderBy("path").collect()
    assert [(r["doc_key"], r["path"], r["freq"]) for r in rows] == [("a.xml", "A", 1), ("a.xml", "A/b", 2), ("a.xml", "A/n:e", 1)]


def test_bucketed_join_does_not_shuffle(spark):
    plan = E.queries()["o_sink_bucketed"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Exchange hashpartitioning" not in plan


def test_clusters_by_affinity_keep_categories_together(spark):
    from structrank.config import ClusterConfig
    from structrank.operators import cluster as C
    from structrank.session import saved
    from structrank.sources import trees

    p = saved(trees.collection(spark, SF, 80), 2)
    docs = C.documents(p)
    got = C.purity(C.fitted(p, ClusterConfig(clusters=8, iterations=2, sample=40)), docs).collect()
    assert sum(r["docs"] for r in got) == docs.count()  # every document, not only the sample
    assert sum(r["docs"] * r["purity"] for r in got) >= 0.75 * sum(r["docs"] for r in got)


def test_a_collection_is_the_first_documents_of_each_category(spark):
    from pyspark.sql import functions as F

    from structrank.sources import trees

    few = trees.collection(spark, SF, 40)
    every = trees.all_paths(spark, SF)
    first = every.select("category", "ord").distinct().groupBy("category").agg(F.slice(F.sort_array(F.collect_list("ord")), 1, 5).alias("o")).select("category", F.explode("o").alias("ord"))
    want = every.join(first, ["category", "ord"], "left_semi")
    key = lambda df: sorted(map(tuple, df.select("doc_key", "path", "freq").collect()))
    assert key(few) == key(want)


def test_seeds_of_a_split_in_blocks_are_the_least_alike_pair(spark, monkeypatch):
    from pyspark.sql import functions as F

    from structrank.config import IndexConfig
    from structrank.operators import cluster as C
    from structrank.operators import summary as S
    from structrank.sources import trees

    monkeypatch.setattr(C, "BLOCK", 7)
    p = trees.paths(spark, SF, "page")
    want = S.distance(C.document_index(p, IndexConfig())).orderBy(F.desc(F.round("dist", 9)), "a", "b").first()
    got = C.split_seeds(p).first()
    assert (got["a"], got["b"]) == (want["a"], want["b"]) and abs(got["dist"] - want["dist"]) < 1e-6


def test_inserts_split_an_overfull_cluster_and_go_on(spark):
    from structrank.config import ClusterConfig, IndexConfig
    from structrank.operators import cluster as C
    from structrank.sources import trees

    p = trees.paths(spark, SF, "page")
    keys = [r[0] for r in p.select("doc_key").distinct().orderBy("doc_key").collect()]
    start = spark.createDataFrame([(k, "0000") for k in keys[:10]], "doc_key string, owner string")
    came = lambda ks: spark.createDataFrame([(k,) for k in ks], "doc_key string")
    cfg = ClusterConfig(max_docs=15, max_fpr=1.0)
    one = C.insert(p, start, came(keys[10:14]), cfg, IndexConfig())
    assert one.select("owner").distinct().count() == 1 and one.count() == 14
    two = C.insert(p, one, came(keys[14:20]), cfg, IndexConfig())
    assert two.select("owner").distinct().count() == 2 and two.count() == 20
    three = C.insert(p, two, came(keys[20:22]), cfg, IndexConfig())
    assert sorted(r[0] for r in three.select("doc_key").collect()) == sorted(keys[:22])
    assert C.overfull(p, start, ClusterConfig(max_docs=50, max_fpr=1e-12), IndexConfig(bits=64)) == ["0000"]  # too many absent paths found
