"""Worked examples, closed forms and properties of the methods."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from structrank.config import IndexConfig, RelaxConfig
from structrank.functions import paths as P
from structrank.functions.grammar import parse
from structrank.operators import match as M
from structrank.operators import relax as R
from structrank.operators import summary as S
from structrank.operators import topk as T

# The worked example: label paths by frequency.
FREQ = {"a": 10, "b": 20, "c": 100, "d": 250, "a/b": 20, "b/c": 100, "b/d": 250, "a/b/c": 100, "a/b/d": 250}
CFG = IndexConfig(levels=3, buckets=2, bits=4096)


def counts(spark, freq=FREQ, owner="x"):
    return spark.createDataFrame([(owner, p.count("/"), p, f, 1) for p, f in freq.items()], "owner string, level int, path string, freq long, docs long")


@pytest.mark.parametrize("policy", ["ceil_rank", "log_sse"])
def test_buckets_of_the_example(spark, policy):
    b = {(r["level"], r["path"]): r["bucket"] for r in S.bucketed(counts(spark), IndexConfig(buckets=2, policy=policy)).collect()}
    assert b == {(0, "a"): 1, (0, "b"): 1, (0, "c"): 2, (0, "d"): 2, (1, "a/b"): 1, (1, "b/c"): 2, (1, "b/d"): 2, (2, "a/b/c"): 1, (2, "a/b/d"): 2}


def test_plain_errors_cut_elsewhere(spark):
    b = {r["path"]: r["bucket"] for r in S.bucketed(counts(spark), IndexConfig(buckets=2, policy="sse")).collect()}
    assert (b["c"], b["d"]) == (1, 2)


def test_values_and_estimates_of_the_example(spark):
    index = S.build(counts(spark), CFG)
    vals = {(r["level"], r["bucket"]): r["val"] for r in index.vals.collect()}
    assert vals == {(0, 1): 15, (0, 2): 175, (1, 1): 20, (1, 2): 175, (2, 1): 100, (2, 2): 250}
    texts = ["a", "b", "c", "b/d", "a/b/c", "a/b/d", "a/c", "b/c/d"]
    q = M.queries(spark, texts)
    est = R.estimated(q, R.lattice(q).where("units = 0"), index)
    got = {texts[r["query_id"]]: r["est"] for r in est.collect()}
    assert got == {"a": 15, "b": 15, "c": 175, "b/d": 15, "a/b/c": 15, "a/b/d": 15, "a/c": 0, "b/c/d": 0}


def test_first_relaxations_of_a_missing_path(spark):
    index = S.build(counts(spark), CFG)
    q = M.queries(spark, ["a/c"])
    got = [(r["form"], r["units"], r["est"]) for r in R.best_first(R.estimated(q, R.lattice(q), index), RelaxConfig(k=175)).orderBy("step").collect()]
    assert got == [("//*/c", 1, 175.0)]
    got = [r["form"] for r in R.best_first(R.estimated(q, R.lattice(q), index), RelaxConfig(k=176)).orderBy("step").collect()]
    assert got[:4] == ["//*/c", "//a", "//a/*", "//a//c"]


@pytest.mark.parametrize(("n", "size"), [(1, 2), (2, 10), (3, 42), (4, 170), (5, 682), (6, 2730)])
def test_lattice_sizes(spark, n, size):
    q = M.queries(spark, ["/".join("abcdef"[:n])])
    r = R.lattice(q).agg(F.count("*"), F.max("units"), F.count_distinct(P.text(F.col("form")))).first()
    assert tuple(r) == (size, 2 * n - 1, size)


def brute(steps, x):
    """Least units of every form, by breadth-first edits."""
    start = tuple(steps)
    best, todo = {start: 0}, [start]
    while todo:
        f = todo.pop(0)
        moves = [(f[:-1], 1)] if len(f) > 1 else []
        moves += [((*f[:i], (f[i][0], "*"), *f[i + 1 :]), 1) for i in range(len(f)) if f[i][1] != "*"]
        moves += [((*f[:i], ("//", f[i][1]), *f[i + 1 :]), x) for i in range(1, len(f)) if f[i][0] == "/"]
        for g, c in moves:
            if best.get(g, 99) > best[f] + c:
                best[g] = best[f] + c
                todo.append(g)
    return {"".join(a + t for a, t in f): u for f, u in best.items()}


@pytest.mark.parametrize("text", ["a/b/a", "a/*/b", "a//b/c"])
@pytest.mark.parametrize("x", [1, 2])
def test_lattice_equals_search(spark, text, x):
    q = M.queries(spark, [text])
    got = {r["f"]: r["units"] for r in R.lattice(q, x).select(P.text(F.col("form")).alias("f"), "units").collect()}
    assert got == brute(parse(text), x)


@pytest.mark.parametrize("x", [1, 2])
def test_expansion_edit_by_edit_equals_search(spark, x):
    q = M.queries(spark, ["a/b/*/c", "d//e"])
    got = {(r["query_id"], r["f"]): r["units"] for r in R.expanded(q, 3, x).select("query_id", P.text(F.col("form")).alias("f"), "units").collect()}
    assert got == {(i, f): u for i, t in enumerate(["a/b/*/c", "d//e"]) for f, u in brute(parse(t), x).items() if u <= 3}


def test_long_queries_are_expanded_by_units(spark):
    q = M.queries(spark, ["/".join("abcdefghijklmn")])
    with pytest.raises(Exception, match="expanded"):
        R.lattice(q).count()
    assert R.expanded(q, 1).count() == 1 + 1 + 14 + 13


def test_lookups_and_false_positives(spark):
    r = spark.range(1).select(S.lookups(4, 3, 4).alias("l"), *[S.fpr(*map(F.lit, map(float, v))).alias(f"p{i}") for i, v in enumerate([(100, 1024, 4), (49, 512, 4), (36, 256, 4)])]).first()
    assert r["l"] == 36
    assert [round(r[f"p{i}"], 6) for i in range(3)] == [0.010934, 0.010234, 0.034257]


def test_affinity_of_the_toy(spark):
    cfg = IndexConfig(levels=1, buckets=2, bits=4096, hashes=1)
    doc = S.build(counts(spark, {"a": 10, "b": 20, "c": 100, "d": 250}), cfg)
    clusters = S.build(counts(spark, {"a": 1, "b": 1, "c": 1, "d": 9, "e": 9}, "k"), cfg)
    assert S.affinity(doc, clusters).first()["sim"] == pytest.approx(15 * 2 / 5 + 175 * 2 / 5)


def test_pairwise_merge_and_its_order():
    merged = [v for _, _, v in S.pair_values([10.0, 20.0], [19.0, 100.0])]
    assert sorted(merged) == [19.5, 55.0]
    left = sorted(v for _, _, v in S.pair_values([19.5, 55.0], [30.0, 60.0]))
    right = sorted(v for _, _, v in S.pair_values([10.0, 20.0], sorted(v for _, _, v in S.pair_values([19.0, 100.0], [30.0, 60.0]))))
    assert left == [24.75, 57.5] and right == [22.25, 45.0]


def test_weighted_merge_does_not_depend_on_order_and_can_be_undone(spark):
    rows = counts(spark, owner="x").union(counts(spark, {"a": 7, "z": 9}, "y"))
    index = S.build(rows, CFG)
    f, v = S.merge_weighted(index, index.totals.select("owner", F.lit("m").alias("to")))
    only = lambda o: S.Index(index.kind, index.cfg, index.filters.where(F.col("owner") == o), index.vals.where(F.col("owner") == o), index.counts, index.totals.where(F.col("owner") == o))
    f2, v2 = S.subtract(f, v, only("y"))
    key = lambda df, cols: sorted(tuple(r) for r in df.select(*cols).collect())
    assert key(f2, ["level", "bucket", "bit", "cnt"]) == key(only("x").filters, ["level", "bucket", "bit", "cnt"])
    assert key(v2, ["level", "bucket", "val"]) == key(only("x").vals, ["level", "bucket", "val"])


def test_updates_replace_summaries_of_their_own_cluster(spark):
    rows = counts(spark, owner="x").union(counts(spark, {"a": 7, "z": 9}, "y")).union(counts(spark, {"a": 3}, "u"))
    after = counts(spark, owner="x").union(counts(spark, {"a": 5, "q": 2}, "y")).union(counts(spark, {"a": 3}, "u"))
    old, new = S.build(rows, CFG), S.build(after, CFG)
    to = spark.createDataFrame([("x", "m"), ("y", "m"), ("u", "n")], "owner string, to string")
    only = lambda i, o: S.Index(i.kind, i.cfg, i.filters.where(F.col("owner") == o), i.vals.where(F.col("owner") == o), i.counts, i.totals)
    got, want = S.replaced(*S.merge_weighted(old, to), only(old, "y"), only(new, "y"), to), S.merge_weighted(new, to)
    for a, b in zip(got, want, strict=True):
        assert sorted(tuple(r) for r in a.collect()) == sorted(tuple(r) for r in b.select(*a.columns).collect())


def test_update_experiment_maintains_summaries(spark, monkeypatch):
    from structrank.plans import workloads

    class Reached(Exception):
        pass

    def replaced(filters, vals, gone, came, owners):
        raise Reached

    monkeypatch.setattr(S, "replaced", replaced)
    with pytest.raises(Reached):
        workloads.w_updates(spark, "/root/testdata/sf0.001")


def lists(spark, named):
    return spark.createDataFrame([("q", o, i + 1, u) for o, us in named.items() for i, u in enumerate(us)], "query_id string, owner string, pos int, units int")


def left(df):
    out = {}
    for r in df.orderBy("owner", "pos").collect():
        out.setdefault(r["owner"], []).append(r["units"])
    return out


def test_elimination_of_the_example(spark):
    ls = lists(spark, {"A": [0, 0, 1, 1, 2], "B": [1, 1, 1, 3, 3], "C": [2, 2, 2, 3, 3]})
    rounds = T.eliminate(ls, 5, 4)
    assert [r["dropped"] for r in T.pruning(ls, rounds, 5, 3).orderBy("round").collect()] == [4, 2, 1, 0]
    assert left(rounds[-1]) == {"A": [0, 0, 1, 1], "B": [1, 1, 1], "C": [2]}
    assert [r["units"] for r in T.merge(rounds[-1], 5).orderBy("rank").collect()] == [0, 0, 1, 1, 1]


def test_elimination_never_loses_a_result(spark):
    rng = random.Random(1)
    rows, want = [], {}
    for q in range(200):
        k_all = []
        for o in range(rng.randint(1, 5)):
            us = sorted(rng.randint(0, 4) for _ in range(rng.randint(0, 6)))
            rows += [(f"q{q}", f"o{o}", i + 1, u) for i, u in enumerate(us)]
            k_all += us
        want[f"q{q}"] = sorted(k_all)[:6]
    ls = spark.createDataFrame(rows, "query_id string, owner string, pos int, units int")
    for r in T.eliminate(ls, 6, 4):
        got = {}
        for x in T.merge(r, 6).orderBy("query_id", "rank").collect():
            got.setdefault(x["query_id"], []).append(x["units"])
        assert got == {q: u for q, u in want.items() if u}


def test_no_document_is_lost_by_an_edit(spark):
    paths = ["a/b/c", "a/x", "b/c", "a/b"]
    dp = spark.createDataFrame([(f"d{i}", "t", p, 1) for i, p in enumerate(paths)] + [("d9", "t", "a", 1)], "doc_key string, category string, path string, freq long")
    full = dp.union(spark.createDataFrame([(f"d{i}", "t", "/".join(p.split("/")[:k]), 1) for i, p in enumerate(paths) for k in range(1, p.count("/") + 1)], dp.schema))
    q = M.queries(spark, ["a/b/c"])
    forms = R.lattice(q).select(P.text(F.col("form")).alias("name"), F.col("form").alias("steps"), "j", "w", "d")
    hit = {}
    for r in full.join(M.matching_paths(full, forms.withColumn("query_id", F.lit(0))), "path").select("name", "doc_key").distinct().collect():
        hit.setdefault(r["name"], set()).add(r["doc_key"])
    rows = {(r["j"], r["w"], r["d"]): r["name"] for r in forms.collect()}
    for (j, w, d), name in rows.items():
        for j2, w2, d2, _ in R._edits(j, w, d, 1):
            assert hit.get(name, set()) <= hit.get(rows[j2, w2, d2], set())


def test_searches_stop_and_walks_start_apart(spark):
    index = S.build(counts(spark), CFG)
    q = M.queries(spark, ["a/x/d"])
    est = R.estimated(q, R.lattice(q), index)
    g = R.greedy(est, RelaxConfig(k=10)).orderBy("step").collect()
    assert g[-1]["have"] >= 10 and g[1]["units"] == 1
    w = R.walks(est, RelaxConfig(k=1000, walks=2)).collect()
    assert {r["walk"] for r in w} >= {0, 1} and max(r["have"] for r in w) >= 175
    assert R._form_distance((2, 0, 0), (2, 1, 0)) == 0.5


def test_progressive_ends_at_the_full_answer(spark):
    ls = lists(spark, {"A": [2, 2], "B": [0, 1], "C": [1, 3]})
    p = T.progressive(ls, T.order_by_distance(ls), 2, 3)
    assert [(r["visited"], r["units"]) for r in p.orderBy("visited", "pos").collect()] == [(1, 0), (1, 1), (2, 0), (2, 1), (3, 0), (3, 1)]
    r = T.recall(p, T.merge(ls, 2), ("query_id", "visited")).collect()
    assert all(x["recall"] == 1.0 for x in r) and len(r) == 3


def test_bits_are_refused_unless_a_power_of_two():
    with pytest.raises(ValueError):
        IndexConfig(bits=1000)
    assert list(itertools.islice((c for c in S.KINDS), 4))


def test_documents_of_label_paths_against_a_plain_count(spark):
    rows = [("a", "c", "r/x/y", 2), ("a", "c", "r/x", 1), ("a", "c", "q/x", 1), ("b", "c", "r/x", 1), ("b", "c", "r/x/y", 2), ("b", "c", "q/x", 1), ("d", "c", "r/x", 5), ("e", "k", "r/x", 1)]
    want: dict[tuple[str, str], tuple[int, set[str]]] = {}
    for doc, owner, path, freq in rows:
        labels = path.split("/")
        for i in range(max(0, len(labels) - 3), len(labels)):
            n, docs = want.get((owner, "/".join(labels[i:])), (0, set()))
            want[owner, "/".join(labels[i:])] = (n + freq, docs | {doc})
    df = spark.createDataFrame(rows, "doc_key string, category string, path string, freq long")
    got = {(r["owner"], r["path"]): (r["level"], r["freq"], r["docs"]) for r in S.path_documents(df, F.col("category"), 3).collect()}
    assert got == {k: (k[1].count("/"), n, len(docs)) for k, (n, docs) in want.items()}
    assert S.path_documents(df.limit(0), F.col("category"), 3).count() == 0


def test_few_and_many_forms_match_alike(spark, monkeypatch):
    rows = [("a", "c", "r/x/y", 2), ("a", "c", "q/x", 1), ("b", "c", "r/x", 1), ("b", "c", "r/z/x/y", 3)]
    df = spark.createDataFrame(rows, "doc_key string, category string, path string, freq long")
    q = M.queries(spark, ["//x", "//r//y", "//*/x", "//nothing"])
    few = sorted(tuple(r) for r in M.evaluate(df, q).select("query_id", "doc_key", "category", "fragments").collect())
    monkeypatch.setattr(M, "FEW_FORMS", 1)
    assert few == sorted(tuple(r) for r in M.evaluate(df, q).select("query_id", "doc_key", "category", "fragments").collect())
    assert few == [(0, "a", "c", 1), (0, "b", "c", 1), (1, "a", "c", 2), (1, "b", "c", 3), (2, "a", "c", 1), (2, "b", "c", 1)]
    assert M.evaluate(df, q.limit(0)).count() == 0
