import pytest
from pyspark.sql import functions as F

from structrank.functions import grammar as G
from structrank.functions import paths as P
from structrank.operators import match as M
from structrank.sources import trees
from structrank.sources.web_pages import root_paths


def one(spark, c):
    return spark.range(1).select(c.alias("x")).first()["x"]


def arr(*tags):
    return F.array(*map(F.lit, tags))


def test_hash_is_that_of_any_engine(spark):
    assert one(spark, P._hex(F.lit("/a/b"), 1)) == 2934119793


def test_distance_of_the_worked_example(spark):
    for a, b in ((("a", "*", "b"), ("a", "c", "b")), (("a", "c", "b"), ("a", "*", "b"))):
        assert one(spark, P.path_distance(arr(*a), arr(*b))) == pytest.approx(1 / 3)
    assert one(spark, P.path_distance(arr("a", "b"), arr("a", "x", "b"), F.array(F.lit(1)))) == pytest.approx(1 / 3)
    assert one(spark, P.path_distance(arr("a", "b"), arr("a", "x", "b"))) == pytest.approx(2 / 3)


def test_parse_and_twig():
    assert G.parse("a/b//*") == [("//", "a"), ("/", "b"), ("//", "*")]
    assert G.split_twig("//a[b//c][d]/e") == ["//a/b//c", "//a/d", "//a/e"]
    for bad in ("//a[1]", "", "//", "//a**"):
        with pytest.raises(ValueError):
            G.parse(bad)


def test_html_stack_native_and_python(spark):
    pages = [
        "<html><body><p>a<p>b</p></body></html>", "<div><br><img src=x><span></i></span></div>", "", None, "<script>var t='</p>'</script><b><b></b>", "<A><B></A><C>",
    ]
    df = spark.createDataFrame([(i, p) for i, p in enumerate(pages)], "i int, html string").select("i", trees.html_paths(F.col("html")).alias("p"))
    got = {r["i"]: r["p"] for r in df.collect()}
    assert got == {i: list(root_paths(p)) for i, p in enumerate(pages)}
    assert got[5] == ["a", "a/b", "c"]


def test_patterns_agree_with_xpath(spark):
    paths = ["a", "a/b", "a/b/c", "a/x/c", "a/b/b/c"]
    dp = spark.createDataFrame([("d", "t", p, 1) for p in paths], "doc_key string, category string, path string, freq long")
    want = {"//a/b": {"a/b"}, "//a//c": {"a/b/c", "a/x/c", "a/b/b/c"}, "//a/*/c": {"a/b/c", "a/x/c"}, "//b//b": {"a/b/b"} & set(paths), "//b/c": {"a/b/c", "a/b/b/c"}}
    for text, hit in want.items():
        q = M.queries(spark, [text])
        assert {r["path"] for r in M.matching_paths(dp, q).collect()} == hit, text
    xml = "<a><b><c/></b><x><c/></x></a>"
    tree = ["a", "a/b", "a/b/c", "a/x", "a/x/c"]
    dp = spark.createDataFrame([("d", "t", p, 1) for p in tree], "doc_key string, category string, path string, freq long")
    for text in ("//a//c", "//a/*/c", "//b/c", "//x//*"):
        n = sum(1 for _ in M.matching_paths(dp, M.queries(spark, [text])).collect())
        assert spark.range(1).select(F.xpath_int(F.lit(xml), F.lit(f"count({text})")).alias("n")).first()["n"] == n, text
