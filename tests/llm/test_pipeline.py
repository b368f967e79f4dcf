"""The pipeline over small tables: every stage's decisions take effect, clean documents stay."""

import corpus_pipeline as C


def test_stages(spark, tmp_path):
    import random

    rng = random.Random(1)
    word = lambda: "".join(rng.choice(["ba", "na", "ti", "lo", "re", "su"]) for _ in range(rng.randint(2, 4)))
    prose = lambda n: " ".join(word() for _ in range(n))
    texts = {i: prose(60) for i in range(40)}
    texts[40] = texts[3]
    texts[41] = texts[4] + " " + word()
    bench = prose(14)
    texts[42] = prose(20) + " " + bench + " " + prose(20)
    texts[43] = prose(30) + ' token = "0123456789abcdef0123456789abcdef" ' + prose(30)
    texts[44] = "1234 5678 !!"
    texts[45] = None
    rows = [(i, t, "en", "s", len(t or "")) for i, t in texts.items()]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, bench)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    kept = {}
    for name, stage in C.STAGES[:-1]:
        stage(spark, docs, str(tmp_path)).write.parquet(f"{tmp_path}/out/{name}")
        docs = spark.read.parquet(f"{tmp_path}/out/{name}")
        kept[name] = {r["doc_id"]: r["text"] for r in docs.collect()}
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert set(kept["language"]) == set(range(44))
    assert set(kept["near_duplicates"]) == set(range(40)) | {42, 43}
    assert set(kept["benchmark_leaks"]) == set(range(40)) | {43}
    assert "0123456789abcdef" not in kept["secrets"][43] and kept["secrets"][7] == texts[7]
    out = C.run(spark, str(tmp_path)).collect()
    assert {r["doc_id"] for r in out} == set(range(40)) | {43}
    assert sum(r["n_tokens"] for r in out) == sum(len(t.split()) + 1 for t in kept["secrets"].values())


def test_edges(spark, tmp_path):
    """Null ids, repeated rows, extra columns with the stages' own names, very long texts; then an empty table."""
    kind = "doc_id long, text string, lang string, source string, n_chars long, k1 string, `__spans` string, t string"
    text = "the quick brown fox jumps over the lazy dog and runs away from all of them today"
    long = " ".join(f"{a}{b}" for a in "abcdefghijklmnopqrstuvwxyz" for b in ["an", "en", "in", "on", "un"] * 40)
    rows = [(1, text, "en", "s", 1, "a", "b", "c"), (1, text, "en", "s", 1, "a", "b", "c"), (None, "another sentence that stands alone among all of these here", "en", "s", 1, "a", "b", "c"), (3, long, "en", "s", 1, "a", "b", "c"), (4, None, None, None, None, None, None, None), (5, "", "en", "s", 0, "a", "b", "c")]
    for name, own in (("some", rows), ("none", [])):
        spark.createDataFrame(own, kind).write.parquet(f"{tmp_path}/{name}/documents.parquet")
        spark.createDataFrame([], "item_id long, text string").write.parquet(f"{tmp_path}/{name}/benchmark.parquet")
    docs = spark.read.parquet(f"{tmp_path}/some/documents.parquet")
    for name, stage in C.STAGES[:-1]:
        stage(spark, docs, f"{tmp_path}/some").write.parquet(f"{tmp_path}/out/{name}")
        docs = spark.read.parquet(f"{tmp_path}/out/{name}")
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars", "k1", "__spans", "t"]
    out = C.run(spark, f"{tmp_path}/some").collect()
    assert {r["doc_id"] for r in out} == {1, None, 3} and sum(r["doc_id"] == 1 for r in out) == 1
    assert C.run(spark, f"{tmp_path}/none").collect() == []
