"""Duplicates, packing, languages, tokens, media and language models against brute force."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from structrank.llm import bloom_lm, common, components, langid, packing, substrings, transport, trie_join, word_pieces

UP = str.maketrans({chr(i): chr(i + 32) for i in range(65, 91)})


def words(t):
    return [w for w in re.split(r"[\x20\x09-\x0D]+", (t or "").translate(UP)) if w]


def test_word_hashes_do_not_depend_on_blocks(monkeypatch):
    rng = random.Random(0)
    rows = ["".join(rng.choice("ab \n\tÉxyz") for _ in range(rng.randint(0, 80))) for _ in range(60)] + ["", "x" * 500, " " * 50]
    data = np.frombuffer("".join(rows).encode(), np.uint8)
    off = np.cumsum([0, *[len(r.encode()) for r in rows]])
    whole = common.word_hashes(data, off)
    monkeypatch.setattr(common, "BLOCK", 16)
    small = common.word_hashes(data, off)
    assert (whole[0] == small[0]).all() and (whole[1] == small[1]).all()
    for i, r in enumerate(rows):
        h = whole[0][whole[1][i] : whole[1][i + 1]]
        assert [int(x) for x in h] == [common.hash_one(w.encode()) for w in words(r)]


def test_components(spark):
    rng = random.Random(5)
    edges = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(25)] + [(200, 200 + i) for i in range(1, 30)]
    top = {x: x for e in edges for x in e}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        top[max(a, b)] = min(a, b)
    want = {x: find(x) for e in edges for x in e if e[0] != e[1]}
    got = {r["node"]: r["component"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == want


def near_rows():
    rng = random.Random(9)
    vocabulary = [f"w{i}" for i in range(400)]
    rows, n = [(0, None), (1, ""), (2, " \n"), (3, "only three words"), (4, "Only THREE words"), (4, "Only THREE words")], 10
    for _ in range(12):
        text = [rng.choice(vocabulary) for _ in range(rng.randint(5, 120))]
        for _ in range(rng.randint(1, 14)):
            t = list(text)
            for _ in range(rng.randint(0, 6)):
                t[rng.randrange(len(t))] = rng.choice(vocabulary)
            rows.append((n, " ".join(t)))
            n += 1
    hot = [rng.choice(vocabulary) for _ in range(100)]  # a large group, much of it not similar to its centre
    for _ in range(150):
        t = list(hot)
        for _ in range(rng.randint(0, 9)):
            t[rng.randrange(len(t))] = f"u{rng.randint(0, 10**6)}"
        rows.append((n, " ".join(t)))
        n += 1
    return rows


@pytest.mark.parametrize(("k", "percent", "crowded"), [(4, 85, 200), (5, 80, 200), (4, 85, 2)])
def test_near_duplicates_against_all_pairs(docs, k, percent, crowded, monkeypatch):
    monkeypatch.setattr(trie_join, "CROWDED", crowded)
    monkeypatch.setattr(trie_join, "STAR", 40)
    monkeypatch.setattr(trie_join, "CHUNK", 8)
    rows = near_rows()
    sets = {}
    for i, t in rows:
        w = words(t)
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    top = {i: i for i in sets}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    ids = sorted(sets)
    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                top[max(a, b)] = min(a, b)
    want = {(i, len(s), find(i)) for i, s in sets.items()}
    got = [(r["doc_id"], r["n_shingles"], r["component_id"]) for r in trie_join.report(docs(rows), k, percent).collect()]
    assert set(got) == want and len(got) == len(rows)
    kept = trie_join.one_of_each(docs(rows + [(None, "no id")], extra=True), k, percent)
    ids = [r["doc_id"] for r in kept.collect()]
    assert sorted(x for x in ids if x is not None) == sorted({c for _, n, c in want if n} | {i for i, n, _ in want if not n}) and ids.count(None) == 1


def test_crowded_groups_are_joined_in_tries(docs, monkeypatch):
    """Many texts that share rare shingles without being alike, and pairs among them that are."""
    monkeypatch.setattr(trie_join, "CROWDED", 5)
    monkeypatch.setattr(trie_join, "CHUNK", 8)
    rng = random.Random(12)
    common_ = " ".join(f"c{i}" for i in range(12))
    rows = []
    for i in range(60):
        own = [f"x{rng.randint(0, 10**6)}" for _ in range(25)]
        rows.append((2 * i, f"{common_} {' '.join(own)}"))
        if i % 3 == 0:
            rows.append((2 * i + 1, f"{common_} {' '.join(own)} tail"))
    got = {r["doc_id"]: r["component_id"] for r in trie_join.report(docs(rows)).collect()}
    assert got == {i: i - i % 2 for i, _ in rows}


def test_near_duplicates_edges(docs):
    assert trie_join.report(docs([])).collect() == [] and trie_join.one_of_each(docs([])).collect() == []
    long = " ".join(f"w{i}" for i in range(60_000))
    rows = [(3, long), (1, long + " end"), (7, "one two three four five six"), (7, "seven eight nine ten eleven twelve"), (8, "one two three four five six"), (9, None), (9, ""), (9, None), (None, long)]
    got = {(r["doc_id"], r["n_shingles"], r["component_id"]) for r in trie_join.report(docs(rows, extra=True)).collect()}
    assert {(3, 59_997, 1), (1, 59_998, 1), (None, 59_997, 1), (8, 3, 7), (9, 0, 9)} <= got
    kept = [(r["doc_id"], r["text"]) for r in trie_join.one_of_each(docs(rows, extra=True)).collect()]
    # an id of two texts keeps one with shingles; its empty rows are told apart by text
    assert sorted(i for i, _ in kept if i is not None) == [1, 7, 9, 9] and (None, long) in kept
    rows = [(2, "a b c d e f"), (5, "a b c d e f"), (5, "p q r s t u")]
    assert sorted((r["doc_id"], r["text"]) for r in trie_join.one_of_each(docs(rows)).collect()) == [(2, "a b c d e f"), (5, "p q r s t u")]


def test_prefix_tree_finds_what_scanning_finds():
    rng = np.random.default_rng(2)
    sets = [np.unique(rng.integers(0, 60, rng.integers(1, 40)).astype(np.uint64)) for _ in range(150)]
    tree = trie_join.PrefixTree()
    for i, s in enumerate(sets):
        tree.add(i, s)
    for x in sets[:40]:
        want = {i for i, s in enumerate(sets) if (o := len(np.intersect1d(x, s))) and 100 * o >= 60 * (len(x) + len(s) - o)}
        assert {i for i, _, _ in tree.similar(x, 60)} == want


def plain_removal(texts, n=400):
    seen = Counter(t[p : p + n] for t in texts for p in range(len(t) - n + 1))
    out = []
    for t in texts:
        hit = np.zeros(len(t) + 1, int)
        for p in range(len(t) - n + 1):
            if seen[t[p : p + n]] > 1:
                hit[p] += 1
                hit[p + n] -= 1
        c = np.cumsum(hit)[: len(t)] > 0
        kept = bytes(b for b, x in zip(t, c, strict=True) if not x)
        out.append((len(t), int(c.sum()), int((np.diff(np.concatenate([[0], c.astype(int)])) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("crowd", [100_000, 3])
def test_repeated_substrings_against_a_dictionary(docs, monkeypatch, crowd):
    monkeypatch.setattr(substrings, "CROWD", crowd)
    monkeypatch.setattr(substrings, "FEW", 4)
    rng = random.Random(4)
    prose = lambda n: "".join(rng.choice("abcdefgh é\n") for _ in range(n))
    shared, longer = prose(430), prose(1500)
    exact = "".join(rng.choice("abcdefgh ") for _ in range(400))
    texts = [None, "", "short", prose(399), longer, longer[200:1300] + prose(100), "x" * 900, "x" * 399, exact + prose(60), prose(70) + exact, exact[:399] + "!" + exact[1:], prose(3000), longer, longer]
    texts += [prose(rng.randint(0, 300)) + shared + prose(rng.randint(0, 300)) for _ in range(40)]
    double = prose(500)
    texts.append(double + prose(50) + double)
    rows = list(enumerate(texts))
    got = {r["doc_id"]: tuple(r)[1:] for r in substrings.report(docs(rows, extra=True)).collect()}
    want = plain_removal([(t or "").encode() for t in texts])
    assert [got[i] for i, _ in rows] == want and sum(w[1] for w in want) > 10_000


def test_repeated_substrings_over_many_partitions_and_hot_contexts(spark, docs, monkeypatch):
    """Copies in their hundreds, passages in many contexts and a line repeated within texts, over 32 partitions, with salted keys."""
    monkeypatch.setattr(substrings, "HOT", 20)
    monkeypatch.setattr(substrings, "BUCKET", 50)
    rng = random.Random(9)
    prose = lambda n: " ".join("".join(rng.choice("abcdefghijkl") for _ in range(rng.randint(2, 9))) for _ in range(n))
    copy, passage, line = prose(150), prose(75), "the same line again and again\n"
    texts = [copy] * 150 + [prose(rng.randint(0, 60)) + passage + prose(rng.randint(0, 60)) for _ in range(150)] + [prose(20) + line * rng.randint(1, 60) for _ in range(40)] + [prose(90) for _ in range(150)]
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    got = {r["doc_id"]: tuple(r)[1:] for r in substrings.report(docs(rows).repartition(32)).collect()}
    assert [got[i] for i, _ in rows] == plain_removal([t.encode() for t in texts])


def test_repeated_substrings_of_an_empty_table(docs):
    assert substrings.report(docs([])).collect() == []


def test_multikey_sort_sorts():
    rng = np.random.default_rng(0)
    rows = rng.integers(0, 2, (500, 21)).astype(np.uint8)
    order = substrings.multikey_sort(rows)
    assert [bytes(rows[i]) for i in order] == sorted(bytes(r) for r in rows)


def test_longest_match_against_greedy(docs):
    rng = random.Random(1)
    begins = {b"a", b"ab", b"abc", b"b", b"ca"}
    goes = {b"a", b"b", b"bc", b"bcab", b"cab"}
    auto = word_pieces.build(begins, goes, b"")

    def greedy(w):
        at, n, vocabulary = 0, 0, begins
        while at < len(w):
            k = next((k for k in range(len(w) - at, 0, -1) if w[at : at + k] in vocabulary), 0)
            if not k:
                return -1
            at, n, vocabulary = at + k, n + 1, goes
        return n

    for _ in range(3000):
        w = bytes(rng.choice(b"abcd") for _ in range(rng.randint(0, 12)))
        assert auto.count(w) == greedy(w), w
    begins, goes = word_pieces.load_vocabulary()
    big = word_pieces.build(begins, goes)
    for w in ("hello", "Übergrößenträger", "x" * 50, "日本語"):
        raw, at, n, vocabulary = b" " + w.encode(), 0, 0, begins
        while at < len(raw):
            k = next(k for k in range(len(raw) - at, 0, -1) if raw[at : at + k] in vocabulary)
            at, n, vocabulary = at + k, n + 1, goes
        assert big.count(w.encode()) == n
    rows = [(1, None), (2, ""), (3, "hello hello world"), (3, "hello hello world")]
    got = [tuple(r) for r in word_pieces.count_tokens(docs(rows, extra=True)).orderBy("doc_id").collect()]
    assert got[:2] == [(1, 0, 0, 0), (2, 0, 0, 0)] and got[2] == got[3] == (3, 3, 3, 0)
    assert word_pieces.count_tokens(docs([])).count() == 0


def plain_best_fit(lengths, sizes, opens):
    bins = []
    for n in sorted(lengths, reverse=True):
        fit = [b for b in bins if b[1] >= n]
        if fit:
            b = min(fit, key=lambda b: b[1])
            b[1] -= n
        else:
            bins.append([opens[n], opens[n] - n])
    return sorted((s - free) for s, free in bins)


def test_plan_equals_best_fit_decreasing():
    rng = random.Random(2)
    sizes = [16, 32, 64]
    for _ in range(30):
        lengths = [rng.randint(1, 64) for _ in range(rng.randint(0, 200))]
        hist = sorted(Counter(lengths).items(), reverse=True)
        opens = {n: min(s for s in sizes if s >= n) for n in set(lengths)}
        _, bins = packing._pack(hist, opens)
        assert sorted(u for _, m, u in bins for _ in range(m)) == plain_best_fit(lengths, sizes, opens)
    with pytest.raises(ValueError):
        packing.plan({65: 1}, (16, 64))


def test_packing_holds_every_token_once(docs, monkeypatch):
    monkeypatch.setattr(packing, "SHARD", 7)
    rng = random.Random(6)
    rows = [(1, None), (2, ""), (None, "a b"), (3, "w " * 500), (3, "w " * 500)] + [(10 + i, "w " * rng.randint(0, 90)) for i in range(80)]
    out = packing.pack(docs(rows, extra=True), (16, 32, 64)).collect()
    assert sum(r["n_tokens"] for r in out) == sum(len(words(t)) + 1 for _, t in rows)
    by = {}
    for r in out:
        by.setdefault(r["bin_id"], []).append(r)
    for rs in by.values():
        rs.sort(key=lambda r: r["bin_at"])
        at = 0
        for r in rs:
            assert r["bin_at"] == at
            at += r["n_tokens"]
        assert at == rs[0]["bin_used"] <= rs[0]["bin_capacity"] and not any(at <= s < rs[0]["bin_capacity"] for s in (16, 32, 64))
    assert packing.pack(docs([])).count() == 0


def test_languages_are_told_apart(spark, docs):
    rng = random.Random(8)
    parts = {"aa": "ba na ta lo mi".split(), "bb": "kru stz vch gro pfe".split(), "cc": "ééa ño çai ûre ôme".split()}
    rows = []
    for i in range(240):
        lang = list(parts)[i % 3]
        rows.append((i, " ".join("".join(rng.choice(parts[lang]) for _ in range(3)) for _ in range(30)), lang if i % 10 else None, "s", 0))
    rows += [(900, None, "aa", "s", 0), (901, "12 34 !", "aa", "s", 0), (902, "", None, "s", 0), (None, rows[0][1], None, "s", 0)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    model = langid.fit(d)
    got = {r["doc_id"]: r for r in langid.predict(d, model).collect()}
    assert all(got[r[0]]["lang_pred"] == ("aa", "bb", "cc")[r[0] % 3] for r in rows[:240])
    assert all(got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i in range(240))
    assert [(got[i]["lang_pred"], got[i]["score"]) for i in (900, 901, 902)] == [("und", 0.0)] * 3 and got[None]["lang_pred"] == "aa"
    assert {r["doc_id"] for r in langid.keep(d, model).collect()} == set(range(240)) | {None}
    none = langid.fit(docs([]))
    assert langid.predict(docs([(1, "abc")]), none).first()["lang_pred"] == "und"


def test_language_scores_equal_a_plain_naive_bayes(spark):
    rng = random.Random(14)
    letters = {"aa": "abcdeé", "bb": "cdefgß", "cc": "abxyzñ"}
    rows = [(i, " ".join("".join(rng.choice(letters[x]) for _ in range(rng.randint(1, 7))) for _ in range(rng.randint(1, 40))) + rng.choice([" 12!", "", " Ab"]), x, "s", 0) for i in range(90) for x in [list(letters)[i % 3]]]
    rows += [(90, rows[0][1], "aa", "s", 0), (91, None, "aa", "s", 0), (92, "7 7", "bb", "s", 0), (93, "ab", None, "s", 0)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    bits, alpha, evidence = 9, 0.1, 200
    model = langid.fit(d, bits=bits)

    def grams(text):
        flat = "".join(c if c.isalpha() else " " for c in (text or "").lower())
        if not flat.strip():
            return []
        cps = [32, *map(ord, flat), 32]
        return [(o, int(langid._buckets(np.array(cps[i : i + o] + [0] * 3, np.uint32), o, bits)[0])) for o in langid.ORDERS for i in range(len(cps) - o + 1)]

    train = [r for r in rows if zlib.crc32(str(r[0]).encode()) % 4 != 2 and r[1] is not None and r[2]]
    seen = {x: Counter(g for r in train if r[2] == x for g in grams(r[1])) for x in letters}
    size = {(x, o): sum(n for (k, _), n in seen[x].items() if k == o) + alpha * 2**bits for x in letters for o in langid.ORDERS}
    for r in langid.predict(d, model).collect():
        g = grams(dict((a, b) for a, b, *_ in rows)[r["doc_id"]])
        if not g:
            assert (r["lang_pred"], r["score"]) == ("und", 0.0)
            continue
        logs = {x: sum(math.log((seen[x][k] + alpha) / size[x, k[0]]) for k in g) for x in letters}
        prior = {x: math.log(sum(t[2] == x for t in train) / len(train)) for x in letters}
        z = {x: prior[x] + logs[x] * min(1.0, evidence / len(g)) for x in letters}
        e = {x: math.exp(v - max(z.values())) for x, v in z.items()}
        best = max(letters, key=lambda x: logs[x] + prior[x])
        assert r["lang_pred"] == best and r["score"] == pytest.approx(e[best] / sum(e.values()), rel=1e-3)


def test_language_keep_edges(docs):
    rows = [(1, "ab ab ab " * 20), (1, "ab ab ab " * 20), (None, "ab ab ab " * 20), (2, None), (3, ""), (4, "ab " * 200_000)]
    d = docs(rows, extra=True).selectExpr("*", "'y' as `__kept`")
    kept = langid.keep(d, langid.fit(d))
    assert kept.columns == d.columns and sorted(str(r["doc_id"]) for r in kept.collect()) == ["1", "1", "4", "None"]
    assert langid.keep(docs(rows), langid.fit(docs([]))).count() == 0


def test_segments_hold_every_n_gram(monkeypatch):
    text = "".join(random.Random(1).choice("ab cdé") for _ in range(999))
    model = langid.Model(["x", "y"], np.random.default_rng(0).normal(size=(3 << 8, 2)).astype(np.float32), np.zeros(2), 8, 10**9, np.zeros(2))
    whole = model.predict([text, "ab"])
    for n in (5, 64, 1001):
        monkeypatch.setattr(langid, "SEGMENT", n)
        assert model.predict([text, "ab"])[1] == pytest.approx(whole[1])


def test_transport_round_trip(docs):
    rng = random.Random(3)
    for n in (64, 128, 4096, 4160, 8192, 100_032):
        raw = rng.randbytes(n)
        s = transport.read(transport.write(raw))
        assert s.data[transport.DATA_PID] == raw and not (s.cc_errors or s.crc_errors or s.bad_packets) and s.programs == {1: transport.PMT_PID}
        assert [u[0] for u in s.units[transport.DATA_PID]] == [i * 3600 for i in range(-(-n // 4096))]
    rows = [(1, None), (2, ""), (3, "é" * 100), (3, "é" * 100), (4, "x" * 64)]
    for r in transport.report(docs(rows, extra=True)).collect():
        text = (dict(rows)[r["doc_id"]] or "").encode()
        p = transport.padded(text)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(text), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
    assert transport.crc32_mpeg(b"123456789") == 0x0376E6E7
    assert transport.report(docs([])).collect() == []
    got = transport.report(docs([(None, "é" * 2_000_000)])).collect()
    assert [(r["doc_id"], r["n_bytes"], r["payload_bytes"]) for r in got] == [(None, 4_000_000, 4_000_000)]


def test_damaged_streams_are_counted():
    raw = transport.write(bytes(range(256)) * 64)
    lost = raw[: 188 * 4] + raw[188 * 5 :]
    assert transport.read(lost).cc_errors == 1
    assert transport.read(raw + raw[-100:]).bad_packets == 1
    again = raw[: 188 * 5] + raw[188 * 4 : 188 * 5] + raw[188 * 5 :]
    assert transport.read(again).data == transport.read(raw).data and transport.read(again).cc_errors == 0
    broken = bytearray(raw)
    broken[12] ^= 1
    assert transport.read(bytes(broken)).crc_errors == 1


def test_language_model_base_and_filter(docs):
    rng = random.Random(7)
    vocabulary = [f"v{i}" for i in range(60)]
    rows = [(1, None), (2, ""), (3, "A a A"), (3, "A a A"), (None, "v1 v2")] + [(10 + i, " ".join(rng.choices(vocabulary, [1 / (k + 1) for k in range(60)], k=rng.randint(0, 80)))) for i in range(150)]
    rows.append((500, "unseen " * 3 + "other"))
    train = [t for i, t in rows if i is None or zlib.crc32(str(i).encode()) % 5 != 1]
    c = Counter(w for t in train for w in [*words(t), "\0end"])
    n, v = sum(c.values()), len(c)
    got = bloom_lm.score(docs(rows, extra=True)).collect()
    assert len(got) == len(rows)
    texts = dict(rows)
    for r in got:
        w = [*words(texts[r["doc_id"]]), "\0end"]
        want = sum(math.log10((c[x] + 0.5) / (n + 0.5 * (v + 1))) for x in w)
        assert r["base_score"] == pytest.approx(want, rel=1e-9) and (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(w), sum(c[x] > 0 for x in w), n)
        assert r["score"] < 0
    assert bloom_lm.score(docs([])).count() == 0


def test_language_model_score_against_exact_counts(docs):
    """The model's score is the interpolated pair and word probability of exact counts at their levels, but for false hits."""
    rng = random.Random(17)
    rows = [(i, " ".join(f"w{int(rng.paretovariate(0.9)) % 700}" for _ in range(rng.randint(0, 70)))) for i in range(400)] + [(900, "w1 " * 30_000)]
    train = [[*words(t), "\0end"] for i, t in rows if zlib.crc32(str(i).encode()) % 5 != 1]
    one = Counter(w for t in train for w in t)
    two = Counter(x for t in train for x in zip(["\0start", *t[:-1]], t, strict=True))
    n, v = sum(one.values()), len(one)
    at = lambda c: float(bloom_lm._MID[bloom_lm.level_of(np.array([c]))[0]]) if c else 0.0
    off = []
    for r in bloom_lm.score(docs(rows)).collect():
        t, want, before = [*words(dict(rows)[r["doc_id"]]), "\0end"], 0.0, "\0start"
        for w in t:
            c1, c0 = at(one[w]), at(one["\0end"] if before == "\0start" else one[before])
            word = (c1 + 0.5) / (n + 0.5 * (v + 1))
            p = bloom_lm.WEIGHT * min(1.0, min(at(two[before, w]), c1) / max(c0, 1)) + (1 - bloom_lm.WEIGHT) * word if c0 else word
            want, before = want + math.log10(p), w
        off.append(abs(r["score"] - want) / len(t))
    assert np.mean(off) < 0.05 and np.median(off) < 0.02 and len(off) == len(rows)


def test_language_keep_drops_gibberish_and_foreign_scripts(spark):
    rows = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model, rng = langid.fit(rows), random.Random(1)
    odd = ["".join(rng.choice("bcdfghjklmnpqrstvwxzaeiou     ") for _ in range(300)), "xqzj wvkp " * 30, "съешь же ещё этих мягких французских булок " * 4, "色は匂へど散りぬるを我が世誰ぞ常ならむ" * 8]
    assert langid.keep(spark.createDataFrame([(t,) for t in odd], "text string"), model).count() == 0
    clean = rows.where(langid.is_held_out(rows.doc_id) & rows.text.rlike("[A-Za-z]"))
    assert clean.count() > 0 and langid.keep(clean, model).count() == clean.count()


def test_filter_levels_have_no_false_negatives():
    h = common.mix(np.arange(5000, dtype=np.uint64))
    counts = np.random.default_rng(1).integers(1, 500, 5000)
    levels = bloom_lm.level_of(counts)
    bits = int(levels.sum()) * bloom_lm.BITS // 64 * 64 + 64
    f = bloom_lm.Filter(1, np.array([0, 0]), np.array([bits, bits]), bloom_lm.segment(h, levels, bits))
    got = f.level(h)
    assert (got >= levels).all() and (got == levels).mean() > 0.9
    absent = f.level(common.mix(np.arange(10_000, 20_000, dtype=np.uint64)))
    assert (absent > 0).mean() < 0.06


def test_filter_beyond_what_is_broadcast_keeps_the_scores(docs, monkeypatch):
    rng = random.Random(21)
    rows = [(i, " ".join(f"w{int(rng.paretovariate(0.7)) % 900}" for _ in range(rng.randint(0, 60)))) for i in range(300)] + [(300, None), (301, ""), (7, "w1 w2"), (7, "w1 w2")]
    monkeypatch.setattr(bloom_lm, "ROWS", 40)
    monkeypatch.setattr(bloom_lm, "SHARD_BYTES", 1000)
    near = sorted(tuple(r) for r in bloom_lm.score(docs(rows)).collect())
    monkeypatch.setattr(bloom_lm, "MOST_BITS", 1 << 10)
    far = sorted(tuple(r) for r in bloom_lm.score(docs(rows)).collect())
    assert len(near) == len(rows) and near == far


def test_full_filter_has_a_count():
    f = bloom_lm.Filter(1, np.array([0, 0]), np.array([64, 64]), np.full(8, 255, np.uint8))
    assert f.count(common.mix(np.arange(10, dtype=np.uint64))).max() == bloom_lm._MID[-1]


def test_contexts_without_room_on_either_side():
    rng = np.random.default_rng(3)
    m, width = substrings.FEW + 10, substrings.WINDOW - 1
    left, right = np.zeros((m, width), np.uint8), np.zeros((m, substrings.LONG), np.uint8)
    n_left, n_right = np.zeros(m, np.int64), np.full(m, 100)
    n_left[0], n_right[1] = 320, 400
    right[:, :100] = rng.integers(1, 200, 100)
    right[1, 100:] = 7
    lo, hi = substrings.reach(left, right, n_left, n_right)
    assert (lo > hi).all()
