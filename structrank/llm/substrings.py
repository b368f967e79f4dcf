"""Exact removal of long repeated substrings by a sparse suffix array over all rows.

Every ``LONG`` bytes hold a content-defined anchor (the least hash of ``GRAM`` bytes among all that fit in them), and equal
strings hold it at the same place. So it is enough to sort the suffixes that begin at anchors, each with the bytes before it:

1. Anchors are counted by the hash of their gram; only grams that occur twice or more go on (a filter of bounded size).
2. Splitters taken from the leading bytes of all of those range-partition the suffixes into buckets. A splitter never parts
   equal leading bytes, so no suffix has its like across a boundary; equal contexts are merged and counted on the way.
3. In a bucket, suffixes of one gram are sorted by multikey quicksort (8 bytes a character) and compared with their
   neighbours; the same is done with the bytes before the anchor, read backwards. For each anchor that gives the first and
   the last repeated string around it, and what those two and all between them cover is one run of bytes.
4. A gram of more than about ``CROWD`` different contexts is not held in memory: they are dealt over many tasks, and their
   strings are counted by their hashes.

Runs go back to their rows, those of a context with many places by salted keys; only rows that may have a run are shuffled with
their text.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structrank.llm.common import BLOCK, U, as_long, bloom, mix, saved, text_batches, text_buffers

LONG = 400
GRAM = 80
WINDOW = LONG - GRAM + 1
#: Contexts of one gram that are compared in memory, about, and those compared each with each.
CROWD, FEW = 100_000, 24
#: Suffixes in a bucket, about, and the most splitters; buckets that crowded grams are dealt over.
BUCKET, MOST_CUTS, DEALT = 20_000, 1 << 14, 1 << 10
#: Places of one context beyond which its key is salted, and the salts.
HOT, SALTS = 2_000, 64
_BASE = 0x9E3779B97F4A7C15 | 1
_powers: tuple[np.ndarray, np.ndarray] | None = None


def _power_tables() -> tuple[np.ndarray, np.ndarray]:
    """Powers of the hash's base and of its inverse modulo 2**64, for places in a block."""
    global _powers
    if _powers is None:
        n = BLOCK + 2 * LONG
        both = [np.multiply.accumulate(np.concatenate([[U(1)], np.full(n - 1, b, np.uint64)])) for b in (U(_BASE), U(pow(_BASE, -1, 1 << 64)))]
        _powers = (both[0], both[1])
    return _powers


def _window_least(x: np.ndarray, w: int) -> np.ndarray:
    """Least value of each w consecutive ones, by running minima of blocks of w from both sides."""
    n = len(x)
    wide = np.full(-(-n // w) * w, np.iinfo(np.uint64).max, np.uint64)
    wide[:n] = x
    blocks = wide.reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - w + 1], ahead[w - 1 : n])


def anchors(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the anchors of all rows in the buffer, in order, and the hashes of their grams."""
    power, inverse = _power_tables()
    lens = np.diff(offsets)
    where, grams = [], []
    for at in range(0, len(data), BLOCK):
        part = data[at : at + BLOCK + LONG - 1]
        n = len(part)
        if n < LONG:
            break
        lo, hi = np.searchsorted(offsets, at, "right") - 1, np.searchsorted(offsets, at + n, "left")
        # strings that begin in this block and end in their own row
        ok = np.zeros(n + 1, np.int32)
        first = np.clip(offsets[lo:hi] - at, 0, n)
        last = np.clip(offsets[lo:hi] + lens[lo:hi] - LONG + 1 - at, 0, min(BLOCK, n - LONG + 1))
        keep = last > first
        if not keep.any():
            continue
        np.add.at(ok, first[keep], 1)
        np.add.at(ok, last[keep], -1)
        ok = np.cumsum(ok)[: n - LONG + 1] > 0
        sums = np.concatenate([[U(0)], np.cumsum((part.astype(np.uint64) + U(1)) * power[:n])])
        h = mix((sums[GRAM:] - sums[:-GRAM]) * inverse[: n - GRAM + 1])
        tagged = (h & ~U((1 << 21) - 1)) | np.arange(len(h), dtype=np.uint64)
        got = (_window_least(tagged, WINDOW)[ok] & U((1 << 21) - 1)).astype(np.int64)
        got = got[np.concatenate([[True], got[1:] != got[:-1]])] if len(got) else got
        where.append(got + at)
        grams.append(h[got])
    if not where:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    places, index = np.unique(np.concatenate(where), return_index=True)
    return places, np.concatenate(grams)[index]


def _lead(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The first 8 bytes from each place as a number whose order as a long is that of the bytes."""
    out = np.zeros(len(at), np.uint64)
    for k in range(8):
        out = (out << U(8)) | data[at + k].astype(np.uint64)
    return as_long(out ^ U(1 << 63))


def multikey_sort(rows: np.ndarray) -> np.ndarray:
    """Order of byte rows of equal width: quicksort on one 8-byte character, then equal runs on the next."""
    m, width = rows.shape
    pad = np.zeros((m, -(-width // 8) * 8), np.uint8)
    pad[:, :width] = rows
    chars = pad.view(">u8").astype(np.uint64)
    order = np.arange(m)
    todo = [(0, m, 0)]
    while todo:
        lo, hi, k = todo.pop()
        if hi - lo < 2 or k == chars.shape[1]:
            continue
        own = chars[order[lo:hi], k]
        by = np.argsort(own, kind="quicksort")
        order[lo:hi] = order[lo:hi][by]
        own = own[by]
        cut = np.flatnonzero(own[1:] != own[:-1]) + 1
        edges = np.concatenate([[0], cut, [hi - lo]])
        todo += [(lo + int(a), lo + int(b), k + 1) for a, b in zip(edges[:-1], edges[1:], strict=True) if b - a > 1]
    return order


def _common(rows: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Bytes that each row in the order shares with the one before it."""
    out = np.zeros(len(order), np.int64)
    for at in range(1, len(order), 4096):
        a, b = rows[order[at : at + 4096]], rows[order[at - 1 : at - 1 + min(4096, len(order) - at)]]
        differ = a != b
        out[at : at + 4096] = np.where(differ.any(axis=1), differ.argmax(axis=1), rows.shape[1])
    return out


def reach(left: np.ndarray, right: np.ndarray, n_left: np.ndarray, n_right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For different contexts of one gram: least and greatest number of bytes before the anchor at which a repeated string begins, or 1, 0.

    left: the bytes before the anchor backwards, right: those from it on; both padded with zeros, n_left and n_right long.
    """
    m, width = left.shape
    lo, hi = np.full(m, LONG + 1), np.full(m, -1)
    if m <= FEW:
        for i in range(m - 1):
            d = right[i + 1 :] != right[i]
            r = np.minimum(np.where(d.any(axis=1), d.argmax(axis=1), LONG), np.minimum(n_right[i], n_right[i + 1 :]))
            d = left[i + 1 :] != left[i]
            g = np.minimum(np.where(d.any(axis=1), d.argmax(axis=1), width), np.minimum(n_left[i], n_left[i + 1 :]))
            a, ok = LONG - r, r + g >= LONG
            if ok.any():
                lo[i], hi[i] = min(lo[i], a[ok].min()), max(hi[i], g[ok].max())
                j = np.flatnonzero(ok) + i + 1
                lo[j], hi[j] = np.minimum(lo[j], a[ok]), np.maximum(hi[j], g[ok])
    else:
        ro, bo = multikey_sort(right), multikey_sort(left)
        rc, bc = _common(right, ro), _common(left, bo)
        r_class, b_class = np.empty(m, np.int64), np.empty(m, np.int64)
        for at in range(max(0, LONG - int(n_right.max())), int(n_left.max()) + 1):
            r_class[ro] = np.cumsum(rc < LONG - at)
            b_class[bo] = np.cumsum(bc < at)
            own = np.flatnonzero((n_left >= at) & (n_right >= LONG - at))
            if len(own) < 2:
                continue
            key = r_class[own] * (m + 1) + b_class[own]
            by = np.argsort(key, kind="quicksort")
            same = key[by][1:] == key[by][:-1]
            hit = own[by[np.concatenate([same, [False]]) | np.concatenate([[False], same])]]
            lo[hit], hi[hit] = np.minimum(lo[hit], at), at
    none = hi < 0
    lo[none], hi[none] = 1, 0
    return lo, hi


def _contexts(data: np.ndarray, offsets: np.ndarray, flt) -> Iterator[tuple[int, int, int, int, int, bytes, bytes]]:
    """(row, place in it, gram, name, second name, bytes before, bytes from it on) of each anchor whose gram may be repeated."""
    at, g = anchors(data, offsets)
    if not len(at):
        return
    ok = flt.contains(as_long(g))
    at, g = at[ok], as_long(g[ok])
    rows = np.searchsorted(offsets, at, "right") - 1
    raw = data.tobytes()
    for p, gram, r in zip(at.tolist(), g.tolist(), rows.tolist(), strict=True):
        a, b = int(offsets[r]), int(offsets[r + 1])
        left, right = raw[max(a, p - WINDOW + 1) : p], raw[p : min(b, p + LONG)]
        name = hashlib.blake2b(left + right, digest_size=16, salt=len(left).to_bytes(4, "big")).digest()
        yield r, p - a, gram, int.from_bytes(name[:8], "big", signed=True), int.from_bytes(name[8:], "big", signed=True), left, right


def repeated(docs: DataFrame) -> DataFrame:
    """(k1, k2, runs): for each text (by two hashes) with repeated strings, the byte runs that they cover, unmerged."""
    text = docs.select(F.col("text").alias("t"), F.xxhash64("text").alias("k1"), F.xxhash64(F.lit("text"), F.col("text")).alias("k2")).where(F.octet_length("t") >= LONG)
    spark = docs.sparkSession

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in text_batches(batches, 16 << 20):
            data, off = text_buffers(b.column("t"))
            at, g = anchors(data, off)
            g, first, n = np.unique(g, return_index=True, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(as_long(g)), pa.array(_lead(data, at[first]) if len(g) else np.zeros(0, np.int64)), pa.array(n)], names=["g", "lead", "n"])

    many = saved(text.select("t").mapInArrow(count, "g long, lead long, n long").groupBy("g").agg(F.min("lead").alias("lead"), F.sum("n").alias("n")).where("n > 1"))
    flt = spark.sparkContext.broadcast(bloom(many.select("g")))
    crowds = many.where(F.col("n") > CROWD).select("g")
    if crowds.limit(1).count():  # frequent grams: how many different contexts they have (a matter of cost, so about will do)
        may = spark.sparkContext.broadcast(bloom(crowds))

        def names(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in text_batches(batches):
                own = np.array(list({(g, c1) for _, _, g, c1, *_ in _contexts(*text_buffers(b.column("t")), may.value)}), np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(own[:, i])) for i in (0, 1)], names=["g", "c1"])

        crowds = text.select("t").mapInArrow(names, "g long, c1 long").groupBy("g").agg(F.approx_count_distinct("c1").alias("k")).where(F.col("k") > CROWD).select("g")
    crowded = spark.sparkContext.broadcast(bloom(crowds))
    kept = many.agg(F.sum("n")).first()[0] or 0
    buckets = max(1, min(MOST_CUTS, kept // BUCKET))
    cuts = many.agg(F.percentile_approx("lead", [k / buckets for k in range(1, buckets)], F.lit(max(10_000, 10 * buckets))).alias("c")).first()["c"] if buckets > 1 else []
    splitters = np.unique(np.array(cuts or [], np.int64))

    def contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in text_batches(batches):
            held: dict[tuple[int, int, int], list] = {}
            for _, _, g, c1, c2, left, right in _contexts(*text_buffers(b.column("t")), flt.value):
                own = held.setdefault((g, c1, c2), [0, left, right])
                own[0] += 1
            lead = np.array([int.from_bytes(v[2][:8], "big") ^ (1 << 63) for v in held.values()], np.uint64).view(np.int64)
            keys = np.array(list(held), np.int64).reshape(-1, 3)
            # a crowded gram's contexts need not meet: they are dealt out by name, into buckets below zero
            bucket = np.where(crowded.value.contains(np.ascontiguousarray(keys[:, 0])), -1 - (keys[:, 1] & (DEALT - 1)), np.searchsorted(splitters, lead, "right"))
            cols = [pa.array(np.ascontiguousarray(keys[:, i])) for i in range(3)]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(bucket.astype(np.int32)), pa.array([v[0] for v in held.values()], pa.int64()), *[pa.array([v[i] for v in held.values()], pa.binary()) for i in (1, 2)]], names=["g", "c1", "c2", "bucket", "n", "left", "right"])

    schema = "g long, c1 long, c2 long, bucket int, n long, left binary, right binary"
    merged = text.select("t").mapInArrow(contexts, schema).groupBy("bucket", "g", "c1", "c2").agg(F.sum("n").alias("n"), F.first("left").alias("left"), F.first("right").alias("right"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []  # (c1, c2, n, lo, hi, hash, hash): a hash where the string is to be counted, at lo = hi
        gram, own = None, []

        def strings(c1: int, c2: int, n: int, left: bytes, right: bytes) -> None:
            whole = left + right
            for at in range(max(0, LONG - len(right)), len(left) + 1):
                d = hashlib.blake2b(whole[len(left) - at : len(left) - at + LONG], digest_size=16).digest()
                out.append((c1, c2, n, at, at, int.from_bytes(d[:8], "big", signed=True), int.from_bytes(d[8:], "big", signed=True)))

        def close() -> None:
            if len(own) > 1:
                m = len(own)
                nl, nr = np.array([len(x[3]) for x in own]), np.array([len(x[4]) for x in own])
                left = np.frombuffer(b"".join(x[3][::-1].ljust(WINDOW - 1, b"\0") for x in own), np.uint8).reshape(m, WINDOW - 1)
                right = np.frombuffer(b"".join(x[4].ljust(LONG, b"\0") for x in own), np.uint8).reshape(m, LONG)
                lo, hi = reach(left, right, nl, nr)
                for i in np.flatnonzero(lo <= hi).tolist():
                    out.append((*own[i][:3], int(lo[i]), int(hi[i]), None, None))

        def flush() -> Iterator[pa.RecordBatch]:
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)], names=["c1", "c2", "n", "lo", "hi", "h1", "h2"])
            out.clear()

        for b in batches:
            cols = [b.column(c).to_pylist() for c in ("bucket", "g", "c1", "c2", "n", "left", "right")]
            for bucket, g, *row in zip(*cols, strict=True):
                _, _, n, left, right = row
                if n > 1 and len(left) + len(right) >= LONG:  # copies of the whole context repeat all of its strings
                    out.append((*row[:3], max(0, LONG - len(right)), len(left), None, None))
                if bucket < 0:
                    strings(*row)
                else:
                    if g != gram:
                        close()
                        gram, own = g, []
                    own.append(tuple(row))
                if len(out) > 20_000:
                    yield from flush()
        close()
        yield from flush()

    found = saved(merged.repartition("bucket").sortWithinPartitions("bucket", "g", "c1", "c2").mapInArrow(compare, "c1 long, c2 long, n long, lo int, hi int, h1 long, h2 long"))
    counted = found.where("h1 is not null")
    # equal strings have their anchor at the same place; at another place it is the same string seen from another anchor
    twice = counted.groupBy("h1", "h2", "lo").agg(F.count("*").alias("k")).where("k > 1").select("h1", "h2", "lo")
    spans = found.where("h1 is null").select("c1", "c2", "n", "lo", "hi").union(counted.join(twice, ["h1", "h2", "lo"], "left_semi").select("c1", "c2", "n", "lo", "hi"))
    spans = spans.groupBy("c1", "c2").agg(F.max("n").alias("n"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    hot = spark.sparkContext.broadcast(bloom(found.where(F.col("n") > HOT).select("c1")))

    @F.arrow_udf("boolean")
    def is_hot(c1: pa.Array) -> pa.Array:
        return pa.array(hot.value.contains(np.ascontiguousarray(c1.to_numpy(zero_copy_only=False)).astype(np.int64)))

    # both sides ask the same filter, so one that it takes for hot without being so is salted on both
    salts = F.when(is_hot("c1"), F.lit(SALTS)).otherwise(F.lit(1))
    spans = spans.select("c1", "c2", "lo", "hi", F.explode(F.sequence(F.lit(0), salts - 1)).alias("salt"))

    def places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in text_batches(batches):
            k1, k2 = b.column("k1").to_pylist(), b.column("k2").to_pylist()
            rows = np.array([(k1[r], k2[r], p, c1, c2) for r, p, _, c1, c2, _, _ in _contexts(*text_buffers(b.column("t")), flt.value)], np.int64).reshape(-1, 5)
            cols = [np.ascontiguousarray(rows[:, i]) for i in range(5)]
            salt = np.where(hot.value.contains(cols[3]), (cols[0] ^ cols[2]) & (SALTS - 1), 0)
            yield pa.RecordBatch.from_arrays([*map(pa.array, cols), pa.array(salt.astype(np.int32))], names=["k1", "k2", "p", "c1", "c2", "salt"])

    at = text.mapInArrow(places, "k1 long, k2 long, p long, c1 long, c2 long, salt int").join(spans, ["c1", "c2", "salt"])
    run = F.struct((F.col("p") - F.col("hi")).alias("a"), (F.col("p") - F.col("lo") + LONG).alias("b"))
    return at.groupBy("k1", "k2").agg(F.collect_set(run).alias("runs"))


def merge_runs(runs) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(runs):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def remove(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept): each row's bytes without repeated strings of ``LONG`` bytes.

    Null counts as empty. A string repeats if it starts anywhere else, in the same row or another (a repeated row is
    another). ``kept`` (binary) may break UTF-8 characters; it is null where nothing was removed, as the text is whole then.
    """
    found = saved(repeated(docs))
    flt = docs.sparkSession.sparkContext.broadcast(bloom(found.select("k1")))
    id_type = docs.schema["doc_id"].dataType.simpleString()
    rows = docs.select("doc_id", F.xxhash64("text").alias("k1"), F.xxhash64(F.lit("text"), F.col("text")).alias("k2"), F.coalesce(F.col("text"), F.lit("")).alias("t"))

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in text_batches(batches):
            k1 = np.ascontiguousarray(b.column("k1").to_numpy(zero_copy_only=False)).astype(np.int64)
            may = flt.value.contains(k1)
            raw = [x.as_py() or b"" for x in b.column("t").cast(pa.large_binary())]
            whole = [None if m else hashlib.sha256(x).hexdigest() for x, m in zip(raw, may.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("k1"), b.column("k2"), pa.array([len(x) for x in raw], pa.int64()), pa.array(whole, pa.string()), pa.array([x if m else None for x, m in zip(raw, may.tolist(), strict=True)], pa.binary())], names=["doc_id", "k1", "k2", "n", "whole", "raw"])

    joined = rows.mapInArrow(split, f"doc_id {id_type}, k1 long, k2 long, n long, whole string, raw binary").join(found, ["k1", "k2"], "left")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for n, whole, raw, runs in zip(*[b.column(c).to_pylist() for c in ("n", "whole", "raw", "runs")], strict=True):
                if not runs:
                    out.append((n, 0, 0, whole or hashlib.sha256(raw).hexdigest(), None))
                    continue
                spans, at, kept = merge_runs((r["a"], r["b"]) for r in runs), 0, []
                for a, e in spans:
                    kept.append(raw[at:a])
                    at = e
                left = b"".join([*kept, raw[at:]])
                out.append((n, n - len(left), len(spans), hashlib.sha256(left).hexdigest(), left))
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *[pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)]], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    return joined.mapInArrow(cut, f"doc_id {id_type}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")


def report(docs: DataFrame) -> DataFrame:
    return remove(docs).drop("kept")
