"""Language-model scoring with a log-frequency Bloom filter.

Counts of words and word pairs of the training rows are summed by shard (ranges of the hash, as many as the bytes of text ask for). A count c is stored as its
level 1 + floor(log_base c): the n-gram goes into the filter once for each level up to its own, and a reader asks for
level after level until one is missing. Each shard fills its own segment of the filter, sized by what it holds. A filter of
up to ``MOST_BITS`` is broadcast; the segments of a larger one stay at their shards, which answer packed probes, with the
same scores. Probabilities interpolate the pair's and the word's counts.

The exact unigram score beside it never broadcasts the vocabulary: the ``HEAVY`` most frequent words go to all tasks, the
rest of each text's words are asked for in packed requests by shard and answered where the shard's counts are.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from structrank.llm.common import U, as_long, hash_one, mix, saved, text_batches, text_buffers, word_hashes

#: Ratio of neighbouring levels, bits and probes for each stored level, bound of a filter that is broadcast (128 MB), weight of pairs.
BASE, BITS, PROBES, MOST_BITS, WEIGHT = 1.5, 8, 4, 1 << 30, 0.7
#: Words whose counts every task has, tokens counted at once by a task, rows in a request.
HEAVY, TOKENS, ROWS = 1 << 17, 1 << 20, 50_000
#: Bytes of text whose words and pairs share a shard, about; bounds a shard's cells and the memory of its task.
SHARD_BYTES = 16 << 20
#: Bits of a pair's hash that are kept beside its shard.
KEPT = 40
END, START = U(hash_one(b" end ")), U(hash_one(b" start "))
UNI, PAIR, COUNTS, ASK = 0, 1, 2, 3


def is_held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string")), F.lit(5)) == 1, F.lit(False))


def _levels() -> tuple[np.ndarray, np.ndarray]:
    """Least count of each level, and the count that a level stands for (the middle of its whole numbers)."""
    lows = [1]
    while lows[-1] < 1 << 50:
        k = len(lows)
        lows.append(max(math.ceil(BASE**k), 1))
    low = np.array(lows, np.float64)
    mid = np.array([0.0] + [(a + max(a, b - 1)) / 2 for a, b in zip(low[:-1], low[1:], strict=True)])
    return low, mid


_LOW, _MID = _levels()


def level_of(counts: np.ndarray) -> np.ndarray:
    """1 + floor(log_base c), by whole-number bounds so that all machines agree."""
    return np.maximum(1, np.searchsorted(_LOW, counts, "right"))


def tokens(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of all rows, each row's followed by the end token, and where the rows begin."""
    h, first = word_hashes(data, offsets)
    bounds = first + np.arange(len(first))
    out = np.empty(len(h) + len(first) - 1, np.uint64)
    ends = bounds[1:] - 1
    words = np.ones(len(out), bool)
    words[ends] = False
    out[words] = h
    out[ends] = END
    return out, bounds


def pairs(t: np.ndarray, bounds: np.ndarray, shift: int) -> np.ndarray:
    """A hash for each token with the one before it (or the start), cut to the bits that shards keep."""
    before = np.empty_like(t)
    before[1:] = t[:-1]
    before[bounds[:-1]] = START
    h = mix(before * U(0x9FB21C651E98DF25) + t)
    return h & ~U((1 << (64 - shift - KEPT)) - 1)


def _packed(h: np.ndarray, shift: int) -> bytes:
    """Pairs of one shard, five bytes each: the KEPT bits below the shard's."""
    return np.ascontiguousarray(((h << U(shift)) >> U(64 - KEPT)).view(np.uint8).reshape(-1, 8)[:, : KEPT // 8]).tobytes()


def _unpacked(x: bytes, s: int, shift: int) -> np.ndarray:
    """The hashes again of what ``_packed`` packed at shard ``s``."""
    wide = np.zeros((len(x) // (KEPT // 8), 8), np.uint8)
    wide[:, : KEPT // 8] = np.frombuffer(x, np.uint8).reshape(-1, KEPT // 8)
    h = wide.view(np.uint64).ravel() << U(64 - shift - KEPT)
    return h | (U(s) << U(64 - shift) if shift else U(0))


def _shards(h: np.ndarray, shift: int) -> Iterator[tuple[int, slice]]:
    """Runs of sorted hashes by shard."""
    edges = np.searchsorted(h >> U(64 - shift), np.arange((1 << shift) + 1, dtype=np.uint64)) if shift else np.array([0, len(h)])
    for s in np.flatnonzero(np.diff(edges)):
        yield int(s), slice(int(edges[s]), int(edges[s + 1]))


def _hashes(h: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
    """First value and step of an n-gram's probes at a level: 32 bits each, so that a product with a segment's bits stays in 64."""
    x = (h ^ U(level * 0x8CB92BA72F3D8DD7 & (1 << 64) - 1)) * U(0xD6E8FEB86659FD93)
    x ^= x >> U(32)
    x *= U(0xD6E8FEB86659FD93)
    return x >> U(32), (x & U(0xFFFFFFFF)) | U(1)


def _place(first: np.ndarray, step: np.ndarray, j: int, bits: np.ndarray | np.uint64) -> np.ndarray:
    """Place of probe ``j`` in a segment of ``bits`` bits."""
    return ((first + step * U(j) & U(0xFFFFFFFF)) * bits) >> U(32)


@dataclass
class Filter:
    """Segments of bits by shard: first bit and number of bits of each, and all bits."""

    shift: int
    start: np.ndarray
    bits: np.ndarray
    words: np.ndarray

    def level(self, h: np.ndarray) -> np.ndarray:
        """The highest level such that it and all below it are found; 0 if the first is not."""
        out = np.zeros(len(h), np.int64)
        shard = (h >> U(64 - self.shift)).astype(np.int64)
        start, bits = self.start.astype(np.uint64)[shard], self.bits.astype(np.uint64)[shard]
        live = np.flatnonzero(bits)
        if len(live) < len(h):
            start, bits = start[live], bits[live]
        for q in range(1, len(_MID)):
            if not len(live):
                break
            first, step = _hashes(h[live], q)
            for j in range(PROBES):  # a probe at a time, so that misses leave early
                at = _place(first, step, j, bits) + start
                hit = np.flatnonzero((self.words[at >> U(3)] >> (at & U(7)).astype(np.uint8)) & np.uint8(1))
                if len(hit) < len(live):
                    live, first, step, start, bits = live[hit], first[hit], step[hit], start[hit], bits[hit]
            out[live] = q
        return out

    def count(self, h: np.ndarray) -> np.ndarray:
        return _MID[self.level(h)]


def segment(h: np.ndarray, levels: np.ndarray, bits: int) -> np.ndarray:
    """The bits of one shard's n-grams."""
    out = np.zeros(bits, np.uint8)
    for q in range(1, int(levels.max(initial=0)) + 1):
        first, step = _hashes(h[levels >= q], q)
        for j in range(PROBES):
            out[_place(first, step, j, U(bits))] = 1
    return np.packbits(out, bitorder="little")


def _merge(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Sums of counts by hash."""
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    h, n = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    by = np.argsort(h, kind="stable")
    h, n = h[by], n[by]
    first = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, np.int64)
    return h[first], np.add.reduceat(n, first) if len(first) else n


@dataclass
class Model:
    filter: Filter | None  # none where it stays at its shards
    heavy: np.ndarray  # sorted hashes of frequent words
    heavy_counts: np.ndarray
    total: int  # N
    distinct: int  # V

    def log_unit(self) -> float:
        return math.log10(self.total + 0.5 * (self.distinct + 1))

    def near(self, t: np.ndarray, bounds: np.ndarray, one: np.ndarray, inverse: np.ndarray) -> np.ndarray:
        """Scores by the filter at hand; one, inverse: the distinct tokens and where they stand."""
        f = self.filter
        return self.score(bounds, f.count(one)[inverse], f.count(np.array([END]))[0], f.count(pairs(t, bounds, f.shift)))

    def score(self, bounds: np.ndarray, c1: np.ndarray, end: float, c2: np.ndarray) -> np.ndarray:
        """log10 probability of each row by the filter's counts of its tokens, of the end token, and of its pairs."""
        before = np.empty_like(c1)
        before[1:] = c1[:-1]
        before[bounds[:-1]] = end  # a start for each end
        c2 = np.minimum(c2, c1)
        word = (c1 + 0.5) / (self.total + 0.5 * (self.distinct + 1))
        p = np.where(before > 0, WEIGHT * np.minimum(1.0, c2 / np.maximum(before, 1)) + (1 - WEIGHT) * word, word)
        return np.add.reduceat(np.log10(p), bounds[:-1]) if len(bounds) > 1 else np.zeros(0)


def _counts(docs: DataFrame, shift: int) -> DataFrame:
    """(shard, kind, a, b, n, v): by shard the exact word counts (COUNTS: hashes and counts) and the filter's segment (PAIR: bits)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in text_batches(batches, TOKENS * 6, ROWS):
            t, bounds = tokens(*text_buffers(part.column("t")))
            rows = []
            for kind, x in ((UNI, t), (PAIR, pairs(t, bounds, shift))):
                h, n = np.unique(x, return_counts=True)
                for s, run in _shards(h, shift):
                    rows.append((s, kind, _packed(h[run], shift) if kind == PAIR else h[run].tobytes(), n[run].astype(np.uint32).tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate((pa.int32(), pa.int32(), pa.binary(), pa.binary()))], names=["shard", "kind", "a", "b"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, held, sizes = None, {UNI: [], PAIR: []}, {UNI: 0, PAIR: 0}

        def close() -> Iterator[pa.RecordBatch]:
            if shard is None:
                return
            (h1, n1), (h2, n2) = _merge(held[UNI]), _merge(held[PAIR])
            levels, h = level_of(np.concatenate([n1, n2])), np.concatenate([h1, h2])
            bits = max(64, -(-int(levels.sum()) * BITS // 64) * 64)
            rows = [(shard, COUNTS, h1.tobytes(), n1.tobytes(), int(n1.sum()), len(h1)), (shard, PAIR, segment(h, levels, bits).tobytes(), None, bits, len(h2))]
            kinds = (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.int64(), pa.int64())
            for r in rows:
                yield pa.RecordBatch.from_arrays([pa.array([r[i]], k) for i, k in enumerate(kinds)], names=["shard", "kind", "a", "b", "n", "v"])

        for b in batches:
            for s, kind, x, n in zip(*[b.column(c).to_pylist() for c in ("shard", "kind", "a", "b")], strict=True):
                if s != shard:
                    yield from close()
                    shard, held, sizes = s, {UNI: [], PAIR: []}, {UNI: 0, PAIR: 0}
                h = np.frombuffer(x, np.uint64) if kind == UNI else _unpacked(x, s, shift)
                held[kind].append((h, np.frombuffer(n, np.uint32).astype(np.int64)))
                sizes[kind] += len(h)
                if len(held[kind]) > 1 and sizes[kind] > 2 * len(held[kind][0][0]) + TOKENS:  # merge as it grows
                    held[kind] = [_merge(held[kind])]
                    sizes[kind] = len(held[kind][0][0])
        yield from close()

    train = docs.select(F.col("text").alias("t")).where(~is_held_out(F.col("doc_id")))
    made = train.mapInArrow(count, "shard int, kind int, a binary, b binary").repartition("shard").sortWithinPartitions("shard", "kind")
    return made.mapInArrow(add, "shard int, kind int, a binary, b binary, n long, v long")


def fit(docs: DataFrame) -> tuple[Model, DataFrame, int]:
    """(model, exact counts and segments by shard, bits of the shard number). Learns from the rows that are not held out, all of them."""
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    shift = max(1, min(20, math.ceil(math.log2(max(2, int(spark.conf.get("spark.sql.shuffle.partitions")), size / SHARD_BYTES)))))
    made = saved(_counts(docs, shift))
    counts = made.where(F.col("kind") == COUNTS)
    total, distinct, room = made.agg(*[F.coalesce(F.sum(F.when(F.col("kind") == k, F.col(c))), F.lit(0)) for k, c in ((COUNTS, "n"), (COUNTS, "v"), (PAIR, "n"))]).first()
    most = max(1, HEAVY >> shift)

    def heaviest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for x, y in zip(b.column("a").to_pylist(), b.column("b").to_pylist(), strict=True):
                h, n = np.frombuffer(x, np.uint64), np.frombuffer(y, np.int64)
                top = np.argsort(-n, kind="stable")[:most]
                yield pa.RecordBatch.from_arrays([pa.array([h[top].tobytes()], pa.binary()), pa.array([n[top].tobytes()], pa.binary())], names=["a", "b"])

    heavy = [(np.frombuffer(r["a"], np.uint64), np.frombuffer(r["b"], np.int64)) for r in counts.select("a", "b").mapInArrow(heaviest, "a binary, b binary").toLocalIterator()]  # at most HEAVY words
    h, n = _merge(heavy)
    if room > MOST_BITS:
        return Model(None, h, n, int(total), int(distinct)), made, shift
    start, bits, words, at = np.zeros(1 << shift, np.int64), np.zeros(1 << shift, np.int64), [], 0
    for r in made.where(F.col("kind") == PAIR).select("shard", "a", "n").toLocalIterator():  # at most MOST_BITS
        start[r["shard"]], bits[r["shard"]] = at, r["n"]
        words.append(np.frombuffer(r["a"], np.uint8))
        at += 8 * len(words[-1])
    return Model(Filter(shift, start, bits, np.concatenate(words) if words else np.zeros(0, np.uint8)), h, n, int(total), int(distinct)), made, shift


def far(rows: DataFrame, model: Model, made: DataFrame, shift: int) -> DataFrame:
    """(k1, k2, score) of each text of ``rows`` by a filter that stays at its shards.

    The distinct words and pairs of a chunk of texts are asked for by shard; the levels come back in the order asked, to
    the chunk's tokens, so that scores are those of a filter at hand.
    """
    names = ["chunk", "kind", "shard", "at", "a", "b", "c"]
    kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary()]
    schema = "chunk long, kind int, shard int, at long, a binary, b binary, c binary"

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Of each chunk its row keys, ends and tokens (COUNTS), and its questions (ASK): the first's number, words, pairs."""
        chunk = TaskContext.get().partitionId() << 32
        for b in text_batches(batches, TOKENS * 6, ROWS):
            t, bounds = tokens(*text_buffers(b.column("t")))
            one, inverse = np.unique(t, return_inverse=True)
            two = np.unique(pairs(t, bounds, shift))
            k = np.stack([np.ascontiguousarray(b.column(c).to_numpy(zero_copy_only=False)).astype(np.int64) for c in ("k1", "k2")], axis=1)
            out = [(chunk, COUNTS, None, len(one), k.tobytes() + bounds.astype(np.int64).tobytes(), one.tobytes(), inverse.astype(np.uint32).tobytes())]
            out += [(chunk, ASK, s, run.start, one[run].tobytes(), None, None) for s, run in _shards(one, shift)]
            out += [(chunk, ASK, s, len(one) + run.start, None, _packed(two[run], shift), None) for s, run in _shards(two, shift)]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], x) for i, x in enumerate(kinds)], names=names)
            chunk += 1

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Levels of what is asked (PAIR), a byte each."""
        shard, f = None, Filter(shift, np.zeros(1 << shift, np.int64), np.zeros(1 << shift, np.int64), np.zeros(0, np.uint8))
        for b in batches:
            out = []
            for chunk, kind, s, at, x, y, _ in zip(*[b.column(c).to_pylist() for c in names], strict=True):
                if s != shard:
                    if shard is not None:
                        f.bits[shard] = 0
                    shard = s
                if kind == PAIR:
                    f.words, f.bits[s] = np.frombuffer(x, np.uint8), at
                    continue
                out.append((chunk, PAIR, None, at, f.level(np.frombuffer(x, np.uint64) if y is None else _unpacked(y, s, shift)).astype(np.uint8).tobytes(), None, None))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], x) for i, x in enumerate(kinds)], names=names)

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, got = None, []

        def close() -> Iterator[pa.RecordBatch]:
            if held is None:
                return
            e, head, one, inverse = held[0], np.frombuffer(held[1], np.int64), np.frombuffer(held[2], np.uint64), np.frombuffer(held[3], np.uint32)
            rows_ = (len(head) - 1) // 3
            k, bounds, t = head[: 2 * rows_].reshape(-1, 2), head[2 * rows_ :], one[inverse]
            two, second = np.unique(pairs(t, bounds, shift), return_inverse=True)
            levels = np.zeros(e + len(two), np.uint8)
            for at, x in got:
                levels[at : at + len(x)] = np.frombuffer(x, np.uint8)
            c = _MID[levels]
            scores = model.score(bounds, c[:e][inverse], c[int(np.searchsorted(one, END))], c[e:][second])
            yield pa.RecordBatch.from_arrays([pa.array(k[:, 0].copy()), pa.array(k[:, 1].copy()), pa.array(scores)], names=["k1", "k2", "score"])

        for b in batches:
            for kind, at, *x in zip(*[b.column(c).to_pylist() for c in ("kind", "at", "a", "b", "c")], strict=True):
                if kind == COUNTS:  # a chunk begins
                    yield from close()
                    held, got = (at, *x), []
                else:
                    got.append((at, x[0]))
        yield from close()

    asked = saved(rows.mapInArrow(ask, schema))
    none = F.lit(None).cast("binary")
    held = made.where(F.col("kind") == PAIR).select(F.lit(None).cast("long").alias("chunk"), "kind", "shard", F.col("n").alias("at"), "a", none.alias("b"), none.alias("c"))
    told = held.union(asked.where(F.col("kind") == ASK)).repartition("shard").sortWithinPartitions("shard", "kind").mapInArrow(answer, schema)
    # chunks are sorted so that each one's tokens come before its answers
    order = F.when(F.col("kind") == COUNTS, 0).otherwise(1)
    back = asked.where(F.col("kind") == COUNTS).union(told).withColumn("order", order).repartition("chunk").sortWithinPartitions("chunk", "order")
    return back.mapInArrow(gather, "k1 long, k2 long, score double").dropDuplicates(["k1", "k2"])


def score(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of each row.

    Null and empty texts are one end token. Equal texts get equal results, repeated rows as many; a null doc_id counts as a
    training row. Words are named by 64-bit hashes in both scores.
    """
    spark = docs.sparkSession
    model, made, shift = fit(docs)
    counts = made.where(F.col("kind") == COUNTS)
    shared = spark.sparkContext.broadcast(model)
    id_type = docs.schema["doc_id"].dataType.simpleString()
    rows = docs.select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), F.xxhash64("text").alias("k1"), F.xxhash64(F.lit("text"), F.col("text")).alias("k2"), F.col("text").alias("t"))
    names = ["doc_id", "held_out", "k1", "k2", "n_tokens", "n_known", "base", "score", "shard", "rows", "words"]
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int32(), pa.binary(), pa.binary()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in text_batches(batches, TOKENS * 6, ROWS):
            t, bounds = tokens(*text_buffers(b.column("t")))
            n = np.diff(bounds)
            one, inverse = np.unique(t, return_inverse=True)
            own = np.searchsorted(m.heavy, one)
            own[own == len(m.heavy)] = 0
            frequent = m.heavy[own] == one if len(m.heavy) else np.zeros(len(one), bool)
            known = frequent[inverse]
            logs = np.where(frequent, np.log10((m.heavy_counts[own] if len(m.heavy) else np.zeros(len(one))) + 0.5), 0.0)[inverse]
            base, n_known = np.add.reduceat(logs, bounds[:-1]), np.add.reduceat(known.astype(np.int64), bounds[:-1])
            none = pa.nulls(b.num_rows, pa.binary())
            cols = [n, n_known, base, pa.nulls(b.num_rows, pa.float64()) if m.filter is None else m.near(t, bounds, one, inverse)]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), b.column("k1"), b.column("k2"), *[c if isinstance(c, pa.Array) else pa.array(c, k) for c, k in zip(cols, kinds[2:6], strict=True)], pa.nulls(b.num_rows, pa.int32()), none, none], names=names)
            # what the frequent words leave, asked for by shard: (row, word) each
            rare, of = t[~known], np.repeat(np.arange(len(n), dtype=np.uint32), n)[~known]
            by = np.argsort(rare, kind="stable")
            rare, of = rare[by], of[by]
            k = np.stack([np.ascontiguousarray(b.column(c).to_numpy(zero_copy_only=False)).astype(np.int64) for c in ("k1", "k2")], axis=1)
            asked = []
            for s, run_ in _shards(rare, shift):
                who, place = np.unique(of[run_], return_inverse=True)
                asked.append((s, k[who].tobytes(), place.astype(np.uint32).tobytes() + rare[run_].tobytes()))
            if asked:
                e = len(asked)
                first = [pa.nulls(e, b.column("doc_id").type), pa.nulls(e, pa.bool_()), *[pa.nulls(e, x) for x in kinds[:6]]]
                yield pa.RecordBatch.from_arrays([*first, *[pa.array([a[i] for a in asked], x) for i, x in enumerate(kinds[6:])]], names=names)

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, h, n = None, np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for b in batches:
            for s, kind, x, y in zip(*[b.column(c).to_pylist() for c in ("shard", "kind", "a", "b")], strict=True):
                if s != shard:
                    shard, h, n = s, np.zeros(0, np.uint64), np.zeros(0, np.int64)
                if kind == COUNTS:
                    h, n = np.frombuffer(x, np.uint64), np.frombuffer(y, np.int64)
                    continue
                k = np.frombuffer(x, np.int64).reshape(-1, 2)
                e = len(y) // 12
                place, word = np.frombuffer(y[: 4 * e], np.uint32), np.frombuffer(y[4 * e :], np.uint64)
                at = np.minimum(np.searchsorted(h, word), max(0, len(h) - 1))
                c = np.where(h[at] == word, n[at], 0) if len(h) else np.zeros(e, np.int64)
                sums = np.bincount(place, np.log10(c + 0.5), minlength=len(k))
                hits = np.bincount(place, c > 0, minlength=len(k)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(k[:, 0].copy()), pa.array(k[:, 1].copy()), pa.array(sums), pa.array(hits)], names=["k1", "k2", "s", "c"])

    scored = saved(rows.mapInArrow(run, f"doc_id {id_type}, held_out boolean, k1 long, k2 long, n_tokens long, n_known long, base double, score double, shard int, rows binary, words binary"))
    asked = scored.where("shard is not null").select("shard", F.lit(ASK).alias("kind"), F.col("rows").alias("a"), F.col("words").alias("b"))
    both = counts.select("shard", "kind", "a", "b").union(asked).repartition("shard").sortWithinPartitions("shard", "kind")
    own = scored.where("shard is null")
    if model.filter is None:
        own = own.drop("score").join(far(rows.select("k1", "k2", "t"), replace(model, heavy=np.zeros(0, np.uint64), heavy_counts=np.zeros(0, np.int64)), made, shift), ["k1", "k2"])
    # each copy of a text asked for itself
    copies = own.groupBy("k1", "k2").agg(F.count("*").alias("copies"))
    answered = both.mapInArrow(answer, "k1 long, k2 long, s double, c long").groupBy("k1", "k2").agg(F.sum("s").alias("s"), F.sum("c").alias("c"))
    per = copies.join(answered, ["k1", "k2"]).select("k1", "k2", (F.col("s") / F.col("copies")).alias("s"), (F.col("c") / F.col("copies")).cast("long").alias("c"))
    zero = F.lit(0.0)
    return own.join(per, ["k1", "k2"], "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("n_known") + F.coalesce("c", F.lit(0))).alias("n_known"), F.lit(model.total).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("s", zero) - F.col("n_tokens") * F.lit(model.log_unit())).alias("base_score"), "score",
    )
