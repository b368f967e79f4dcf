"""Language identification: multinomial naive Bayes over hashed character n-grams.

Training counts are made where the rows are and summed by (language, bucket); the matrix of log probabilities (buckets x
languages, a size fixed by two parameters) is broadcast, and rows are scored in numpy by gathering the matrix rows of
their n-grams and summing them. Map-only but for the counts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from structrank.llm.common import fresh, text_batches

ORDERS = (1, 2, 3)
#: Start positions handled at once; longer texts are cut into overlapping segments that lose no n-gram.
SEGMENT = 1 << 17
UNKNOWN = "und"
#: A language's floor is so far below what its n-grams give on average, in deviations of one; a text's n-grams, which are few
#: and not independent, get so much more room over the root of their number.
BELOW, SPREAD = 2.0, 8.0
_LETTER: np.ndarray | None = None


def _letters() -> np.ndarray:
    global _LETTER
    if _LETTER is None:
        _LETTER = np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)
    return _LETTER


def _points(text: str | None) -> tuple[np.ndarray, bool]:
    """Lowered code points, all but letters as spaces, with a space at each end; whether there is a letter."""
    if not text:
        return np.zeros(0, np.uint32), False
    cps = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    keep = _letters()[cps]
    out = np.full(len(cps) + 2, 32, np.uint32)
    out[1:-1] = np.where(keep, cps, np.uint32(32))
    return out, bool(keep.any())


def _buckets(cat: np.ndarray, order: int, bits: int) -> np.ndarray:
    """Bucket of the n-gram that starts at each place; places too near the end are garbage and not used."""
    h = cat * np.uint32(0x9E3779B1) + np.uint32(order * 0x85EBCA6B & 0xFFFFFFFF)
    for k in range(1, order):
        h = (h ^ (h >> np.uint32(15))) * np.uint32(0x2C1B3C6D)
        h[:-k] += cat[k:] * np.uint32(0x297A2D39)
    h = (h ^ (h >> np.uint32(16))) * np.uint32(0x7FEB352D)
    return (h ^ (h >> np.uint32(15))) >> np.uint32(32 - bits)


def _segments(texts: list[str | None]) -> Iterator[tuple[np.ndarray, list[tuple[int, int, int]]]]:
    """Concatenated code points, and (row, offset, length) of each segment in them; segments of a row overlap by two."""
    parts: list[np.ndarray] = []
    marks: list[tuple[int, int, int]] = []
    size = 0
    for row, text in enumerate(texts):
        p, any_letter = _points(text)
        if not any_letter:
            continue
        for a in range(0, len(p), SEGMENT):
            s = p[a : a + SEGMENT + max(ORDERS) - 1]
            if a and len(s) < 2:  # held by the segment before
                s = p[a:]
            marks.append((row, size, len(s)))
            parts.append(s)
            size += len(s)
            if size >= SEGMENT:
                yield np.concatenate(parts), marks
                parts, marks, size = [], [], 0
    if marks:
        yield np.concatenate(parts), marks


def _starts(marks: list[tuple[int, int, int]], order: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """row, first and end start position of each segment that has n-grams of this order."""
    m = np.array(marks)
    n = np.minimum(SEGMENT, m[:, 2] - order + 1)
    ok = n > 0
    return m[ok, 0], m[ok, 1], m[ok, 1] + n[ok]


def _span_index(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    n = b - a
    return np.repeat(a - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())


@dataclass
class Model:
    langs: list[str]
    logp: np.ndarray  # buckets of all orders x languages
    prior: np.ndarray
    bits: int
    evidence: int
    floor: np.ndarray  # familiarity below which a text is strange to each language

    def strange(self, texts: list[str | None], names: list[str]) -> np.ndarray:
        """Whether the n-grams of the highest order of each text are rarer in its language than those of labelled texts."""
        fit_, n = self.familiarity(texts, names)
        floor = np.array([self.floor[self.langs.index(x)] if x in self.langs else 0.0 for x in names])
        return fit_ < floor - SPREAD / np.sqrt(np.maximum(n, 1))

    def familiarity(self, texts: list[str | None], names: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Mean log probability, in the named language, of each text's n-grams of the highest order, and their number."""
        place = {x: i for i, x in enumerate(self.langs)}
        of = np.array([place.get(x, -1) for x in names], np.int64)
        total, count, o = np.zeros(len(texts)), np.zeros(len(texts)), ORDERS[-1]
        for cat, marks in _segments([t if k >= 0 else None for t, k in zip(texts, of, strict=True)]):
            rows, a, b = _starts(marks, o)
            if not len(rows):
                continue
            got = self.logp[(o - ORDERS[0] << self.bits) + _buckets(cat, o, self.bits)[_span_index(a, b)], np.repeat(of[rows], b - a)]
            first = np.concatenate([[0], np.cumsum(b - a)[:-1]])
            np.add.at(total, rows, np.add.reduceat(got, first, dtype=np.float64))
            np.add.at(count, rows, b - a)
        return total / np.maximum(count, 1), count

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        names, scores = [UNKNOWN] * len(texts), [0.0] * len(texts)
        if not self.langs:
            return names, scores
        total, count = np.zeros((len(texts), len(self.langs))), np.zeros(len(texts))
        for cat, marks in _segments(texts):
            for o in ORDERS:
                rows, a, b = _starts(marks, o)
                if not len(rows):
                    continue
                at = _span_index(a, b)
                got = self.logp[(o - ORDERS[0]) << self.bits :][_buckets(cat, o, self.bits)[at]]
                first = np.concatenate([[0], np.cumsum(b - a)[:-1]])
                np.add.at(total, rows, np.add.reduceat(got, first, axis=0, dtype=np.float64))
                np.add.at(count, rows, b - a)
        for i in np.flatnonzero(count):
            z = self.prior + total[i] * min(1.0, self.evidence / count[i])
            e = np.exp(z - z.max())
            k = int(np.argmax(total[i] + self.prior))
            names[i], scores[i] = self.langs[k], float(e[k] / e.sum())
        return names, scores


def is_held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string")), F.lit(4)) == 2, F.lit(False))


def fit(docs: DataFrame, bits: int = 15, max_train: int = 200_000, max_langs: int = 256, evidence: int = 200, alpha: float = 0.1) -> Model:
    """Learns from text and lang of rows that are not held out; rows without either, and texts without letters, teach nothing. From an
    empty table comes a model that knows no language. Repeated rows count as often as they occur, a null doc_id as a training row.

    ``max_train``: bound of labelled rows learned from; with more, a hash of doc_id picks that many of them. Buckets:
    ``2**bits`` for each n-gram order. ``evidence``: n-grams that count in full towards a score. ``max_langs``: an error beyond.
    """
    rows = docs.select(F.col("doc_id").alias("d"), F.col("text").alias("t"), F.col("lang").alias("l")).where(~is_held_out(F.col("d")) & F.col("l").isNotNull() & F.col("t").isNotNull())
    by = {r["l"]: r["n"] for r in rows.groupBy("l").agg(F.count("*").alias("n")).orderBy("l").limit(max_langs + 1).collect()}
    if len(by) > max_langs:
        raise ValueError(f"more than {max_langs} languages")
    langs, n = sorted(by), sum(by.values())
    if n > max_train:
        rows = rows.where(F.pmod(F.xxhash64("d"), F.lit(1 << 20)) < int((1 << 20) * max_train / n))
    width, place = len(ORDERS) << bits, {x: i for i, x in enumerate(langs)}

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros(width * len(langs), np.int64)
        for b in text_batches(batches):
            texts, of = b.column("t").to_pylist(), np.array([place[x] for x in b.column("l").to_pylist()], np.int64)
            for cat, marks in _segments(texts):
                for o in ORDERS:
                    r, a, e = _starts(marks, o)
                    at = _span_index(a, e)
                    k = _buckets(cat, o, bits)[at].astype(np.int64) + ((o - ORDERS[0]) << bits) + np.repeat(of[r] * width, e - a)
                    sums += np.bincount(k, minlength=len(sums))
        hit = np.flatnonzero(sums)
        yield pa.RecordBatch.from_arrays([pa.array(hit), pa.array(sums[hit])], names=["k", "n"])

    counts = np.zeros(width * len(langs))
    if langs:
        for r in rows.select("t", "l").mapInArrow(count, "k long, n long").groupBy("k").agg(F.sum("n").alias("n")).toLocalIterator():  # at most width x languages
            counts[r["k"]] = r["n"]
    m = counts.reshape(len(langs), len(ORDERS), 1 << bits) if langs else counts.reshape(0, len(ORDERS), 1 << bits)
    p = np.log(m + alpha) - np.log((m + alpha).sum(axis=2, keepdims=True))
    prior = np.log(np.array([by[x] for x in langs]) / max(1, n)) if langs else np.zeros(0)
    # mean and deviation of an n-gram's log probability under its own language
    own = p[:, -1]
    mean = (np.exp(own) * own).sum(axis=1)
    floor = mean - BELOW * np.sqrt((np.exp(own) * (own - mean[:, None]) ** 2).sum(axis=1))
    return Model(langs, np.ascontiguousarray(p.reshape(len(langs), width).T.astype(np.float32)), prior, bits, evidence, floor)


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, held_out, lang_pred, score). Null texts and texts without letters: ``und``, score 0. Equal texts, equal results."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in text_batches(batches):
            names, scores = shared.value.predict(b.column("t").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("held_out"), pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select(F.col("doc_id"), is_held_out(F.col("doc_id")).alias("held_out"), F.col("text").alias("t"))
    return rows.mapInArrow(score, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, held_out boolean, lang_pred string, score double")


def keep(docs: DataFrame, model: Model, least: float = 0.25, allowed: tuple[str, ...] | None = None) -> DataFrame:
    """The rows of ``docs`` whose language is known with a score of ``least`` or more (and among ``allowed``), and whose n-grams are
    not strange to it, all columns as they are. The score alone can not be under 1 / languages. Null, empty and letterless texts go;
    repeated rows share their fate, null ids do not matter, and a model without languages keeps nothing."""
    shared, flag = docs.sparkSession.sparkContext.broadcast(model), fresh(docs, "__kept")

    @F.arrow_udf("boolean")
    def ok(texts: pa.Array) -> pa.Array:
        texts = texts.to_pylist()
        names, scores = shared.value.predict(texts)
        odd = shared.value.strange(texts, names)
        return pa.array([bool(n != UNKNOWN and s >= least and (allowed is None or n in allowed) and not x) for n, s, x in zip(names, scores, odd, strict=True)], pa.bool_())

    return docs.withColumn(flag, ok(F.col("text"))).where(F.col(flag)).drop(flag)
