"""Helpers that several operators of this subpackage share: row keys, Arrow text buffers, and vectorised word hashes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

U = np.uint64
MASK64 = (1 << 64) - 1
#: ASCII white space that separates words in the shingle and language-model operators: space, and tab to carriage return.
SPACES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
#: Bytes of text handled at once by the vectorised code; bounds its temporaries, not what it covers.
BLOCK = 1 << 20
#: Keys of a filter that the driver takes in one piece.
FEW_KEYS = 1 << 16


def fresh(df: DataFrame, base: str) -> str:
    """A column name that ``df`` does not have, whatever the case."""
    have = {c.lower() for c in df.columns}
    while base.lower() in have:
        base += "_"
    return base


def checkpoint_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder, which all executors share. One of our own only in local mode; a cluster must name one."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        at = spark.conf.get("spark.checkpoint.dir", None)
        if not at and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        sc.setCheckpointDir(at or "/tmp/checkpoints")
    return sc.getCheckpointDir()


def saved(df: DataFrame) -> DataFrame:
    """``df`` computed once and kept in the session's checkpoint folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def key_columns(doc_id: Column, text: Column) -> tuple[Column, Column]:
    """Two 64-bit hashes that name a row by its id and text; equal rows share them, and so share every result."""
    return F.xxhash64(doc_id, text), F.xxhash64(text, F.lit("row"), doc_id)


def text_buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column and the offsets of its rows; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    col = pc.fill_null(col.cast(pa.large_binary()), b"")
    n = len(col)
    off = np.frombuffer(col.buffers()[1], dtype=np.int64)[col.offset : col.offset + n + 1] if n else np.zeros(1, np.int64)
    if n == 0 or off[-1] == off[0]:
        return np.zeros(0, np.uint8), np.zeros(n + 1, np.int64)
    data = np.frombuffer(col.buffers()[2], dtype=np.uint8)[off[0] : off[-1]]
    return data, off - off[0]


def text_batches(batches, size: int = 4 << 20, most: int = 10_000, column: str = "t"):
    """The rows of record batches again, in batches of about ``size`` bytes of their text column and at most so many rows."""
    for b in batches:
        _, off = text_buffers(b.column(column))
        at = 0
        while at < b.num_rows:
            to = min(at + most, max(at + 1, int(np.searchsorted(off, off[at] + size, "right")) - 1))
            yield b.slice(at, to - at)
            at = to


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values (public splitmix64 constants)."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _coefficients(n: int) -> np.ndarray:
    return mix((np.arange(1, n + 1, dtype=np.uint64)) * U(0x9E3779B97F4A7C15)) | U(1)


_COEF = _coefficients(1 << 12)


def coefficients(n: int) -> np.ndarray:
    """Odd pseudo-random multipliers by position, the same in every process."""
    global _COEF
    if n > len(_COEF):
        _COEF = _coefficients(1 << int(n - 1).bit_length())
    return _COEF


def byte_table(delimiters) -> np.ndarray:
    """True for bytes that belong to words."""
    t = np.ones(256, bool)
    t[list(delimiters)] = False
    return t


LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 0x20
WORD_BYTES = byte_table(SPACES)


def word_hashes(data: np.ndarray, offsets: np.ndarray, is_word: np.ndarray = WORD_BYTES) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words (A-Z lowered) of all rows in order, and for each row where its words begin in them.

    A word is hashed by a sum of its bytes times multipliers of their positions, finalised with its length. Works in
    blocks cut at row or word ends, so temporaries stay near ``BLOCK`` times a constant unless one word is longer.
    """
    n = len(data)
    out: list[np.ndarray] = []
    firsts: list[np.ndarray] = []
    at = 0
    while at < n:
        end = min(n, at + BLOCK)
        while end < n:
            row = offsets[np.searchsorted(offsets, end)]  # the next row's start, a safe cut
            gaps = np.flatnonzero(~is_word[data[end : min(n, end + 4096)]])
            cut = end + int(gaps[0]) if len(gaps) else min(n, end + 4096)
            if row <= cut:
                end = int(row)
                break
            end = cut
            if len(gaps):
                break
        part = LOWER[data[at:end]]
        inside = is_word[part]
        begins = inside.copy()
        begins[1:] &= ~inside[:-1]
        lo, hi = np.searchsorted(offsets, (at, end))
        rows = offsets[lo:hi] - at
        rows = rows[rows < end - at]
        begins[rows] = inside[rows]
        starts = np.flatnonzero(begins)
        if len(starts):
            letters = part[inside].astype(np.uint64)
            first = np.cumsum(inside)[starts] - 1
            lens = np.diff(np.append(first, len(letters)))
            place = np.arange(len(letters)) - np.repeat(first, lens)
            sums = np.add.reduceat((letters + U(1)) * coefficients(int(lens.max()))[place], first)
            out.append(mix(sums + lens.astype(np.uint64) * U(0xD6E8FEB86659FD93)))
            firsts.append(starts + at)
        at = end
    if not out:
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    where = np.concatenate(firsts)
    return np.concatenate(out), np.searchsorted(where, offsets)


def hash_one(word: bytes) -> int:
    """The hash that ``word_hashes`` gives one word; for tests and fixed symbols."""
    h, _ = word_hashes(np.frombuffer(word, np.uint8), np.array([0, len(word)]), np.ones(256, bool))
    return int(h[0])


def as_long(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


class Bloom:
    """A filter of 64-bit keys of bounded size: what it rejects is not in the set, what it passes may not be."""

    BLOCKS, PROBES = 256, 4

    def __init__(self, bits: int, words: np.ndarray) -> None:
        self.bits, self.words = bits, words  # bits: of each block

    @staticmethod
    def places(keys: np.ndarray, bits: int) -> tuple[np.ndarray, list[np.ndarray]]:
        h = mix(keys.view(np.uint64) ^ U(0xA5A5_5A5A_0F0F_F0F0))
        step, at = (mix(h) | U(1)), h
        return (h >> U(56)).astype(np.int64), [((at + step * U(j)) & U(bits - 1)).astype(np.int64) for j in range(Bloom.PROBES)]

    def contains(self, keys: np.ndarray) -> np.ndarray:
        block, probes = self.places(keys, self.bits)
        out = np.ones(len(keys), bool)
        base = block * self.bits
        for p in probes:
            at = base + p
            out &= (self.words[at >> 3] >> (at & 7).astype(np.uint8)) & np.uint8(1) != 0
        return out


def bloom(keys: DataFrame, most_bits: int = 1 << 27) -> Bloom:
    """Of the one long column of ``keys``: 16 bits a key up to ``most_bits`` in all (16 MB), whatever the number of keys.

    Beyond that bound it passes more of what is not in the set, which costs time and never results.
    """
    n = keys.count()
    bits = max(64, min(most_bits, 1 << max(1, 16 * n).bit_length()) // Bloom.BLOCKS)
    if n <= FEW_KEYS:  # a bounded number of keys: set here, without another shuffle
        out = np.zeros(Bloom.BLOCKS * (bits // 8), np.uint8)
        if n:
            block, probes = Bloom.places(np.array([r[0] for r in keys.where(F.col(keys.columns[0]).isNotNull()).collect()], np.int64), bits)
            for p in probes:
                np.bitwise_or.at(out, (block * bits + p) >> 3, np.uint8(1) << (p & 7).astype(np.uint8))
        return Bloom(bits, out)
    name = keys.columns[0]
    spread = keys.select(F.col(name).alias("key"))

    def run(batches):
        held: dict[int, np.ndarray] = {}
        for b in batches:
            k = np.ascontiguousarray(b.column("key").to_numpy(zero_copy_only=False)).astype(np.int64)
            block, probes = Bloom.places(k, bits)
            for one in np.unique(block):
                own = held.setdefault(int(one), np.zeros(bits // 8, np.uint8))
                mine = block == one
                for p in probes:
                    np.bitwise_or.at(own, p[mine] >> 3, np.uint8(1) << (p[mine] & 7).astype(np.uint8))
        for block, own in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([block]), pa.array([own.tobytes()], pa.binary())], names=["block", "bits"])

    # the block is the top byte of a mixed hash, which only Python computes; so rows are marked, then gathered by block
    def mark(batches):
        for b in batches:
            k = np.ascontiguousarray(b.column("key").to_numpy(zero_copy_only=False)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(Bloom.places(k, bits)[0]), pa.array(k)], names=["block", "key"])

    out = np.zeros(Bloom.BLOCKS * (bits // 8), np.uint8)
    for r in spread.mapInArrow(mark, "block long, key long").repartition("block").mapInArrow(run, "block long, bits binary").toLocalIterator():
        at = r["block"] * (bits // 8)
        out[at : at + bits // 8] |= np.frombuffer(r["bits"], np.uint8)
    return Bloom(bits, out)
