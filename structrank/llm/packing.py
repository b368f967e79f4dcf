"""Best-fit packing of documents into sequences of several permitted lengths.

Best-fit decreasing sees nothing of an item but its length, so the plan is made on the histogram of lengths: at most as
many rows as the greatest permitted length, however large the corpus. Bins of like state are handled together as runs of
consecutive bin numbers, so the plan is bounded the same way; it is broadcast, and each item finds its bin from its
length and its rank among the items of that length. The whole corpus is packed as one, on any number of machines.
"""

from __future__ import annotations

import heapq
from bisect import bisect_left, insort
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.llm.common import saved

CAPACITIES = (512, 1024, 2048, 4096)
#: Greatest permitted length; bounds the histogram and the plan.
MOST = 1 << 20
#: Items that one task ranks.
SHARD = 100_000


def cost(capacity: int, fixed: float = 64.0) -> float:
    """Of a bin: its length and a fixed share for each sequence."""
    return capacity + fixed


@dataclass
class Plan:
    """Arrays. Placements by length, then first rank: items of ``length`` with ranks from ``rank`` on go to bins from ``bin`` on, at ``at``.
    Bins by first number: ``first``, ``used`` and ``capacity`` after downsizing. Both lists end where the next entry begins."""

    length: np.ndarray
    rank: np.ndarray
    bin: np.ndarray
    at: np.ndarray
    first: np.ndarray
    used: np.ndarray
    capacity: np.ndarray
    opened: str
    cost: float


def _pack(hist: list[tuple[int, int]], opens: dict[int, int]) -> tuple[list[tuple[int, int, int, int]], list[tuple[int, int, int]]]:
    """Best-fit decreasing on counts: (length, first rank, first bin, place), and (first bin, number, used)."""
    room: list[int] = []  # sorted distinct free space of open bins
    runs: dict[int, list[tuple[int, int, int]]] = {}  # free -> heap of (first bin, number, used)
    put: list[tuple[int, int, int, int]] = []
    bins = 0

    def add(free: int, run: tuple[int, int, int]) -> None:
        if free not in runs:
            runs[free] = []
            insort(room, free)
        heapq.heappush(runs[free], run)

    for length, count in hist:  # longest first
        rank = 0
        while count:
            k = bisect_left(room, length)
            if k == len(room):  # nothing fits: open bins of the chosen size, as many items each as fit them
                size = opens[length]
                each = size // length
                full, rest = divmod(count, each)
                for number, filled in ((full, each), (1 if rest else 0, rest)):
                    if number:
                        for j in range(filled):
                            put.append((length, rank, bins, j * length))
                            rank += number
                        add(size - filled * length, (bins, number, filled * length))
                        bins += number
                count = 0
                continue
            free = room[k]
            first, number, used = heapq.heappop(runs[free])
            if not runs[free]:
                del runs[free], room[k]
            # after one item a bin still fits best for the next equal item, until it is full for this length
            each = free // length
            whole = min(number, count // each)
            if whole:
                for j in range(each):
                    put.append((length, rank, first, used + j * length))
                    rank += whole
                count -= whole * each
                add(free - each * length, (first, whole, used + each * length))
            if whole < number:
                if count:  # fewer items than one bin holds
                    for j in range(count):
                        put.append((length, rank, first + whole, used + j * length))
                        rank += 1
                    add(free - count * length, (first + whole, 1, used + count * length))
                    count, whole = 0, whole + 1
                if whole < number:
                    add(free, (first + whole, number - whole, used))
    return put, [run for heap in runs.values() for run in heap]


def plan(histogram: dict[int, int], capacities: tuple[int, ...] = CAPACITIES, fixed: float = 64.0) -> Plan:
    """The cheapest plan among the ways to open bins: always the size with the least cost a token that fits, or always one given size
    (or the next that fits). Each bin is then downsized to the cheapest permitted length that holds what is in it."""
    sizes = sorted(set(capacities))
    if not sizes or sizes[0] < 1 or sizes[-1] > MOST:
        raise ValueError(f"capacities must be from 1 to {MOST}")
    if any(n < 1 or n > sizes[-1] for n in histogram):
        raise ValueError("an item is empty or longer than the greatest capacity")
    hist = sorted(((n, c) for n, c in histogram.items() if c), reverse=True)
    ways = {"least cost a token": {n: min((s for s in sizes if s >= n), key=lambda s: (cost(s, fixed) / s, -s)) for n, _ in hist}}
    ways["least cost an item"] = {n: min((s for s in sizes if s >= n), key=lambda s: (cost(s, fixed) / (s // n), -s)) for n, _ in hist}
    ways |= {f"{size} first": {n: min(s for s in sizes if s >= max(n, size)) for n, _ in hist} for size in sizes}
    best: Plan | None = None
    for name, opens in ways.items():
        put, bins = _pack(hist, opens)
        bins.sort()
        caps = [min((s for s in sizes if s >= used), key=lambda s: cost(s, fixed)) for _, _, used in bins]
        total = sum(number * cost(c, fixed) for (_, number, _), c in zip(bins, caps, strict=True))
        if best is None or total < best.cost:
            put.sort()
            p, b = np.array(put, np.int64).reshape(-1, 4), np.array(bins, np.int64).reshape(-1, 3)
            best = Plan(p[:, 0], p[:, 1], p[:, 2], p[:, 3], b[:, 0], b[:, 2], np.array(caps, np.int64), name, total)
    return best


def n_tokens(text: Column) -> Column:
    """Words between ASCII white space, and an end token."""
    return (F.regexp_count(F.coalesce(text, F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")) + 1).cast("long")


def pack(docs: DataFrame, capacities: tuple[int, ...] = CAPACITIES, fixed: float = 64.0, length: Column | None = None) -> DataFrame:
    """(doc_id, piece, first_token, n_tokens, bin_id, bin_at, bin_used, bin_capacity): every token of every row in one bin.

    A row longer than the greatest capacity is cut into full pieces and a rest. Null and empty texts hold one token (the
    end); repeated rows are packed each for itself; a null doc_id is kept. Which of several like items stands in which
    of their like bins follows doc_id and piece.
    """
    top, spark = max(capacities), docs.sparkSession
    sized = docs.select("doc_id", (n_tokens(F.col("text")) if length is None else length.cast("long")).alias("n")).where("n > 0")
    pieces = sized.select("doc_id", "n", F.explode(F.sequence(F.lit(0), F.floor((F.col("n") - 1) / top).cast("int"))).alias("piece"))
    pieces = pieces.select("doc_id", "piece", (F.col("piece").cast("long") * top).alias("first_token"), F.least(F.lit(top), F.col("n") - F.col("piece").cast("long") * top).cast("int").alias("n_tokens"))
    pieces = saved(pieces)
    total = pieces.count()
    shards = -(-total // SHARD)
    pieces = pieces.withColumn("shard", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(max(1, shards))).cast("int"))
    per = pieces.groupBy("n_tokens", "shard").agg(F.count("*").alias("c"))
    made = plan({r["n_tokens"]: r["c"] for r in per.groupBy("n_tokens").agg(F.sum("c").alias("c")).toLocalIterator()}, tuple(capacities), fixed)  # at most ``top`` rows
    shared = spark.sparkContext.broadcast(made)
    before = Window.partitionBy("n_tokens").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    starts = per.select("n_tokens", "shard", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("base"))
    own = Window.partitionBy("n_tokens", "shard").orderBy("doc_id", "piece")
    ranked = pieces.withColumn("r", F.row_number().over(own)).join(starts, ["n_tokens", "shard"]).select("doc_id", "piece", "first_token", "n_tokens", (F.col("base") + F.col("r") - 1).alias("rank"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p: Plan = shared.value
        wide = np.int64(1) << 40  # ranks stay far below
        order = p.length * wide + p.rank
        for b in batches:
            n, r = b.column("n_tokens").to_numpy().astype(np.int64), b.column("rank").to_numpy()
            k = np.searchsorted(order, n * wide + r, side="right") - 1
            bin_ = p.bin[k] + r - p.rank[k]
            g = np.searchsorted(p.first, bin_, side="right") - 1
            cols = [*[b.column(c) for c in ("doc_id", "piece", "first_token")], pa.array(n), pa.array(bin_), pa.array(p.at[k]), pa.array(p.used[g]), pa.array(p.capacity[g])]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "piece", "first_token", "n_tokens", "bin_id", "bin_at", "bin_used", "bin_capacity"])

    return ranked.mapInArrow(place, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, piece int, first_token long, n_tokens long, bin_id long, bin_at long, bin_used long, bin_capacity long")
