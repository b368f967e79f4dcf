"""N-gram Jaccard join by prefix trees.

Shingle sets are put in one global order, rare shingles first (an exact count is not needed for that: counts of all rows
go into a sketch of fixed size, and any order that all rows share is right). Two sets that are similar enough share at
least ``SHARED`` of the first shingles of each, which finds candidates. Candidates are joined in prefix trees: the sets
that may be similar to one set are stored in a trie, the set walks it once and sets with a common beginning share the
work, and a subtree is left as soon as what remains on either side cannot reach the overlap asked for.

All pairs of a group of like texts are never made. Exact copies of a set are one class. In each group of a shared shingle
all members are first linked to the one that has the shingle first, the least edited, if they are similar to it (one candidate a member, in as many
stars as a frequent shingle has salts). Components that still share a group's shingles are then joined as wholes: the larger
one stands in tries, the sets of the smaller one walk them until a link is found. In a group of more than ``CROWDED``
components they are not paired either: all of its sets stand in tries, and each one walks them for links to other components.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structrank.llm.common import U, as_long, bloom, fresh, mix, saved, text_batches, text_buffers, word_hashes
from structrank.llm.components import components

#: Counters of the sketch, and the parts in which they are summed.
SLOTS, PARTS = 1 << 20, 256
#: Shingles that a candidate pair shares among its first ones (fewer where sets are smaller than that).
SHARED = 3
#: Rows of one shingle in one star; a more frequent shingle gets several, salted by document.
STAR = 20_000
#: Sets in one trie, about.
CHUNK = 512
#: Components of one shingle's group that are paired; more of them meet in the group's tries.
CROWDED = 200
_MULT = mix(np.arange(1, 65, dtype=np.uint64) * U(0xC2B2AE3D27D4EB4F)) | U(1)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, words: int) -> Iterator[np.ndarray]:
    """For each row its distinct shingles' 64-bit hashes, sorted; fewer words make one shingle, no words none."""
    h, first = word_hashes(data, offsets)
    whole = np.zeros(0, np.uint64)
    if len(h) >= words:
        s = np.zeros(len(h) - words + 1, np.uint64)
        for k in range(words):
            s = mix(s * U(5) + h[k : len(h) - words + 1 + k] * _MULT[k])
        whole = s
    for a, b in zip(first[:-1], first[1:], strict=True):
        if b - a >= words:
            yield np.unique(whole[a : b - words + 1])
        elif b > a:
            s = np.zeros(1, np.uint64)
            for k in range(b - a):
                s = mix(s * U(5) + h[a + k : a + k + 1] * _MULT[k])
            yield mix(s + U(int(b - a)))
        else:
            yield np.zeros(0, np.uint64)


def _sketch(docs: DataFrame, words: int) -> np.ndarray:
    """Counters of all rows' shingles (of each row once), summed by part where they are made and then across tasks."""
    width = SLOTS // PARTS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros(SLOTS, np.int64)
        for b in text_batches(batches):
            sets = [s & U(SLOTS - 1) for s in shingle_sets(*text_buffers(b.column("t")), words)]
            if sets:
                sums += np.bincount(np.concatenate(sets).astype(np.int64), minlength=SLOTS)
        full = [k for k in range(PARTS) if sums[k * width : (k + 1) * width].any()]
        yield pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array([sums[k * width : (k + 1) * width].astype(np.uint32).tobytes() for k in full], pa.binary())], names=["part", "n"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for b in batches:
            for part, n in zip(b.column("part").to_pylist(), b.column("n").to_pylist(), strict=True):
                held[part] = held.get(part, 0) + np.frombuffer(n, np.uint32).astype(np.int64)
        for part, n in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([n.tobytes()], pa.binary())], names=["part", "n"])

    out = np.zeros(SLOTS, np.int64)
    kind = "part int, n binary"
    for r in docs.select(F.col("text").alias("t")).mapInArrow(count, kind).repartition("part").mapInArrow(add, kind).toLocalIterator():  # PARTS rows
        out[r["part"] * width : (r["part"] + 1) * width] += np.frombuffer(r["n"], np.int64)
    return out


def _levels(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """By counter: its place in the order (a byte that grows with the logarithm), and the salts of its shingles."""
    mean = counts.mean()
    level = np.minimum(255, 4 * np.log2(np.maximum(counts, 1))).astype(np.uint8)
    salts = (1 + np.maximum(0, counts - 4 * mean) // STAR).astype(np.int32)
    return level, salts


def ordered(s: np.ndarray, level: np.ndarray) -> np.ndarray:
    """A set as sorted 64-bit keys in the global order: the level, then 56 bits of the hash."""
    return np.sort((level[(s & U(SLOTS - 1)).astype(np.int64)].astype(np.uint64) << U(56)) | (s & U((1 << 56) - 1)))


def least_overlap(n: np.ndarray | int, percent: int):
    """Shingles that any set similar to one of n shares with it."""
    return -(-percent * n // 100)


class _Node:
    __slots__ = ("below", "ends", "longest", "rest", "seg", "shortest")

    def __init__(self, seg: np.ndarray) -> None:
        self.seg, self.below, self.ends = seg, {}, []
        self.shortest, self.longest, self.rest = 1 << 62, 0, 0


class PrefixTree:
    """Sets in a common order, stored by their beginnings; runs without a branch are one node."""

    def __init__(self) -> None:
        self.root = _Node(np.zeros(0, np.uint64))

    def add(self, key, s: np.ndarray) -> None:
        node, at, n = self.root, 0, len(s)
        while True:
            node.shortest, node.longest, node.rest = min(node.shortest, n), max(node.longest, n), max(node.rest, n - at)
            if at == n:
                node.ends.append((key, n))
                return
            child = node.below.get(int(s[at]))
            if child is None:
                child = node.below[int(s[at])] = _Node(s[at:])
                child.shortest = child.longest = n
                child.ends.append((key, n))
                return
            m = min(len(child.seg), n - at)
            differ = np.flatnonzero(child.seg[:m] != s[at : at + m])
            k = int(differ[0]) if len(differ) else m
            if k < len(child.seg):  # split the run
                upper = _Node(child.seg[:k])
                upper.shortest, upper.longest, upper.rest = child.shortest, child.longest, child.rest + len(child.seg) - k
                child.seg = child.seg[k:]
                upper.below[int(child.seg[0])] = child
                node.below[int(s[at])] = upper
                child = upper
            node, at = child, at + k

    def similar(self, x: np.ndarray, percent: int, first: bool = False, skip=None) -> list[tuple[object, int, int]]:
        """(key, size, overlap) of each stored set whose Jaccard similarity to ``x`` is ``percent`` or more, or of the first found;
        keys that ``skip`` holds true are passed over."""
        out, nx = [], len(x)
        stack = [(child, 0, 0) for child in self.root.below.values()]
        while stack:
            node, got, used = stack.pop()
            at = np.searchsorted(x, node.seg)
            got += int((x[np.minimum(at, nx - 1)] == node.seg).sum()) if nx else 0
            used = int(np.searchsorted(x, node.seg[-1], side="right"))
            for key, n in node.ends:
                if (100 + percent) * got >= percent * (nx + n) and not (skip and skip(key)):
                    out.append((key, n, got))
                    if first:
                        return out
            if node.below and (100 + percent) * (got + min(nx - used, node.rest)) >= percent * (nx + node.shortest):
                stack += [(child, got, used) for child in node.below.values()]
        return out


def _could(n1: Column, p1: Column, n2: Column, p2: Column, percent: int) -> Column:
    """If p1 and p2 (from 0) are the first places of a shared shingle in sets of n1 and n2: whether they can be similar."""
    return (100 * F.least(n1, n2) >= percent * F.greatest(n1, n2)) & ((100 + percent) * (F.least(n1 - p1, n2 - p2)) >= percent * (n1 + n2))


class Join:
    """The steps of one join; ``run`` has the order."""

    def __init__(self, docs: DataFrame, words: int, percent: int) -> None:
        if not 50 < percent <= 100:
            raise ValueError("percent must be over 50, at most 100")
        self.words, self.percent = words, percent
        k1, k2 = F.xxhash64("text"), F.xxhash64(F.lit("text"), F.col("text"))
        self.docs = docs.select(F.col("doc_id").cast("long").alias("d"), k1.alias("k1"), k2.alias("k2"), F.col("text").alias("t"))
        self.level, self.salts = _levels(_sketch(self.docs.select(F.col("t").alias("text")), words))
        self.shared = docs.sparkSession.sparkContext.broadcast((self.level, self.salts))

    def rows(self) -> DataFrame:
        """(d, k1, k2, n, c1, c2, head, hot): each row's text by two hashes, set size, its set's 128-bit name, and the first shingles with their salts."""
        words, percent, shared = self.words, self.percent, self.shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            level, salts = shared.value
            for b in text_batches(batches):
                n, c1, c2, heads, hots = [], [], [], [], []
                for s in shingle_sets(*text_buffers(b.column("t")), words):
                    o, m = ordered(s, level), len(s)
                    n.append(m)
                    c1.append(int(as_long(np.array([s.sum(dtype=np.uint64)]))[0]))
                    c2.append(int(as_long(np.bitwise_xor.reduce(mix(s + U(m))).reshape(1))[0]) if m else 0)
                    a = least_overlap(m, percent)
                    head = o[: m - a + min(SHARED, a)]
                    heads.append(as_long(head))
                    hots.append(salts[(head & U(SLOTS - 1)).astype(np.int64)])
                offs = pa.array(np.concatenate([[0], np.cumsum([len(x) for x in heads])]).astype(np.int32))
                flat = lambda xs, kind: pa.ListArray.from_arrays(offs, pa.array(np.concatenate(xs) if xs else np.zeros(0), kind))
                yield pa.RecordBatch.from_arrays([b.column("d"), b.column("k1"), b.column("k2"), pa.array(n, pa.int64()), pa.array(c1, pa.int64()), pa.array(c2, pa.int64()), flat(heads, pa.int64()), flat(hots, pa.int32())], names=["d", "k1", "k2", "n", "c1", "c2", "head", "hot"])

        return self.docs.mapInArrow(run, "d long, k1 long, k2 long, n long, c1 long, c2 long, head array<long>, hot array<int>")

    def sets(self, wanted: DataFrame) -> DataFrame:
        """(d, n, s) of the documents in ``wanted`` (one column): read again, only they leave the scan."""
        words, level, flt = self.words, self.shared, self.docs.sparkSession.sparkContext.broadcast(bloom(wanted))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                d = b.column("d")
                mask = flt.value.contains(np.ascontiguousarray(d.fill_null(0).to_numpy(zero_copy_only=False)).astype(np.int64)) & d.is_valid().to_numpy(zero_copy_only=False)
                for part in text_batches([b.filter(pa.array(mask))]):
                    got = [ordered(s, level.value[0]) for s in shingle_sets(*text_buffers(part.column("t")), words)]
                    yield pa.RecordBatch.from_arrays([part.column("d"), pa.array([len(s) for s in got], pa.int64()), pa.array([s.tobytes() for s in got], pa.binary())], names=["d", "n", "s"])

        return self.docs.mapInArrow(run, "d long, n long, s binary").where("n > 0").join(wanted.select(F.col(wanted.columns[0]).alias("d")), "d", "left_semi").dropDuplicates(["d", "s"])

    def verify(self, members: DataFrame, probes: DataFrame, first: bool) -> DataFrame:
        """(a, b): each probe that is similar to a member of its key, with that member; only one of them with ``first``.

        members(key, d), probes(key, label, d). A key's members stand in tries of about ``CHUNK`` sets each; every probe of the
        key walks them. What leaves the tasks is links, and with ``first`` one for each label and trie. Members that have a label
        too are linked to probes of smaller labels only, once for each two labels and trie.
        """
        apart = "label" in members.columns
        percent = self.percent
        members, probes = saved(members.distinct()), saved(probes.distinct())
        held = saved(self.sets(members.select("d").union(probes.select("d")).distinct()))
        sizes = members.groupBy("key").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias("chunks"))
        stored = members.join(sizes, "key").select("key", F.pmod(F.xxhash64("d"), F.col("chunks")).cast("int").alias("chunk"), F.lit(0).alias("role"), (F.col("label") if apart else F.lit(0)).cast("long").alias("label"), "d")
        asking = probes.join(sizes, "key").select("key", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"), F.lit(1).alias("role"), "label", "d")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            key, tree, linked = None, PrefixTree(), set()
            for batch in text_batches(batches, column="s"):
                found = []
                for k, chunk, role, label, d, raw in zip(*[batch.column(c).to_pylist() for c in ("key", "chunk", "role", "label", "d", "s")], strict=True):
                    if (k, chunk) != key:
                        key, tree, linked = (k, chunk), PrefixTree(), set()
                    s = np.frombuffer(raw, np.uint64)
                    if role == 0:
                        tree.add((d, label), s)
                    elif apart:
                        for (b, other), _, _ in tree.similar(s, percent, skip=lambda x, own=label, done=linked: x[1] <= own or (own, x[1]) in done):
                            if (label, other) not in linked:
                                linked.add((label, other))
                                found.append((d, b))
                    elif not first or label not in linked:
                        hit = tree.similar(s, percent, first)
                        found += [(d, b) for (b, _), _, _ in hit]
                        if hit:
                            linked.add(label)
                yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], pa.int64()) for i in (0, 1)], names=["a", "b"])

        rows = stored.union(asking).join(held, "d").select("key", "chunk", "role", "label", "d", "s")
        return rows.repartition("key", "chunk").sortWithinPartitions("key", "chunk", "role").mapInArrow(run, "a long, b long")

    def run(self) -> tuple[DataFrame, DataFrame]:
        """(rows with their class, components of representatives)."""
        percent = self.percent
        rows = saved(self.rows())
        named = rows.where("n > 0 and d is not null")
        classes = named.groupBy("c1", "c2", "n").agg(F.min("d").alias("rep"), F.first("head").alias("head"), F.first("hot").alias("hot"))
        each = classes.select("rep", "n", F.posexplode(F.arrays_zip("head", "hot")).alias("p", "x")).select("rep", "n", "p", F.col("x.head").alias("g"), F.col("x.hot").alias("hot"))
        each = each.withColumn("salt", F.pmod(F.xxhash64("rep"), F.col("hot")).cast("int"))
        # a set whose other shingles are all as common has this one first: edited copies have theirs before it
        by = Window.partitionBy("g", "salt").orderBy("p", "rep", "n")
        me = F.struct("rep", "n", "p")
        grouped = each.withColumns({"top": F.first(me).over(by), "alone": (F.row_number().over(by) == 1) & F.lead("rep").over(by).isNull() & (F.col("hot") == 1)})
        grouped = saved(grouped.where("not alone").drop("alone"))
        smaller = F.least(F.lit(SHARED).cast("long"), F.ceil(F.col("n") * percent / 100))
        first = grouped.where("top.rep != rep").select(F.col("top.rep").alias("a"), F.col("rep").alias("b"), _could(F.col("top.n"), F.col("top.p"), F.col("n"), F.col("p"), percent).alias("ok"), F.least(smaller, F.ceil(F.col("top.n") * percent / 100)).alias("need"))
        tops = grouped.where("hot > 1 and top.rep = rep")
        over = Window.partitionBy("g").orderBy("p", "rep", "n")
        second = tops.withColumn("up", F.first(me).over(over)).where("up.rep != rep").select(F.col("up.rep").alias("a"), F.col("rep").alias("b"), _could(F.col("up.n"), F.col("up.p"), F.col("n"), F.col("p"), percent).alias("ok"), F.lit(1).alias("need"))
        stars = first.union(second).groupBy("a", "b").agg(F.count("*").alias("c"), F.max("ok").alias("ok"), F.min("need").alias("need")).where("ok and c >= need")
        stars = saved(stars.select("a", "b"))
        links = saved(self.verify(stars.select(F.col("a").alias("key"), F.col("b").alias("d")), stars.select(F.col("a").alias("key"), F.col("a").alias("label"), F.col("a").alias("d")), first=False))
        known = components(links)
        # what the stars leave apart: shingles' groups that hold several components, which are then joined as wholes
        label = known.select(F.col("node").alias("rep"), F.col("component").alias("c"))
        placed = grouped.select("g", "rep", "n", "p").join(label, "rep", "left").withColumn("c", F.coalesce("c", "rep"))
        need = F.least(F.lit(SHARED).cast("long"), F.ceil(F.col("n") * percent / 100))
        inside = placed.groupBy("g", "c").agg(F.min("n").alias("lo"), F.max("n").alias("hi"), F.max(F.col("n") - F.col("p")).alias("rest"), F.min(need).alias("need"))
        inside = saved(inside.withColumn("several", F.count("*").over(Window.partitionBy("g"))).where("several > 1"))
        crowds = saved(inside.where(F.col("several") > CROWDED).select("g").distinct())
        crowded = crowds.limit(1).count() > 0
        few = inside.where(F.col("several") <= CROWDED)
        x, y = (few.select("g", *[F.col(k).alias(f"{side}{k}") for k in ("c", "lo", "hi", "rest", "need")]) for side in "xy")
        alike = (100 * F.col("xhi") >= percent * F.col("ylo")) & (100 * F.col("yhi") >= percent * F.col("xlo"))
        # of the shingles that similar sets share, the i-th leaves room for what is left from there on and i - 1 before it
        room = lambda before: (100 + percent) * (F.least("xrest", "yrest") + before) >= percent * (F.col("xlo") + F.col("ylo"))
        near = x.join(y, "g").where((F.col("xc") < F.col("yc")) & alike & room(SHARED - 1))
        could = room(0)
        rest = near.groupBy("xc", "yc").agg(F.count("*").alias("k"), F.max(could).alias("ok"), F.min(F.least("xneed", "yneed")).alias("need")).where("ok and k >= need").select("xc", "yc")
        every = classes.select("rep").distinct().join(label, "rep", "left").select("rep", F.coalesce("c", "rep").alias("c"))
        size = every.groupBy("c").agg(F.count("*").alias("size"))
        # the larger component is stored, the smaller one asks
        rest = rest.join(size.select(F.col("c").alias("xc"), F.col("size").alias("xs")), "xc").join(size.select(F.col("c").alias("yc"), F.col("size").alias("ys")), "yc")
        rest = saved(rest.select(F.when(F.col("xs") >= F.col("ys"), F.col("xc")).otherwise(F.col("yc")).alias("key"), F.when(F.col("xs") >= F.col("ys"), F.col("yc")).otherwise(F.col("xc")).alias("label")))
        stored = rest.select("key").distinct().join(every.withColumnRenamed("c", "key"), "key").select("key", F.col("rep").alias("d"))
        asking = rest.join(every.withColumnRenamed("c", "label"), "label").select("key", "label", F.col("rep").alias("d"))
        more = self.verify(stored, asking, first=True)
        if crowded:  # pairs that share such a group's shingle meet there, all others above
            own = saved(placed.join(crowds, "g", "left_semi").select(F.col("g").alias("key"), F.col("c").alias("label"), F.col("rep").alias("d")))
            more = more.union(self.verify(own, own, first=False))
        more = saved(more)
        joined = components(links.union(more)) if more.limit(1).count() else known
        return rows, classes.select("c1", "c2", "n", "rep").join(joined.withColumnRenamed("node", "rep"), "rep", "left").select("c1", "c2", "n", F.coalesce("component", "rep").alias("component_id"))


def _placed(docs: DataFrame, words: int, percent: int) -> DataFrame:
    """(d, k1, k2, n, component_id) of each row."""
    rows, found = Join(docs, words, percent).run()
    return rows.select("d", "k1", "k2", "n", "c1", "c2").join(found, ["c1", "c2", "n"], "left").select("d", "k1", "k2", "n", F.coalesce("component_id", F.col("d")).alias("component_id"))


def report(docs: DataFrame, words: int = 4, percent: int = 85) -> DataFrame:
    """(doc_id, n_shingles, component_id) of each row: words are runs of other than ASCII white space, A-Z lowered.

    Null, empty and blank texts have no shingles and are their own component. A row without a doc_id cannot be named by a
    link; it gets the component of its set's class where there is one, else null. Repeated rows get equal results, an empty table none.
    """
    return _placed(docs, words, percent).select(F.col("d").cast(docs.schema["doc_id"].dataType).alias("doc_id"), F.col("n").alias("n_shingles"), "component_id")


def one_of_each(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one row of each component: one of the smallest doc_id; all columns as they are.

    Rows without shingles (null, empty, blank texts) stay, of exactly repeated ones (id and text) one; rows without a doc_id stay.
    """
    rank, d, one, two, drop, has = (fresh(docs, f"__{x}") for x in ("rank", "d", "one", "two", "drop", "has"))
    found = _placed(docs, words, percent).where("d is not null").groupBy("d", "k1", "k2").agg(F.count("*").alias("c"), F.min("component_id").alias("component"), F.max("n").alias("n"))
    found = found.withColumn("rows", F.sum("c").over(Window.partitionBy("d")))
    # rows to drop, and ids of several rows; a filter of them keeps all other texts out of the shuffle
    goes = (F.col("n") > 0) & (F.col("component") != F.col("d"))
    odd = saved(found.where(goes | (F.col("rows") > 1)).select(F.col("d").alias(d), F.col("k1").alias(one), F.col("k2").alias(two), goes.alias(drop), (F.col("n") > 0).alias(has)))
    flt = docs.sparkSession.sparkContext.broadcast(bloom(odd.select(d)))

    @F.arrow_udf("boolean")
    def may_go(ids: pa.Array) -> pa.Array:
        return pa.array(flt.value.contains(np.ascontiguousarray(ids.fill_null(0).to_numpy(zero_copy_only=False)).astype(np.int64)))

    may = may_go(F.col("doc_id").cast("long")) & F.col("doc_id").isNotNull()
    text = F.xxhash64("text"), F.xxhash64(F.lit("text"), F.col("text"))
    same = (F.col("doc_id").cast("long") == F.col(d)) & (text[0] == F.col(one)) & (text[1] == F.col(two))
    asked = docs.where(may).join(odd, same, "left").where(~F.coalesce(F.col(drop), F.lit(False)))
    # of an id's rows one with shingles stays (they are one component or its only member left), and each different one without
    alike = [F.coalesce(F.col(has), F.lit(True)), *[F.when(~F.col(has), x) for x in text]]
    kept = asked.withColumn(rank, F.row_number().over(Window.partitionBy("doc_id", *alike).orderBy(*text))).where(F.col(rank) == 1)
    return docs.where(~may).unionByName(kept.select(*[F.col(f"`{c}`") for c in docs.columns]))
