"""Token counts by a linear longest-match automaton over a word-piece vocabulary.

Greedy longest-match pieces of a word, counted without being built: the vocabulary is a trie; each node knows where the
match continues when no child fits (its failure link) and how many pieces are complete by then (popped), so each byte is
looked at once. Words recur, so each worker keeps a bounded memory of counts.
"""

from __future__ import annotations

import json
import os
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Where the public vocabulary files lie; a parameter of the functions below.
VOCABULARY = os.path.join("/opt/tokenizers", "byte_bpe_50k.json")
#: Words whose counts a worker remembers before it forgets them all.
MEMORY = 400_000
#: Vocabularies beyond this many pieces are refused: the automaton is broadcast.
MOST_PIECES = 1_000_000
_STOP = -1


def _byte_alphabet() -> dict[str, int]:
    """The printable characters that byte-level vocabularies write for bytes: printable Latin-1 stands for itself, the rest from U+0100 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(0x100 + i): b for i, b in enumerate(rest)}


def load_vocabulary(path: str = VOCABULARY) -> tuple[set[bytes], set[bytes]]:
    """(pieces that begin a word, pieces that go on) of a byte-level vocabulary: the former hold the space before the word."""
    with open(path, encoding="utf-8") as f:
        names = json.load(f)["model"]["vocab"]
    of = _byte_alphabet()
    raw = {bytes(of[c] for c in name) for name in names if all(c in of for c in name)}
    return {p for p in raw if p[:1] == b" "}, {p for p in raw if b" " not in p}


@dataclass
class Automaton:
    """next[node][byte] is a child; fail[node] and popped[node] are followed where there is none. Node 0 begins a word, node 1 goes on in it."""

    next: list[dict[int, int]]
    fail: list[int]
    popped: list[int]
    lead: bytes = b" "  # what the vocabulary writes before a word

    def count(self, word: bytes) -> int:
        """Pieces of the word; -1 if longest match leaves a byte that no piece holds."""
        node, n, nxt, fail, popped = 0, 0, self.next, self.fail, self.popped
        for b in self.lead + word:
            while (to := nxt[node].get(b)) is None:
                if fail[node] == _STOP:
                    return -1
                n += popped[node]
                node = fail[node]
            node = to
        while node > 1:  # what is left must be whole pieces
            if fail[node] == _STOP:
                return -1
            n += popped[node]
            node = fail[node]
        return n


def build(begins: set[bytes], goes_on: set[bytes], lead: bytes = b" ") -> Automaton:
    """The automaton of a vocabulary, in order of depth so that a node's link is known before its children's."""
    if len(begins) + len(goes_on) > MOST_PIECES:
        raise ValueError(f"more than {MOST_PIECES} pieces")
    nxt: list[dict[int, int]] = [{}, {}]
    whole = [False, False]
    for root, pieces in ((0, begins), (1, goes_on)):
        for piece in sorted(pieces):
            node = root
            for b in piece:
                node = nxt[node].setdefault(b, len(nxt))
                if node == len(nxt):
                    nxt.append({})
                    whole.append(False)
            whole[node] |= node > 1
    fail, popped = [_STOP] * len(nxt), [0] * len(nxt)
    layer = [0, 1]
    while layer:
        below = []
        for node in layer:
            for b, child in nxt[node].items():
                below.append(child)
                if whole[child]:
                    fail[child], popped[child] = 1, 1
                    continue
                # no piece ends here: pop as the parent does, and go on with b from where that leads
                at, n = fail[node], popped[node]
                while at != _STOP and b not in nxt[at]:
                    n += popped[at]
                    at = fail[at]
                if at != _STOP and node not in (0, 1):
                    fail[child], popped[child] = nxt[at][b], n
        layer = below
    return Automaton(nxt, fail, popped, lead)


class Memory(dict):
    """Counts by word, filled on demand and emptied when full."""

    def __init__(self, automaton: Automaton) -> None:
        super().__init__()
        self.automaton = automaton

    def __missing__(self, word: bytes) -> int:
        if len(self) >= MEMORY:
            self.clear()
        n = self[word] = self.automaton.count(word)
        return n


def count_tokens(docs: DataFrame, path: str = VOCABULARY) -> DataFrame:
    """(doc_id, n_words, n_tokens, n_unknown) of each row: words are runs of other than ASCII white space, and a word that
    the vocabulary cannot spell counts one token and as unknown. Null and empty texts: zeros. Map-only.
    """
    shared = docs.sparkSession.sparkContext.broadcast(build(*load_vocabulary(path)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memory = Memory(shared.value)
        of = memory.__getitem__
        for b in batches:
            words, tokens, unknown = [], [], []
            for t in b.column("t").cast(pa.large_binary()):
                ws = (t.as_py() or b"").split()
                counts = list(map(of, ws))
                bad = counts.count(-1)
                words.append(len(ws))
                tokens.append(sum(counts) + 2 * bad)
                unknown.append(bad)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *[pa.array(x, pa.int64()) for x in (words, tokens, unknown)]], names=["doc_id", "n_words", "n_tokens", "n_unknown"])

    return docs.select("doc_id", F.col("text").alias("t")).mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_words long, n_tokens long, n_unknown long")
