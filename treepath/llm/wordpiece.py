"""Operator 7: token counts by a linear longest-match automaton.

The vocabulary is a trie. A failure link says where matching goes on when a node has no edge for the next byte, and a
count says how many pieces the greedy longest match gives off on that way; so a word's number of pieces is found in one
pass over its bytes, without building a piece. Words are split at ASCII white space and A-Z lowered; counts of short
words are remembered.

Edge cases: a null or empty text has no words and no tokens; a word with a byte that the vocabulary lacks counts as one
unknown token; repeated rows are counted row by row; an empty table gives an empty result.
"""

from __future__ import annotations

import json

import pyarrow as pa
from pyspark.sql import DataFrame

from .store import utf8

MEMORY = 1_000_000


def _byte_symbols() -> dict[str, int]:
    """Printable stand-ins for bytes in byte-level vocabularies: printable Latin-1 stands for itself, the others follow from code point 256."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


def vocabulary(path: str, end_mark: str = "</w>") -> list[bytes]:
    """The pieces of a byte-level vocabulary file as bytes, without end-of-word marks."""
    with open(path, encoding="utf-8") as f:
        tokens = json.load(f)["model"]["vocab"]
    to_byte = _byte_symbols()
    pieces = (t.removesuffix(end_mark) for t in tokens)
    return sorted({bytes(to_byte[c] for c in p) for p in pieces if p and all(c in to_byte for c in p)})


class Automaton:
    def __init__(self, pieces: list[bytes]):
        self.edges: list[dict[int, int]] = [{}]
        ends = [False]
        for piece in pieces:
            at = 0
            for c in piece:
                nxt = self.edges[at].get(c)
                if nxt is None:
                    nxt = self.edges[at][c] = len(self.edges)
                    self.edges.append({})
                    ends.append(False)
                at = nxt
            ends[at] = True
        n = len(self.edges)
        #: Where to go on (-1: no match), and the pieces given off on the way.
        self.link, self.pops = [-1] * n, [0] * n
        queue = [0]
        for u in queue:
            for c, v in self.edges[u].items():
                queue.append(v)
                if ends[v]:
                    self.link[v], self.pops[v] = 0, 1
                else:
                    z, pops = self.link[u], self.pops[u]
                    while z >= 0 and c not in self.edges[z]:
                        pops += self.pops[z]
                        z = self.link[z]
                    if z >= 0:
                        self.link[v], self.pops[v] = self.edges[z][c], pops

    def count(self, word: bytes) -> int:
        """Pieces of the greedy longest match; 1 for a word that has none."""
        edges, link, pops = self.edges, self.link, self.pops
        at = n = 0
        for c in word:
            nxt = edges[at].get(c)
            while nxt is None:
                n += pops[at]
                at = link[at]
                if at < 0:
                    return 1
                nxt = edges[at].get(c)
            at = nxt
        while at:
            n += pops[at]
            at = link[at]
            if at < 0:
                return 1
        return n


class Counts(dict):
    def __init__(self, automaton: Automaton):
        self.automaton = automaton

    def __missing__(self, word: bytes) -> int:
        n = self.automaton.count(word)
        if len(word) <= 48:
            if len(self) >= MEMORY:
                self.clear()
            self[word] = n
        return n


def token_counts(docs: DataFrame, pieces: list[bytes]) -> DataFrame:
    """(doc_id, n_words, n_tokens) for each row of docs. The vocabulary goes to the executors once; it does not grow with the data."""
    held = docs.sparkSession.sparkContext.broadcast(pieces)

    def run(batches):
        counts = Counts(Automaton(held.value))
        for b in batches:
            words = [t.lower().split() for t in utf8(b.column("text"))]
            n = [sum(map(counts.__getitem__, w)) for w in words]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(list(map(len, words)), pa.int64()), pa.array(n, pa.int64())], ["doc_id", "n_words", "n_tokens"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_words bigint, n_tokens bigint")
