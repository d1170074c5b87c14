"""Operator 10: benchmark passages in documents by Wu-Manber search over words.

The patterns are the windows of WIDTH consecutive words of the benchmark items (an item of fewer words is one window).
Patterns of one length share a matcher: a table of word pairs says how far the window may be moved before a pattern can
end there; where it says zero, the pair selects the bucket of patterns that end in it, and the words are compared.
The patterns are found and made distinct by the executors and dealt by hash to blocks of bounded size. One block at a time
is broadcast; each is a pass over the documents, whose texts are never shuffled, and marks of several blocks are merged.
A benchmark of up to BLOCK windows takes a single pass.

Edge cases: a null or empty text has no words and no hits; an item without words has no window; items that repeat give
their id once; a null item id marks words but is not listed; empty tables give empty or clean results.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import utf8, written

WIDTH = 10
#: Patterns in one broadcast block.
BLOCK = 200_000

#: A-Z to a-z; ASCII that is neither letter nor digit to a space; bytes of other characters as they are.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))


def words_of(raw: bytes) -> list[bytes]:
    return raw.translate(_FOLD).split()


class Matcher:
    """Wu-Manber tables for patterns of one length, in words."""

    def __init__(self, patterns: dict[tuple, set]):
        self.length = m = len(next(iter(patterns)))
        self.block = min(2, m)
        self.shift: dict = {}
        self.buckets: dict = defaultdict(list)
        for words, owners in patterns.items():
            for end in range(self.block, m + 1):
                pair = words[end - self.block : end]
                self.shift[pair] = min(self.shift.get(pair, m), m - end)
            self.buckets[words[m - self.block :]].append((words, owners))

    def find(self, words: list[bytes]):
        """Yields (start, owners) of every occurrence."""
        m, block, shift, n = self.length, self.block, self.shift, len(words)
        jump, end, get = m - block + 1, self.length, self.shift.get
        if block == 1:
            for i, w in enumerate(words):
                for _, owners in self.buckets.get((w,), ()):
                    yield i, owners
            return
        while end <= n:
            pair = (words[end - 2], words[end - 1])
            step = get(pair, jump)
            if step:
                end += step
                continue
            first = words[end - m]
            for pattern, owners in self.buckets[pair]:
                if pattern[0] == first and pattern == tuple(words[end - m : end]):
                    yield end - m, owners
            end += 1


def patterns_of(raw: bytes, width: int = WIDTH) -> list[tuple]:
    words = words_of(raw)
    return [tuple(words[i : i + width]) for i in range(max(1, len(words) - width + 1))] if words else []


def matchers(patterns: dict[tuple, set]) -> list[Matcher]:
    by_length: dict[int, dict] = defaultdict(dict)
    for p, owners in patterns.items():
        by_length[len(p)][p] = owners
    return [Matcher(by_length[k]) for k in sorted(by_length)]


def scan(words: list[bytes], found_by: list[Matcher]) -> tuple[bytearray, set]:
    """Marks of hit words, and the owners of the windows that occur."""
    marks, owners = bytearray(len(words)), set()
    for m in found_by:
        for at, who in m.find(words):
            marks[at : at + m.length] = b"\x01" * m.length
            owners |= who
    return marks, owners


def pattern_table(benchmark: DataFrame, width: int = WIDTH, block: int = BLOCK) -> tuple[DataFrame, int]:
    """((block, pattern, item): the benchmark's windows, words joined by a space, dealt by hash to blocks of about `block` patterns; item null where the id is), and the number of blocks. Nothing but a count comes to the driver."""

    def run(batches):
        for b in batches:
            items, found = b.column("i").to_pylist(), [[b" ".join(p) for p in patterns_of(x, width)] for x in utf8(b.column("t"))]
            rows = [(p, i) for i, ps in zip(items, found) for p in ps]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.binary()), pa.array([r[1] for r in rows], pa.string())], ["pattern", "item"])

    found = benchmark.select(F.col("item_id").cast("string").alias("i"), F.col("text").alias("t")).mapInArrow(run, "pattern binary, item string").distinct()
    table = written(found, "patterns")
    blocks = max(1, -(-table.select("pattern").distinct().count() // block))
    return table.withColumn("block", F.pmod(F.xxhash64("pattern"), F.lit(blocks))), blocks


def _block(table: DataFrame, k: int):
    """The patterns of one block, with their items, as a broadcast of bounded size."""
    held: dict[tuple, set] = defaultdict(set)
    for r in table.filter(F.col("block") == k).select("pattern", "item").toLocalIterator():
        held[tuple(bytes(r["pattern"]).split(b" "))] |= set() if r["item"] is None else {r["item"]}
    return table.sparkSession.sparkContext.broadcast(dict(held))


def _scanner(known):
    """known: one broadcast block. Its tables are the only ones in the worker's memory."""
    ready = matchers(known.value)
    return lambda raw: scan(words_of(raw), ready)


_RESULT = "n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean"


def overlaps(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, block: int = BLOCK) -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, items_sha256, contaminated), a row for each row of docs."""
    table, blocks = pattern_table(benchmark, width, block)
    kind = docs.schema["doc_id"].dataType.simpleString()
    if blocks == 1:
        known = _block(table, 0)

        def run(batches):
            find = _scanner(known)
            for b in batches:
                rows = [(marks, owners) for marks, owners in map(find, utf8(b.column("text")))]
                sha = [hashlib.sha256(",".join(sorted(r[1])).encode()).hexdigest() for r in rows]
                hit = [sum(r[0]) for r in rows]
                columns = [pa.array([len(r[0]) for r in rows], pa.int64()), pa.array(hit, pa.int64()), pa.array([len(r[1]) for r in rows], pa.int64()), pa.array(sha, pa.string()), pa.array([h > 0 for h in hit], pa.bool_())]
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), *columns], ["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"])

        return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, {_RESULT}")

    # a pass over the documents for each block, then the marks of all blocks together; rows are numbered once and written, so that the numbers hold
    keyed = written(docs.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "text"), "numbered")

    def words(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("rid"), b.column("doc_id"), pa.array([len(words_of(x)) for x in utf8(b.column("text"))], pa.int64())], ["rid", "doc_id", "n_words"])

    counted, passes = keyed.mapInArrow(words, f"rid bigint, doc_id {kind}, n_words bigint"), []
    for k in range(blocks):
        known = _block(table, k)

        def marks(batches, known=known):
            find = _scanner(known)
            for b in batches:
                rows = [(i, *find(x)) for i, x in zip(b.column("rid").to_pylist(), utf8(b.column("text")))]
                rows = [(i, [p for p, on in enumerate(m) if on], sorted(o)) for i, m, o in rows if any(m)]
                yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.list_(pa.int32())), pa.array([r[2] for r in rows], pa.list_(pa.string()))], ["rid", "places", "items"])

        passes.append(written(keyed.select("rid", "text").mapInArrow(marks, "rid bigint, places array<int>, items array<string>"), "marks"))
        known.destroy()
    found = reduce(DataFrame.unionByName, passes)
    hits = found.select("rid", F.explode("places").alias("p")).distinct().groupBy("rid").agg(F.count(F.lit(1)).alias("n_hit"))
    who = found.select("rid", F.explode("items").alias("i")).distinct().groupBy("rid").agg(F.array_sort(F.collect_list("i")).alias("items"))
    joined = counted.join(hits, "rid", "left").join(who, "rid", "left")
    n_hit, items = F.coalesce("n_hit", F.lit(0).cast("bigint")), F.coalesce("items", F.array().cast("array<string>"))
    return joined.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size(items).cast("bigint").alias("n_items"), F.sha2(F.array_join(items, ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, block: int = BLOCK) -> DataFrame:
    """The documents without any benchmark window; the columns of docs. With several blocks what each leaves is written and read for the next."""
    table, blocks = pattern_table(benchmark, width, block)
    at = docs.columns.index("text")
    for k in range(blocks):
        known = _block(table, k)

        def run(batches, known=known):
            find = _scanner(known)
            for b in batches:
                yield b.filter(pa.array([not any(find(x)[0]) for x in utf8(b.column(at))], pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
        if k + 1 < blocks:
            docs = written(docs, "clean_so_far")
    return docs
