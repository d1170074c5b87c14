"""Operator 3: lexical retrieval packing.

Documents become token ids (16 bits each) with an end id. They are dealt by their rarest ids, so that documents with
rare words in common meet in a shard: ranges of these are partitions (many documents with the same ones are divided by
a hash), and a partition in that order is cut into shards of about SHARD_TOKENS tokens. Leading whole windows of a long document are sequences of their own. The rest of a shard's documents form an inverted BM25
index over token ids, weighted by document frequencies over the whole corpus; the table of those frequencies is bounded
by the vocabulary. Each seed takes its best unused neighbours in turn; the one that overflows is cut at the window's end
and its tail stays in the pool. What is left at the end of a shard is cut at powers of two, so nothing is padded.

Edge cases: a null or empty text is the end id alone; rows that repeat are separate documents; an empty table gives an
empty result.
"""

from __future__ import annotations

import functools
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import written

WINDOW = 4096
END = 2
SHARD_TOKENS = 1_000_000
#: Shards in a partition, unless that leaves cores without one.
PART_SHARDS = 8
K1, B = 1.2, 0.75
#: Words whose ids a worker remembers; it keeps them from task to task.
MEMORY = 350_000


#: A run of plain letters and the punctuation behind it: what the tokenizer splits such a word into.
_PLAIN = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([.,!?;:#*&$%|()\-]*)").fullmatch


def _stand_ins() -> dict[int, int]:
    """Code points by which byte-level vocabularies write the bytes that are not printable Latin-1."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    return {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in printable)}


class Ids(dict):
    """Word to the bytes of its 16-bit ids. The tokenizer drops white space and never joins over it, so words may be
    encoded alone. Plain words skip its normalizer and splitter: they are lowered and given to its merges directly."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        self.encode, self.merge, self.marks, self.table = tokenizer.encode, tokenizer.model.tokenize, {}, _stand_ins()

    def _merged(self, piece: str) -> bytes:
        shown = piece if piece.isascii() else piece.encode().decode("latin-1").translate(self.table)
        return np.array([t.id for t in self.merge(shown)], dtype="<u2").tobytes()

    def _marks(self, piece: str) -> bytes:
        ids = self.marks.get(piece)
        if ids is None:
            ids = self._merged(piece)
            if len(self.marks) < MEMORY // 10 and len(piece) <= 48:
                self.marks[piece] = ids
        return ids

    def __missing__(self, word: str) -> bytes:
        if plain := _PLAIN(word):
            # the letters alone are a word too, remembered once
            low = plain[1].lower()
            ids = self._merged(low) if low == word else self[low] + (self._marks(plain[2]) if plain[2] else b"")
        else:
            ids = np.array(self.encode(word, add_special_tokens=False).ids, dtype="<u2").tobytes() if word else b""
        if len(self) < MEMORY and len(word) <= 48:
            self[word] = ids
        return ids

    def of(self, text: str | None) -> bytes:
        return b"".join(map(self.__getitem__, (text or "").replace("\n", " ").split(" ")))


@functools.cache
def _ids_of(path: str) -> Ids:
    return Ids(path)


def rare_ids(distinct: np.ndarray) -> int:
    """The three largest of a document's distinct ids in one number, the largest first. A tokenizer joins frequent pairs first, so larger ids are rarer."""
    top = distinct[:-4:-1].tolist() + [0] * 3
    return top[0] << 32 | top[1] << 16 | top[2]


_TERMS = 65536


def tokenised(docs: DataFrame, tokenizer: str) -> DataFrame:
    """(doc_id, n_tokens, ids, rare) of each document, ids with the end id, 16 bits each; and rows (term, n) with how many documents of a task hold a term, _TERMS and _TERMS + 1 standing for all documents and for tokens."""
    names = ["doc_id", "n_tokens", "ids", "rare", "term", "n"]

    def run(batches):
        table, end, held = _ids_of(tokenizer), np.array([END], dtype="<u2").tobytes(), np.zeros(_TERMS + 2, dtype=np.int64)
        for b in batches:
            ids = [table.of(t) + end for t in b.column("text").to_pylist()]
            rare = []
            for x in ids:
                distinct = np.unique(np.frombuffer(x, "<u2"))
                held[distinct] += 1
                rare.append(rare_ids(distinct))
            held[_TERMS:] += len(ids), sum(map(len, ids)) // 2
            none = pa.nulls(len(ids), pa.int32()), pa.nulls(len(ids), pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([len(x) // 2 for x in ids], pa.int64()), pa.array(ids, pa.binary()), pa.array(rare, pa.int64()), *none], names)
        at = np.flatnonzero(held)
        none = [pa.nulls(len(at), t) for t in (pa.int64(), pa.int64(), pa.binary(), pa.int64())]
        yield pa.RecordBatch.from_arrays([*none, pa.array(at.astype(np.int32)), pa.array(held[at])], names)

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, "doc_id bigint, n_tokens bigint, ids binary, rare bigint, term int, n bigint")


def frequencies(table: DataFrame) -> tuple[int, int, np.ndarray]:
    """Documents, tokens, and in how many documents each id occurs, over all of the corpus."""
    got = table.filter("term is not null").groupBy("term").agg(F.sum("n").alias("n")).toPandas()
    total = np.zeros(_TERMS + 2, dtype=np.int64)
    total[got["term"].to_numpy(dtype=np.int64)] = got["n"].to_numpy(dtype=np.int64)
    return int(total[_TERMS]), int(total[_TERMS + 1]), total[:_TERMS]


def _index(tails: list[np.ndarray], idf: np.ndarray, mean: float):
    """Postings sorted by term: bounds of each term's run, documents and weights; and the terms of each document."""
    terms, counts = zip(*(np.unique(t, return_counts=True) for t in tails))
    sizes = np.array([len(t) for t in terms])
    doc = np.repeat(np.arange(len(tails)), sizes)
    term, tf = np.concatenate(terms).astype(np.int64), np.concatenate(counts).astype(np.float64)
    length = np.array([len(t) for t in tails], dtype=np.float64)[doc]
    weight = idf[term] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * length / max(mean, 1.0)))
    order = np.argsort(term, kind="stable")
    bounds = np.searchsorted(term[order], np.arange(65537))
    return bounds, doc[order], weight[order], terms


def _best_first(score: np.ndarray, few: int = 32):
    """Places by falling score, equal ones in order; the best few are sorted first, the others only if they are asked for."""
    if len(score) > 4 * few:
        least = np.partition(score, len(score) - few)[len(score) - few]
        first = np.flatnonzero(score >= least)
        yield from first[np.argsort(-score[first], kind="stable")].tolist()
        rest = np.flatnonzero(score < least)
        yield from rest[np.argsort(-score[rest], kind="stable")].tolist()
    else:
        yield from np.argsort(-score, kind="stable").tolist()


def pack_shard(ids: list[np.ndarray], idf: np.ndarray, mean: float, window: int = WINDOW) -> list[tuple[int, int, int, int, int]]:
    """(document, start, length, sequence, offset) of each piece."""
    out, seq, pool = [], 0, []
    for d, x in enumerate(ids):
        whole = len(x) // window
        for k in range(whole):
            out.append((d, k * window, window, seq, 0))
            seq += 1
        if len(x) % window:
            pool.append((d, whole * window))
    if not pool:
        return out
    tails = [ids[d][s:] for d, s in pool]
    starts, ends = [s for _, s in pool], [len(ids[d]) for d, _ in pool]
    bounds, postings, weights, terms = _index(tails, idf, mean)
    open_ = np.ones(len(pool), dtype=bool)
    current: list[tuple[int, int, int]] = []
    for seed in range(len(pool)):
        while open_[seed]:
            current, room = [], window
            begin = bounds[terms[seed]]
            size = bounds[terms[seed] + 1] - begin
            run = np.repeat(begin - np.cumsum(size) + size, size) + np.arange(size.sum())
            score = np.bincount(postings[run], weights=weights[run], minlength=len(pool))
            score[~open_] = -1.0
            score[seed] = np.inf
            for near in _best_first(score):
                if not room or score[near] < 0:
                    break
                take = min(room, ends[near] - starts[near])
                current.append((near, starts[near], take))
                starts[near] += take
                room -= take
                if starts[near] == ends[near]:
                    open_[near] = False
            if room:
                break
            at = 0
            for i, s, n in current:
                out.append((pool[i][0], s, n, seq, at))
                at += n
            seq, current = seq + 1, []
        if not open_.any():
            break
    left, power = sum(n for _, _, n in current), 0
    room = 0
    for i, s, n in current:
        while n:
            if not room:
                room = power = 1 << (left.bit_length() - 1)
                left -= room
                at = 0
            take = min(n, room)
            out.append((pool[i][0], s, take, seq, at))
            s, n, room, at = s + take, n - take, room - take, at + take
            if not room:
                seq += 1
    return out


def pack(docs: DataFrame, tokenizer: str, window: int = WINDOW, shard_tokens: int = SHARD_TOKENS, with_ids: bool = False) -> DataFrame:
    """A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids: the piece's 32-bit little-endian ids)."""
    spark = docs.sparkSession
    table = written(tokenised(docs, tokenizer), "token_ids")
    n_docs, n_tokens, df = frequencies(table)
    idf = np.log1p((n_docs - df + 0.5) / (df + 0.5))
    stats = spark.sparkContext.broadcast((idf, n_tokens / max(n_docs, 1)))
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"]

    def shard(held: list[tuple], first: int) -> tuple[pa.RecordBatch, int]:
        idf, mean = stats.value
        pieces = pack_shard([x for _, x in held], idf, mean, window)
        raw = [held[d][1][s : s + n].astype("<u4").tobytes() for d, s, n, _, _ in pieces]
        d, s, n, q, o = (np.array(c, dtype=np.int64) for c in zip(*pieces))
        tokens = np.array([len(x) for _, x in held], dtype=np.int64)[d]
        columns = [pa.array([held[i][0] for i in d.tolist()], pa.int64()), pa.array(s), pa.array(n), pa.array([zlib.crc32(r) for r in raw], pa.int64()), pa.array(tokens), pa.array(first + q), pa.array(o)]
        columns += [pa.array(raw, pa.binary())] if with_ids else []
        return pa.RecordBatch.from_arrays(columns, names[: len(columns)]), first + int(q.max()) + 1

    def run(batches):
        held, size, seq = [], 0, None
        for b in batches:
            for i, x, part in zip(b.column("doc_id").to_pylist(), b.column("ids").to_pylist(), b.column("part").to_pylist()):
                seq = part << 32 if seq is None else seq
                held.append((i, np.frombuffer(x, "<u2")))
                size += len(x) // 2
                if size >= shard_tokens:
                    out, seq = shard(held, seq)
                    held, size = [], 0
                    yield out
        if held:
            yield shard(held, seq)[0]

    shards = n_tokens // shard_tokens
    parts = max(1, shards // PART_SHARDS, min(shards, spark.sparkContext.defaultParallelism))
    order = ["rare", F.xxhash64("doc_id", "ids")]
    dealt = table.filter("term is null").select("doc_id", "ids", "rare").repartitionByRange(parts, *order).sortWithinPartitions(*order, "doc_id", "ids")
    schema = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint" + ", ids binary" * with_ids
    return dealt.select("doc_id", "ids", F.spark_partition_id().cast("bigint").alias("part")).mapInArrow(run, schema)
