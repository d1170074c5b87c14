"""Operator 4: SimHash near-duplicates by the generalised pigeonhole rule.

Fingerprints: 64 bits from the XXH64 (seed 42) of every word shingle. Two fingerprints link at TAU or fewer differing
bits; a component is what links reach. Distinct fingerprints only are searched. Their bits are grouped into parts by
correlation, and every part gets a threshold of its own (-1 leaves it out) with the sum TAU - parts + 1, so that any
linked pair agrees within the threshold in some part. A dynamic programme picks the thresholds with the least estimated
number of candidates, from bit statistics over all fingerprints. A fingerprint is stored under its part keys and probes
all keys within the part's threshold; keys that too many share are refined by the pigeonhole rule on the remaining bits.
In a bucket links are verified on 64 bits and only a spanning forest leaves the task, never all pairs. Components come
from alternating star contraction over written tables.

Edge cases: a null or empty text has the fingerprint zero, which links like any other; a null doc_id gets a fingerprint
and no component; rows with one id and different texts are linked through that id; empty tables give empty results.

The pipeline's stage (drop_near_duplicates) links sets of five-word shingles at a Jaccard similarity of 0.8. Fingerprints of
the sets go through the same probing first, and what they propose is counted exactly. At that similarity fingerprints may
differ in about ten of 64 bits, where unrelated ones begin to meet; so what they do not join is then searched by its rarest
shingles, which no pair of that similarity can all lack, and counted exactly too.
"""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import fresh_name, remove, settled, short_batches, utf8, written, written_at

TAU = 3
SHINGLE = 3
#: Fingerprints under one key beyond which the key is refined.
CROWD = 3000
#: Shingle sets in one Arrow batch; that of a long text takes some hundred kilobytes.
SET_ROWS = 256
#: The pipeline's stage: words in a shingle, and the least Jaccard similarity as a fraction.
STAGE_SHINGLE = 5
SIMILAR = (4, 5)
_MIX, _SPREAD = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9)
_SET_COLUMNS = ["key", "doc_id", "node", "n", "fp", "p0", "p1", "p2", "p3"]


def fingerprint(raw: bytes, shingle: int = SHINGLE) -> int:
    """raw: UTF-8 text. Words split at ASCII white space, A-Z lowered."""
    words = raw.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= shingle:
        digests = xxhash.xxh64_digest(joined, 42)
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        starts = np.concatenate(([0], ends[:-1])).tolist()
        take = xxhash.xxh64_digest
        digests = b"".join([take(joined[a : b - 1], 42) for a, b in zip(starts, ends[shingle - 1 :].tolist())])
    rows = np.frombuffer(digests, np.uint8).reshape(-1, 8)
    ones = np.unpackbits(rows, axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(rows)).tobytes(), "big")


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): fp as a signed 64-bit number."""

    def run(batches):
        for b in batches:
            fps = np.array([fingerprint(x, shingle) for x in utf8(b.column("text"))], dtype=np.uint64).astype(np.int64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(fps)], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, "doc_id bigint, fp bigint")


def _bits(fps: np.ndarray) -> np.ndarray:
    """A row of 64 zeros and ones for each fingerprint; column i is the bit of weight 2**i."""
    return np.unpackbits(fps.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")


def bit_statistics(distinct: DataFrame) -> tuple[int, np.ndarray]:
    """Number of fingerprints, and how many have bits i and j both set; a 64 x 64 table whatever the input."""

    def run(batches):
        total, n = np.zeros((64, 64)), 0
        for b in batches:
            bits = _bits(b.column("fp").to_numpy()).astype(np.float32)
            total += bits.T @ bits
            n += len(bits)
        at = np.arange(64 * 64, dtype=np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(at, np.int32(-1))), pa.array(np.append(total.ravel(), n).astype(np.int64))], ["cell", "n"])

    rows = distinct.select("fp").mapInArrow(run, "cell int, n bigint").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    both, n = np.zeros(64 * 64), 0
    for r in rows:
        if r["cell"] < 0:
            n = r["n"]
        else:
            both[r["cell"]] = r["n"]
    return n, both.reshape(64, 64)


def group_bits(n: int, both: np.ndarray, parts: int) -> list[list[int]]:
    """Correlated bits together, parts of nearly equal size: each part grows by the bit with the strongest ties to it."""
    p = both.diagonal() / max(n, 1)
    spread = np.sqrt(np.maximum(p * (1 - p), 1e-9))
    tie = np.abs(both / max(n, 1) - np.outer(p, p)) / np.outer(spread, spread)
    np.fill_diagonal(tie, 0)
    free, out = set(range(64)), []
    for k in range(parts):
        size = (64 - sum(map(len, out))) // (parts - k)
        seed = max(sorted(free), key=lambda i: tie[i, sorted(free)].sum())
        part = [seed]
        free.discard(seed)
        while len(part) < size:
            best = max(sorted(free), key=lambda i: tie[i, part].sum())
            part.append(best)
            free.discard(best)
        out.append(sorted(part))
    return out


def _near_chance(p: np.ndarray, part: list[int], most: int) -> list[float]:
    """Chance that two fingerprints differ in at most 0, 1 ... most bits of a part, bits taken as independent."""
    dist = [1.0] + [0.0] * most
    for q in 2 * p[part] * (1 - p[part]):
        dist = [dist[0] * (1 - q)] + [dist[e] * (1 - q) + dist[e - 1] * q for e in range(1, most + 1)]
    return np.cumsum(dist).tolist()


def allocate(n: int, p: np.ndarray, parts: list[list[int]], tau: int) -> tuple[float, list[int]]:
    """Thresholds of the parts, -1 or more, with the sum tau - parts + 1 and the least estimated work."""
    best = {0: (0.0, [])}
    for part in parts:
        chance = _near_chance(p, part, tau)
        work = {-1: 0.0} | {e: n * sum(math.comb(len(part), i) for i in range(e + 1)) + 0.02 * n * n * chance[e] for e in range(tau + 1)}
        step: dict[int, tuple[float, list[int]]] = {}
        for total, (cost, so_far) in best.items():
            for e, w in work.items():
                if total + e not in step or step[total + e][0] > cost + w:
                    step[total + e] = (cost + w, [*so_far, e])
        best = step
    return best[tau - len(parts) + 1]


def plan(n: int, both: np.ndarray, tau: int = TAU) -> list[tuple[list[int], int]]:
    """The parts in use and their thresholds."""
    p = both.diagonal() / max(n, 1)
    options = []
    for count in range(1, tau + 2):
        parts = group_bits(n, both, count)
        cost, levels = allocate(n, p, parts, tau)
        options.append((cost, count, [(b, e) for b, e in zip(parts, levels) if e >= 0]))
    return min(options, key=lambda o: o[:2])[2]


def _mask(bits) -> int:
    return sum(1 << b for b in bits)


def _signed(x: int) -> int:
    return x - 2**64 if x >= 2**63 else x


def probes(distinct: DataFrame, layout: list[tuple[list[int], int]]) -> DataFrame:
    """(part, key, fp, own): a fingerprint under its own key in each part (own) and under the keys within the part's threshold."""
    rows = []
    for i, (bits, level) in enumerate(layout):
        masks = [0] + [_mask(c) for e in range(1, level + 1) for c in combinations(bits, e)]
        own = F.col("fp").bitwiseAND(F.lit(_signed(_mask(bits))))
        flips = F.explode(F.lit([_signed(m) for m in masks])).alias("flip")
        rows.append(distinct.select("fp", flips).select(F.lit(i).alias("part"), own.bitwiseXOR(F.col("flip")).alias("key"), "fp", (F.col("flip") == 0).alias("own")))
    return reduce(DataFrame.unionByName, rows)


def spanning_links(fps: np.ndarray, tau: int) -> list[tuple[int, int]]:
    """A forest over the links among fingerprints (uint64) that joins the same ones together as all links do."""
    out: list[tuple[int, int]] = []
    left = np.unique(fps)
    while len(left) > 1:
        queue, left = [left[0]], left[1:]
        while queue and len(left):
            f = queue.pop()
            near = np.bitwise_count(left ^ f) <= tau
            if near.any():
                got = left[near]
                out += [(int(f), g) for g in got.tolist()]
                queue += list(got)
                left = left[~near]
    return out


def links(probed: DataFrame, tau: int = TAU) -> DataFrame:
    """(a, b): links that join what all links would join. probed: (part, key, key2, fp, own)."""
    keys = ["part", "key", "key2"]

    def flush(groups: np.ndarray, fps: np.ndarray, own: np.ndarray):
        edges = np.flatnonzero(np.append(True, groups[1:] != groups[:-1]))
        ends = np.append(edges[1:], len(groups))
        out = []
        size = ends - edges
        for a in edges[size == 2]:
            if np.bitwise_count(fps[a] ^ fps[a + 1]) <= tau and (own[a] or own[a + 1]):
                out.append((int(fps[a]), int(fps[a + 1])))
        for a, b in zip(edges[size > 2].tolist(), ends[size > 2].tolist()):
            f, o = fps[a:b], own[a:b]
            if o.any():
                out += spanning_links(f, tau)
        return out

    def emit(pairs):
        at = np.array(pairs, dtype=np.uint64).reshape(-1, 2).astype(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(at[:, 0]), pa.array(at[:, 1])], ["a", "b"])

    def run(batches):
        held = None
        for b in batches:
            now = [b.column(c).to_numpy(zero_copy_only=False) for c in (*keys, "fp", "own")]
            held = now if held is None else [np.concatenate(x) for x in zip(held, now)]
            part, key, key2 = held[:3]
            last = len(key) - 1
            same = (part == part[last]) & (key == key[last]) & (key2 == key2[last])
            start = int(np.argmax(same)) if same.any() else last
            if start:
                yield emit(flush(_group_ids(*(x[:start] for x in held[:3])), held[3][:start].astype(np.int64).view(np.uint64), held[4][:start].astype(bool)))
                held = [x[start:] for x in held]
        if held is not None:
            yield emit(flush(_group_ids(*held[:3]), held[3].astype(np.int64).view(np.uint64), held[4].astype(bool)))

    dealt = probed.repartition(*keys).sortWithinPartitions(*keys)
    return dealt.select(*keys, "fp", "own").mapInArrow(run, "a bigint, b bigint")


def _group_ids(part, key, key2) -> np.ndarray:
    new = np.append(False, (part[1:] != part[:-1]) | (key[1:] != key[:-1]) | (key2[1:] != key2[:-1]))
    return np.cumsum(new)


def refined(probed: DataFrame, layout, tau: int, crowd: int = CROWD) -> DataFrame:
    """Adds key2: under crowded keys a row stands once for each of tau + 1 groups of the remaining bits, with that group's value; two fingerprints within tau agree in one of them."""
    crowded = probed.filter("own").groupBy("part", "key").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > crowd).select("part", "key", F.lit(True).alias("crowded"))
    marked = probed.join(crowded, ["part", "key"], "left")
    plain = marked.filter("crowded is null").select("part", "key", F.lit(0).cast("bigint").alias("key2"), "fp", "own")
    rest = F.lit(None).cast("array<bigint>")
    for i, (bits, _) in enumerate(layout):
        others = [b for b in range(64) if b not in bits]
        masks = [_signed(_mask(others[j :: tau + 1])) for j in range(tau + 1)]
        rest = F.when(F.col("part") == i, F.lit(masks)).otherwise(rest)
    split = marked.filter("crowded").select("part", "key", "fp", "own", F.posexplode(rest).alias("j", "mask"))
    split = split.select("part", "key", F.xxhash64("j", F.col("fp").bitwiseAND(F.col("mask"))).alias("key2"), "fp", "own")
    return plain.unionByName(split)


def components(edges: DataFrame, limit: int = 60) -> DataFrame:
    """(node, root): the least node that each node with an edge (a, b) reaches; rounds of large-star and small-star until nothing changes."""
    now, path = written_at(edges.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    spark, before = edges.sparkSession, None
    for _ in range(limit):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        down = large.filter("u <> v")
        low = down.groupBy("u").agg(F.min("v").alias("m"))
        small = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))
        old, (now, path) = path, written_at(small.filter("u <> v").distinct(), "edges")
        remove(spark, old)
        state = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        if state == before:
            return now.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("root"))
        before = state
    raise RuntimeError("components did not settle")


def fingerprint_links(distinct: DataFrame, tau: int = TAU) -> DataFrame:
    """(a, b): links among fingerprints, given by what represents them, that join what all links would join. distinct: (fp, rep), each fingerprint once."""
    n, both = bit_statistics(distinct)
    layout = plan(n, both, tau)
    probed = probes(distinct, layout)
    near = written(links(refined(probed, layout, tau), tau).distinct(), "links")
    a = near.join(distinct.select(F.col("fp").alias("a"), F.col("rep").alias("x")), "a")
    return a.join(distinct.select(F.col("fp").alias("b"), F.col("rep").alias("y")), "b").select(F.col("x").alias("a"), F.col("y").alias("b"))


def near_duplicates(docs: DataFrame, tau: int = TAU, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp, component_id) for each row of docs."""
    prints = written(fingerprints(docs, shingle), "fingerprints")
    known = prints.filter("doc_id is not null")
    distinct = written(known.groupBy("fp").agg(F.min("doc_id").alias("rep")), "distinct")
    edges = fingerprint_links(distinct, tau)
    # one id on several texts ties their fingerprints together
    again = known.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("doc_id")
    ties = known.join(again, "doc_id", "left_semi").join(distinct, "fp").filter("doc_id <> rep").select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    roots = components(edges.unionByName(ties))
    named = distinct.join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("fp", F.coalesce("root", "rep").alias("component_id"))
    merged = known.join(named, "fp").select("doc_id", "fp", "component_id")
    return merged.unionByName(prints.filter("doc_id is null").select("doc_id", "fp", F.lit(None).cast("bigint").alias("component_id")))


def shingle_set(raw: bytes, shingle: int = STAGE_SHINGLE) -> np.ndarray:
    """Distinct 48-bit hashes of the runs of `shingle` words, sorted; a text of fewer words is one run. Words as in fingerprint."""
    words = raw.lower().split()
    h = np.frombuffer(b"".join(map(xxhash.xxh64_digest, words)), ">u8").astype(np.uint64)
    width, n = min(shingle, len(words)), max(len(words) - shingle + 1, 1)
    mixed = np.full(n, width, dtype=np.uint64)
    for k in range(width):
        mixed = mixed * _MIX + h[k : k + n]
    return np.unique(mixed >> np.uint64(16))


def set_fingerprint(hashes: np.ndarray) -> int:
    """The bits that over half of a set's hashes have, each hash spread to 64 bits first."""
    spread = hashes * _MIX
    spread = (spread ^ spread >> np.uint64(29)) * _SPREAD
    spread ^= spread >> np.uint64(32)
    ones = np.unpackbits(spread.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little")


def _packed(hashes: np.ndarray) -> bytes:
    return hashes.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()


def _unpacked(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 6, 8), dtype=np.uint8)
    out[:, :6] = np.frombuffer(raw, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel()


def _slices(batches, rows: int = 256):
    """The batches in short pieces, so that few sets are in a worker's memory at a time."""
    for b in batches:
        for k in range(0, b.num_rows, rows):
            yield b.slice(k, rows)


def shingle_sets(rows: DataFrame, shingle: int = STAGE_SHINGLE) -> DataFrame:
    """(key, doc_id, node, n, fp, p0 to p3, hashes) of (key, doc_id, text), key a digest of the text: node stands for the set, fp is its fingerprint, p are parities of its hashes in 256 cells."""

    def run(batches):
        for b in _slices(batches):
            sets = [shingle_set(x, shingle) for x in utf8(b.column("text"))]
            raw = [_packed(s) for s in sets]
            node = np.array([xxhash.xxh3_64_intdigest(r) for r in raw], dtype=np.uint64).astype(np.int64)
            fps = np.array([set_fingerprint(s) for s in sets], dtype=np.uint64).astype(np.int64)
            odd = np.array([np.packbits(np.bincount(s.view(np.uint8)[::8], minlength=256) & 1) for s in sets]).reshape(-1, 32)
            parity = [pa.array(c) for c in np.ascontiguousarray(odd).view(np.int64).T.copy()]
            yield pa.RecordBatch.from_arrays([b.column("key"), b.column("doc_id"), pa.array(node), pa.array([len(s) for s in sets], pa.int32()), pa.array(fps), *parity, pa.array(raw, pa.binary())], [*_SET_COLUMNS, "hashes"])

    return rows.mapInArrow(run, "key binary, doc_id bigint, node bigint, n int, fp bigint, p0 bigint, p1 bigint, p2 bigint, p3 bigint, hashes binary")


def common_shingles(sets: DataFrame, sample: int = 4_000, most: int = 100_000) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that recur in a sample of the sets, and how often; they only settle the order of shingles, which any order may."""
    total = sets.count()
    some = sets.select("hashes") if total <= sample else sets.filter(F.pmod("node", F.lit(1 << 20)) < (sample << 20) // total).select("hashes")

    def run(batches):
        for b in _slices(batches):
            raw = b"".join(b.column("hashes").to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array(_unpacked(raw).astype(np.int64))], ["s"])

    got = some.mapInArrow(run, "s bigint").groupBy("s").agg(F.count(F.lit(1)).alias("k")).filter("k > 2").orderBy(F.desc("k"), "s").limit(most).toPandas()
    shingle, times = got["s"].to_numpy(dtype=np.int64).astype(np.uint64), got["k"].to_numpy(dtype=np.int64)
    order = np.argsort(shingle)
    return shingle[order], times[order]


def prefixes(sets: DataFrame, similar: tuple[int, int] = SIMILAR) -> DataFrame:
    """(s, node): the n - ceil(similar * n) + 1 rarest shingles of each set; two sets as similar as that share one of these."""
    known = sets.sparkSession.sparkContext.broadcast(common_shingles(sets))
    over, under = similar

    def run(batches):
        shingle, times = known.value
        for b in _slices(batches):
            keys, nodes = [], []
            for node, raw in zip(b.column("node").to_pylist(), b.column("hashes").to_pylist()):
                h = _unpacked(raw)
                size = len(h) + (-over * len(h)) // under + 1
                if len(shingle):
                    at = np.minimum(np.searchsorted(shingle, h), len(shingle) - 1)
                    h = h[np.argsort(np.where(shingle[at] == h, times[at], 0), kind="stable")]
                keys.append(h[:size])
                nodes.append(np.full(size, node, dtype=np.int64))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).astype(np.int64)), pa.array(np.concatenate(nodes))], ["s", "node"])

    return sets.select("node", "hashes").mapInArrow(run, "s bigint, node bigint")


def maybe_in(sets: DataFrame, needed: DataFrame, cells: int = 1 << 26) -> DataFrame:
    """(node, hashes) without most of the nodes that are not needed, so that few sets are moved: a table of bits of one size whatever the input."""
    bit = F.pmod("node", F.lit(cells))
    got = needed.select(bit.alias("c")).groupBy(F.shiftright("c", 5).cast("int").alias("w")).agg(F.expr("bit_or(shiftleft(1L, cast(c & 31 as int)))").alias("on")).toPandas()
    table = np.zeros(cells // 32, dtype=np.uint32)
    table[got["w"].to_numpy(dtype=np.int64)] = got["on"].to_numpy(dtype=np.int64).astype(np.uint32)
    known = sets.sparkSession.sparkContext.broadcast(table)

    def run(batches):
        for b in _slices(batches):
            c = b.column("node").to_numpy() % cells
            yield b.filter(pa.array((known.value[c >> 5] >> (c & 31).astype(np.uint32) & 1).astype(bool)))

    return sets.mapInArrow(run, "node bigint, hashes binary")


def _odd_cells(hashes: np.ndarray) -> bytes:
    """Bits of the cells that an odd number of hashes fall in; a power of two of cells, at least 256 and at least half the hashes."""
    cells = max(256, 1 << (max(len(hashes) // 2, 1) - 1).bit_length())
    return np.packbits(np.bincount((hashes & np.uint64(cells - 1)).astype(np.int64), minlength=cells) & 1, bitorder="little").tobytes()


def _least_apart(x: bytes, y: bytes) -> int:
    """Of two tables of odd cells, the larger folded: in how many shingles the sets differ at least."""
    x, y = np.frombuffer(x, "<u8"), np.frombuffer(y, "<u8")
    size = min(len(x), len(y))
    x, y = np.bitwise_xor.reduce(x.reshape(-1, size)), np.bitwise_xor.reduce(y.reshape(-1, size))
    return int(np.bitwise_count(x ^ y).sum())


def similar_pairs(pairs: DataFrame, sets: DataFrame, similar: tuple[int, int] = SIMILAR) -> DataFrame:
    """Those of the pairs (a, b) of nodes whose sets have at least that Jaccard similarity, by counting."""
    over, under = similar
    needed = pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct()
    held = written(maybe_in(sets.select("node", "hashes"), needed).join(needed, "node", "left_semi").dropDuplicates(["node"]), "candidate_sets")

    def sketch(batches):
        for b in _slices(batches):
            raw = b.column("hashes").to_pylist()
            yield pa.RecordBatch.from_arrays([b.column("node"), pa.array([len(r) // 6 for r in raw], pa.int32()), pa.array([_odd_cells(_unpacked(r)) for r in raw], pa.binary())], ["node", "n", "odd"])

    def near(batches):
        for b in _slices(batches):
            four = (b.column(c).to_pylist() for c in ("n", "x", "m", "y"))
            yield b.select(["a", "b"]).filter(pa.array([_least_apart(x, y) * (over + under) <= (n + m) * (under - over) for n, x, m, y in zip(*four)], pa.bool_()))

    # short tables of odd cells first, so that whole sets are moved for few pairs
    odd = written(held.mapInArrow(sketch, "node bigint, n int, odd binary"), "odd_cells")
    pairs = pairs.join(odd.select(F.col("node").alias("a"), "n", F.col("odd").alias("x")), "a").join(odd.select(F.col("node").alias("b"), F.col("n").alias("m"), F.col("odd").alias("y")), "b")
    pairs = written(pairs.select("a", "b", "n", "x", "m", "y").mapInArrow(near, "a bigint, b bigint"), "near_pairs")

    def run(batches):
        for b in _slices(batches):
            same = []
            for x, y in zip(b.column("x").to_pylist(), b.column("y").to_pylist()):
                both = len(np.intersect1d(_unpacked(x), _unpacked(y), assume_unique=True))
                same.append(both * (over + under) * 6 >= over * (len(x) + len(y)))
            yield b.select(["a", "b"]).filter(pa.array(same, pa.bool_()))

    met = pairs.join(held.select(F.col("node").alias("a"), F.col("hashes").alias("x")), "a").join(held.select(F.col("node").alias("b"), F.col("hashes").alias("y")), "b")
    return met.select("a", "b", "x", "y").mapInArrow(run, "a bigint, b bigint")


def proposed_pairs(sets: DataFrame, tau: int = TAU) -> DataFrame:
    """(a, b): nodes whose fingerprints are equal, a being the least of them, or linked by the pigeonhole rule."""
    nodes = sets.select("node", "fp").distinct()
    distinct = written(nodes.groupBy("fp").agg(F.min("node").alias("rep")), "distinct")
    same = nodes.join(distinct, "fp").filter("node <> rep").select(F.col("rep").alias("a"), F.col("node").alias("b"))
    return same.unionByName(fingerprint_links(distinct, tau))


def similar_links(sets: DataFrame, similar: tuple[int, int] = SIMILAR) -> DataFrame:
    """(a, b): links that join the nodes that all pairs of at least that Jaccard similarity join. Pairs that fingerprints propose are counted first.
    Sets that share a prefix shingle and are not yet joined are held against the least of them; then all pairs that are still not joined are, so that a crowd of copies costs no square."""
    over, under = similar
    spark = sets.sparkSession
    met = prefixes(sets, similar).repartition("s").dropDuplicates(["s", "node"])
    met = met.join(met.groupBy("s").agg(F.min("node").alias("least"), F.max("node").alias("most")).filter("least < most"), "s").select("s", "node", "least")
    met = written(met, "met")
    shapes = sets.select("node", "n", "p0", "p1", "p2", "p3").dropDuplicates(["node"])
    # sets differ in at least as many shingles as in odd cells; that many they may differ in
    apart = " + ".join(f"bit_count(l.p{k} ^ r.p{k})" for k in range(4))
    fits = F.expr(f"{under} * least(l.n, r.n) >= {over} * greatest(l.n, r.n) and ({apart}) * {over + under} <= (l.n + r.n) * {under - over}")

    def fitting(pairs: DataFrame) -> DataFrame:
        return pairs.alias("p").join(shapes.alias("l"), F.col("p.a") == F.col("l.node")).join(shapes.alias("r"), F.col("p.b") == F.col("r.node")).filter(fits).select("p.a", "p.b")

    close = settled(spark, lambda: similar_pairs(written(fitting(proposed_pairs(sets)), "proposed"), sets, similar), "close")
    roots = written(components(close), "roots")
    star = met.filter("node <> least").select(F.col("least").alias("a"), F.col("node").alias("b")).distinct()
    for end in ("a", "b"):
        star = star.join(roots.select(F.col("node").alias(end), F.col("root").alias(f"root_{end}")), end, "left")
    star = star.filter(F.coalesce("root_a", "a") != F.coalesce("root_b", "b")).select("a", "b")
    first = close.unionByName(settled(spark, lambda: similar_pairs(written(fitting(star), "star"), sets, similar), "similar"))
    joined = met.select("s", "node").join(components(first), "node", "left").withColumn("root", F.coalesce("root", "node"))
    several = joined.groupBy("s").agg(F.min("root").alias("u"), F.max("root").alias("v")).filter("u < v").select("s")
    open_ = written(joined.join(several, "s", "left_semi").join(shapes, "node"), "open")
    cross = open_.alias("l").join(open_.alias("r"), (F.col("l.s") == F.col("r.s")) & (F.col("l.node") < F.col("r.node")) & (F.col("l.root") != F.col("r.root")))
    cross = written(cross.filter(fits).select(F.col("l.node").alias("a"), F.col("r.node").alias("b")).distinct(), "cross")
    return first.unionByName(similar_pairs(cross, sets, similar))


def drop_near_duplicates(docs: DataFrame, similar: tuple[int, int] = SIMILAR, shingle: int = STAGE_SHINGLE) -> DataFrame:
    """One row of each group that pairs of at least that Jaccard similarity of word shingles join: that of the least doc_id (null last), and of rows with one id any one; the columns of docs."""
    spark, digest = docs.sparkSession, F.unhex(F.md5(F.coalesce("text", F.lit("")).cast("binary")))
    with short_batches(spark, SET_ROWS):
        sets = written(shingle_sets(docs.select(digest.alias("key"), F.col("doc_id").cast("bigint").alias("doc_id"), "text"), shingle), "sets")
        roots = components(settled(spark, lambda: similar_links(sets, similar), "near_links"))
    # rows go by id and digest of the text, so that no copy of docs with numbered rows has to be stored
    named = sets.groupBy("key", "doc_id").agg(F.min("node").alias("node"), F.count(F.lit(1)).alias("n"))
    named = written(named.join(roots, "node", "left").select("key", "doc_id", "n", F.coalesce("root", "node").alias("root")), "named")
    stays = named.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "key")).alias("kept"), F.count(F.lit(1)).alias("m")).filter("m > 1")
    gone = named.join(stays.select("root", "kept"), "root").filter("not (doc_id <=> kept.doc_id and key = kept.key)").select("key", "doc_id")
    again = named.filter("n > 1").select("key", "doc_id").subtract(gone)
    key, own, met_key, met_id = (fresh_name(docs.columns, x) for x in ("text_key", "own_id", "met_key", "met_id"))
    keyed = docs.withColumn(key, digest).withColumn(own, F.col("doc_id").cast("bigint"))

    def met(rows: DataFrame, how: str) -> DataFrame:
        return keyed.join(rows.toDF(met_key, met_id), (F.col(key) == F.col(met_key)) & F.col(own).eqNullSafe(F.col(met_id)), how)

    if again.isEmpty():
        return met(gone, "left_anti").select(*docs.columns)
    one = met(again, "left_semi").dropDuplicates([key, own])
    return met(gone.unionByName(again), "left_anti").unionByName(one).select(*docs.columns)
